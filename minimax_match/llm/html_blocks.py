"""Cut web pages into blocks of text with their tag paths."""

from __future__ import annotations

import html
import re
from collections import Counter
from dataclasses import dataclass
from typing import NamedTuple

#: Elements whose content is not text of the page.
SILENT = frozenset("script style title noscript template svg iframe object textarea select canvas audio video math head".split())
#: Elements that don't end a block of text.
INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike "
    "strong sub sup time tt u var wbr".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Start tags that close an open element of the same kind (or of these) first.
CLOSES = {
    "p": {"p"}, "li": {"li", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "tr": {"tr", "td", "th", "p"},
    "td": {"td", "th", "p"}, "th": {"td", "th", "p"}, "option": {"option"},
    **{t: {"p"} for t in "address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol pre section table ul".split()},
}
#: Elements in which the search for an element to close stops.
SCOPES = frozenset("html body article aside blockquote div footer form header main nav ol section table td th ul".split())
TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>""")
LOOSE_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|$)")
NAMED = re.compile(r"""\b(class|id|role|itemprop|aria-label)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
HIDDEN = re.compile(r"""\bhidden\b(?!\s*=\s*["']?false)|display\s*:\s*none|visibility\s*:\s*hidden""", re.I)
WORD = re.compile(r"[a-zA-Z]+")
CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")


class Element(NamedTuple):
    """An open element: its marks (tag.name.name...), the element around it, and how many are open with it.

    Blocks share the chains of their elements, so a deep page takes no more memory than a flat one.
    """

    tag: str
    marks: str
    around: Element | None
    depth: int


@dataclass
class Block:
    text: str
    inside: Element | None  # the innermost open element
    linked: int  # characters inside links

    @property
    def path(self) -> tuple[str, ...]:
        """Marks of the open elements, outermost first."""
        found, e = [], self.inside
        while e is not None:
            found.append(e.marks)
            e = e.around
        return tuple(found[::-1])


def _marks(tag: str, attributes: str) -> str:
    names = []
    if "=" in attributes or "hidden" in attributes:
        for m in NAMED.finditer(attributes):
            value = m[2] or m[3] or m[4] or ""
            names += [w.lower() for w in WORD.findall(CAMEL.sub(" ", value))]
        if HIDDEN.search(attributes):
            names.append("hidden")
    return ".".join([tag, *names])


def blocks(page: str) -> list[Block]:
    """Blocks of text of a page, tags closed or not, in page order; white space is one space, character references decoded."""
    out: list[Block] = []
    stack: list[Element] = []
    opened: Counter = Counter()  # open elements by tag, so that none is searched for in vain
    parts: list[str] = []
    linked = 0
    inside: Element | None = None

    def close_block():
        nonlocal linked
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append(Block(text, inside, min(linked, len(text))))
            parts.clear()
        linked = 0

    def add(raw: str):
        nonlocal linked, inside
        text = html.unescape(raw) if "&" in raw else raw
        if not parts:
            if not text.strip():
                return
            inside = stack[-1] if stack else None
        parts.append(text)
        if opened["a"]:
            linked += len(text)

    def pop_to(depth: int):
        for e in stack[depth:]:
            opened[e.tag] -= 1
        del stack[depth:]

    at, n = 0, len(page)
    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            add(page[at:])
            break
        if lt > at:
            add(page[at:lt])
        following = page[lt + 1 : lt + 2]
        if page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            at = n if end < 0 else end + 3
            continue
        if following in ("!", "?"):
            end = page.find(">", lt)
            at = n if end < 0 else end + 1
            continue
        m = TAG.match(page, lt) or LOOSE_TAG.match(page, lt)
        if not m:
            if following == "/":
                end = page.find(">", lt)
                at = n if end < 0 else end + 1
            else:
                add("<")
                at = lt + 1
            continue
        at = m.end()
        closing, tag, attributes = m[1], m[2].lower(), m[3]
        if tag == "br":
            add(" ")
            continue
        if not closing and tag in SILENT and not attributes.endswith("/"):
            end = re.compile(rf"</{tag}\s*>" if tag != "head" else r"</head\s*>|<body\b", re.I).search(page, at)
            at = n if not end else end.start() if end[0].lower().startswith("<body") else end.end()
            if tag not in ("svg", "math"):
                close_block()
            continue
        if tag not in INLINE:
            close_block()
        if closing:
            for i in range(len(stack) - 1, -1, -1) if opened[tag] else ():
                if stack[i].tag == tag:
                    pop_to(i)
                    break
                if tag in INLINE and stack[i].tag not in INLINE:
                    break
            continue
        if tag in VOID or attributes.endswith("/"):
            continue
        ends = CLOSES.get(tag, ())
        for i in range(len(stack) - 1, -1, -1) if any(opened[t] for t in ends) else ():
            if stack[i].tag in ends:
                pop_to(i)
                break
            if stack[i].tag in SCOPES:
                break
        stack.append(Element(tag, _marks(tag, attributes), stack[-1] if stack else None, len(stack) + 1))
        opened[tag] += 1
    close_block()
    return out
