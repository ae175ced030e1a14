"""Invented web pages with known main text, to train the block labeller on.

Nothing is read: words come from random syllables, layouts from lists of usual element and class names. Main
text carries the mark MAIN, everything else REST; the marks are read off the parsed blocks and removed.
"""

from __future__ import annotations

import random

from minimax_match.llm.html_blocks import Block, blocks

MAIN, REST = "\ue000", "\ue001"
#: Usual names of parts of pages.
NAV = "nav navbar menu navigation topnav mainmenu breadcrumb breadcrumbs pagination tabs links sitenav".split()
HEADER = "header masthead banner topbar siteheader branding logo hero head".split()
FOOTER = "footer sitefooter bottom copyright legal colophon foot impressum".split()
SIDE = "sidebar aside widget related recommended popular trending rail secondary recent tags archive toc more".split()
NOTICE = "cookie consent notice alert gdpr privacy banner popup modal overlay newsletter subscribe message".split()
AD = "ad ads advert advertisement sponsor sponsored promo promotion banner adsense dfp commercial partner".split()
FORM = "form search login signup contact newsletter subscribe register".split()
COMMENT = "comments comment discussion replies reply responses respond disqus feedback thread reviews".split()
SHARE = "share social sharing toolbar buttons follow print meta byline author".split()
CONTENT = "content article post entry story text body main page single maincontent articlebody postcontent entrycontent prose".split()
PLAIN = "wrapper container row col grid inner outer box block section layout wrap site page".split()
#: Usual words of what surrounds a text, in four languages.
PHRASES = {
    "nav": "Home|About|Contact|News|Sports|Login|Products|Services|Blog|Startseite|Kontakt|Accueil|Inicio|Contacto|Archive|Help|Menu|Next|Previous",
    "notice": "We use cookies to improve your experience.|By continuing you accept our privacy policy.|Accept all|Wir verwenden Cookies.|Ce site utilise des cookies.|Este sitio usa cookies.|Subscribe to our newsletter|Please enable JavaScript",
    "footer": "All rights reserved.|Copyright 2024|Privacy Policy|Terms of Service|Impressum|Datenschutz|Mentions légales|Aviso legal|Contact us|Powered by",
    "ad": "Advertisement|Sponsored|Buy now and save|Limited offer|Anzeige|Publicité|Publicidad|Click here|Shop now|Special deal",
    "form": "Email|Password|Name|Send|Search|Submit|Log in|Your message|Subscribe|Suche|Rechercher|Buscar",
    "comment": "Reply|Leave a comment|3 comments|posted 2 hours ago|Great post!|Thanks for sharing|Report|Kommentare|Commentaires|Comentarios|says:",
    "side": "Related articles|Most read|You may also like|Recent posts|Tags|Categories|Popular|Archives|Read more|Follow us",
}
PHRASES = {k: v.split("|") for k, v in PHRASES.items()}
LETTERS = ["a e i o u th er an re on in st nd ha", "de la é è ou au eux que tion ment", "sch ung der ie ö ü ß ein ver", "os ción ar ñ el en do ó ll", "ka to mi ra shi ne", "да не то ри ов ст"]


class Writer:
    def __init__(self, seed: int):
        self.rng = random.Random(seed)
        r = self.rng
        self.syllables = r.choice(LETTERS).split()
        self.words = ["".join(r.choice(self.syllables) for _ in range(r.choice((1, 1, 2, 2, 3, 4)))) for _ in range(120)]
        self.noise = r.random() < 0.15
        self.names = r.random() > 0.07  # some pages name nothing
        self.semantic = r.random() < 0.65

    def run(self, lo: int, hi: int) -> str:
        r, out = self.rng, []
        for _ in range(r.randint(lo, hi)):
            w = r.choice(self.words)
            out.append(w + r.choice(("$$$", "&amp;&amp;&amp;", "***", "###", "!!")) if self.noise and r.random() < 0.8 else w)
        text = " ".join(out)
        if r.random() < 0.05:
            text = text.upper()
        if r.random() < 0.04:  # the same word or line again and again
            text = " ".join([text.split(" ")[0]] * r.randint(5, 40))
        return text[:1].upper() + text[1:] + (r.choice((".", ".", ".", "!", "?", "")) if hi > 6 else "")

    def name(self, kind: list[str], plain: float = 0.15) -> str:
        r = self.rng
        if not self.names:
            return r.choice(("", f' class="{r.choice("abcdefxyz")}{r.randint(1, 99)}"'))
        if r.random() < plain:
            kind = PLAIN
        word = r.choice(kind)
        form = r.random()
        if form < 0.3:
            word = f"{r.choice(PLAIN)}-{word}"
        elif form < 0.5:
            word = f"{word}-{r.choice(('list', 'item', 'box', 'area', 'wrap', 'inner', 'section', str(r.randint(1, 9))))}"
        attribute = r.choice(("class", "class", "class", "id"))
        return f' {attribute}="{word}"'

    def say(self, kind: str, lo: int = 1, hi: int = 6) -> str:
        r = self.rng
        return REST + (r.choice(PHRASES[kind]) if r.random() < 0.35 else self.run(lo, hi))

    def links(self, kind: str, n: int) -> str:
        r = self.rng
        anchors = [f'<a href="/{r.choice(self.words)}">{self.say(kind, 1, 3)}</a>' for _ in range(n)]
        style = r.random()
        if style < 0.6:
            return "<ul>" + "".join(f"<li>{a}{r.choice(('</li>', '</li>', ''))}" for a in anchors) + "</ul>"
        if style < 0.8:
            return r.choice((" | ", " ", " · ")).join(anchors)
        return "".join(f"<div>{a}</div>" for a in anchors)

    def box(self, tag: str, kind: list[str], inner: str, plain: float = 0.15) -> str:
        if self.semantic and tag:
            return f"<{tag}{self.name(kind, plain) if self.rng.random() < 0.4 else ''}>{inner}</{tag}>"
        return f"<div{self.name(kind, plain)}>{inner}</div>"

    def prose(self, label: str, n: int) -> str:
        """n blocks of running text."""
        r, out = self.rng, []
        unclosed = r.random() < 0.2
        for k in range(n):
            text = label + self.run(1, r.choice((6, 25, 60, 120)))
            kind = r.random()
            if kind < 0.07:
                out.append(f"<h{r.randint(2, 4)}>{label + self.run(1, 7)}</h{2 if r.random() < .05 else 3}>" if r.random() < 0.3 else f"<h2>{label + self.run(1, 7)}</h2>")
            elif kind < 0.12:
                out.append("<ul>" + "".join(f"<li>{label + self.run(1, 14)}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
            elif kind < 0.15:
                out.append(f"<blockquote>{text}</blockquote>")
            elif kind < 0.17:
                out.append(f"<pre>{text}</pre>")
            elif kind < 0.2:
                out.append("<table>" + "".join(f"<tr><td>{label + self.run(1, 3)}</td><td>{label + self.run(1, 3)}</td></tr>" for _ in range(3)) + "</table>")
            elif kind < 0.27:
                words = text.split(" ")
                i = r.randrange(len(words))
                words[i] = (label if words[i].startswith(label) else "") + f"<a href='#'>{words[i].lstrip(label)}</a>"
                out.append(f"<p>{' '.join(words)}</p>")
            elif kind < 0.36:
                out.append(f"<p><b>{text}<br>")
            elif kind < 0.4:
                out.append(f"<p><em>{text}</em> {self.run(1, 9)}</p>")
            elif kind < 0.44:
                out.append(f"<div>{text}</div>")
            else:
                out.append(f"<p>{text}" + ("" if unclosed else "</p>"))
        return "".join(out)

    def comments(self) -> str:
        r, out = self.rng, [f"<h3>{self.say('comment', 1, 3)}</h3>"]
        for _ in range(r.randint(1, 6)):
            who = r.choice(("<b>{}</b>", "<cite>{}</cite>", "<span class='user'>{}</span>", "<div class='comment-author'>{}</div>")).format(self.say("comment", 1, 2))
            out.append(f"<{(t := r.choice(('li', 'div', 'article')))}{self.name(COMMENT, 0.1)}>{who}{self.prose(REST, r.randint(1, 3))}</{t}>")
        return f"<{(t := r.choice(('section', 'div', 'ol')))}{self.name(COMMENT, 0.02)}>{''.join(out)}</{t}>"

    def form(self) -> str:
        r = self.rng
        fields = "".join(f"<label>{self.say('form', 1, 2)}</label><input>" for _ in range(r.randint(1, 3)))
        return f"<form{self.name(FORM)}>{'<p>' + self.say('form', 3, 12) + '</p>' if r.random() < .5 else ''}{fields}<button>{self.say('form', 1, 1)}</button></form>"

    def ad(self) -> str:
        r = self.rng
        return f"<{(t := r.choice(('div', 'div', 'div', 'aside', 'ins', 'section')))}{self.name(AD, 0.03)}>{r.choice(('', '<p>'))}{self.say('ad', 2, 25)}{r.choice(('', ' <a href=x>' + self.say('ad', 1, 2) + '</a>'))}</{t}>"

    def notice(self) -> str:
        r = self.rng
        return f"<{(t := r.choice(('div', 'div', 'section', 'aside')))}{self.name(NOTICE, 0.03)}>{r.choice(('', '<p>'))}{self.say('notice', 4, 25)}{'<button>' + self.say('form', 1, 2) + '</button>' if r.random() < .6 else ''}</{t}>"

    def side(self) -> str:
        r, out = self.rng, []
        for _ in range(r.randint(1, 3)):
            head = f"<h3>{self.say('side', 1, 3)}</h3>" if r.random() < 0.8 else ""
            out.append(f"<div{self.name(SIDE)}>{head}{r.choice((self.links('side', r.randint(2, 6)), '<p>' + self.say('side', 5, 30) + '</p>'))}</div>")
        return self.box("aside", SIDE, "".join(out), 0.05)

    def page(self) -> str:
        r = self.rng
        main = self.prose(MAIN, r.choice((0, 1, 1, 2, 3, 5, 8, 14)))
        if r.random() < 0.25 and main:
            cut = main.find("</p>", r.randrange(len(main))) + 4
            if cut > 4:
                main = main[:cut] + r.choice((self.ad, self.side, self.notice))() + main[cut:]
        title = f"<h1>{MAIN + self.run(1, 9)}</h1>" if r.random() < 0.9 else ""
        if title and r.random() < 0.1:
            title = f"<header>{title}</header>"
        if r.random() < 0.12:
            title += f"<div{self.name(SHARE, 0.05)}>{self.links('side', 3)}</div>"
        comments = self.comments() if r.random() < 0.3 else ""
        inside = comments if r.random() < 0.3 else ""
        if r.random() < 0.7:
            article = f"<article{self.name(CONTENT) if r.random() < .3 else ''}>{title}{main}{inside}</article>"
        else:
            article = f"<{(t := r.choice(('div', 'div', 'section', 'main')))}{self.name(CONTENT, 0.05)}>{title}{main}{inside}</{t}>"
        if r.random() < 0.3:
            article = f"<main>{article}</main>" if r.random() < 0.6 else f"<div{self.name(PLAIN)}>{article}</div>"
        if not inside:
            article += comments
        before = [f'<nav>{self.links("nav", r.randint(2, 8))}</nav>' if r.random() < 0.6 else self.box("nav", NAV, self.links("nav", r.randint(2, 9)))] if r.random() < 0.92 else []
        if r.random() < 0.45:
            inner = f"<{(t := r.choice(('a', 'div', 'h2', 'p', 'h1') if r.random() < .5 else ('a', 'div', 'span')))}>{self.say('nav', 1, 4)}</{t}>" + (f"<p>{self.say('nav', 3, 10)}</p>" if r.random() < 0.5 else "") + (self.form() if r.random() < 0.3 else "")
            before.insert(r.randint(0, len(before)), self.box("header", HEADER, inner, 0.05))
        for chance, part in ((0.55, self.ad), (0.3, self.notice), (0.25, self.side), (0.15, self.form)):
            if r.random() < chance:
                before.insert(r.randint(0, len(before)), part())
        after = [p() for chance, p in ((0.3, self.side), (0.25, self.ad), (0.2, self.notice), (0.2, self.form)) if r.random() < chance]
        r.shuffle(after)
        if r.random() < 0.93:
            inner = r.choice(("&copy; ", "", "© ")) + self.say("footer", 2, 25) + (self.links("footer", r.randint(1, 5)) if r.random() < 0.4 else "")
            if r.random() < 0.4:
                inner = f"<p>{inner}</p>"
            after.append(f"<footer>{inner}</footer>" if r.random() < 0.5 else self.box("footer", FOOTER, inner, 0.03))
        whole = "".join(before) + article + "".join(after)
        if r.random() < 0.2:
            whole = f"<div{self.name(PLAIN, 1)}>{whole}</div>"
        return f"<html><head><title>{self.run(1, 8)}</title></head><body>{whole}" + ("</body></html>" if r.random() < 0.7 else "")


def labelled_page(seed: int) -> tuple[list[Block], list[int]]:
    """Blocks of an invented page without marks, and 1 for main text."""
    found, labels = [], []
    for b in blocks(Writer(seed).page()):
        marks = b.text.count(MAIN), b.text.count(REST)
        text = " ".join(b.text.replace(MAIN, "").replace(REST, "").split())
        if text:
            found.append(Block(text, b.inside, min(b.linked, len(text))))
            labels.append(int(marks[0] > marks[1] or (marks == (0, 0) and bool(labels) and labels[-1] == 1)))
    return found, labels
