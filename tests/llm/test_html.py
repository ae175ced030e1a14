import html
import re

import numpy as np
import pytest

from minimax_match.llm import html_extract as hx
from minimax_match.llm.html_blocks import blocks
from minimax_match.llm.html_training import labelled_page


def test_blocks():
    page = (
        "<!DOCTYPE html><head><title>t</title><style>p{}</style></head><body><!-- c > --><p>a &amp; b<br>c<p><b>d</b>e &lt;i&gt;\n\n f"
        "<script>var x='</p>'</script>g<a href='x>y' class=\"Top-Nav\">link</a><ul><li>1<li>2</ul>1 < 2 &copy &nope; <td hidden>h"
    )
    got = [(b.text, b.path, b.linked) for b in blocks(page)]
    assert got == [
        ("a & b c", ("body", "p"), 0), ("de <i> f", ("body", "p", "b"), 0), ("glink", ("body", "p"), 4), ("1", ("body", "ul", "li"), 0),
        ("2", ("body", "ul", "li"), 0), ("1 < 2 © &nope;", ("body",), 0), ("h", ("body", "td.hidden"), 0),
    ]


@pytest.mark.parametrize("page", ["", "<", "</", "<!--", "<script>", "<p", "a<b c='", "<html><head>x", "&#0;&#x110000;", "<" * 500, "<div>" * 3000 + "x"])
def test_broken_pages(page):
    for b in blocks(page):
        assert b.text


@pytest.fixture(scope="module")
def labeller():
    return hx.trained()


def test_held_out_accuracy(labeller):
    pages = [labelled_page(10**6 + i) for i in range(300)]
    scores = labeller.scores([b for b, _ in pages])
    right = np.concatenate([(s >= 0.5) == np.array(y) for s, (_, y) in zip(scores, pages)])
    assert right.mean() > 0.99


def test_gradient():
    pages = [labelled_page(i)[0][:n] for i, n in enumerate((3, 5))]
    labels = [np.array([1, 0, 1.0], np.float32), np.array([0, 0, 1, 1, 0], np.float32)]
    net = hx.Labeller().train([hx.vectors(p) for p in pages], labels, passes=200, batch=2)
    assert all(((s >= 0.5) == y).all() for s, y in zip(net.scores(pages), labels))


def test_parts_of_long_pages_do_not_matter(labeller, monkeypatch):
    pages = [labelled_page(i)[0] for i in range(9)] + [[]]
    whole = labeller.scores(pages)
    monkeypatch.setattr(hx, "BATCH_BLOCKS", 7)
    assert all(np.allclose(a, b, atol=1e-5) for a, b in zip(whole, labeller.scores(pages)))
    monkeypatch.setattr(hx, "TEXT_STEP", 5)
    assert all((hx.vectors(p) == hx.vectors(p)).all() for p in pages)


def test_nothing_of_a_block_is_cut(monkeypatch):
    deep = "<div>" * 250 + "<nav class='" + "x " * 30 + "promo'>a</nav>" + "</div>" * 250 + "<p>b"
    a, b = blocks(deep)
    assert len(a.path) == 251 and a.path[-1].endswith(".promo") and b.path == ("p",)
    late, other = (blocks("<p>" + "the " * 5000 + w)[0] for w in ("cookie", "river"))
    assert (hx.vectors([late]) != hx.vectors([other])).any()
    text = "many words of one block " * 40
    monkeypatch.setattr(hx, "TEXT_STEP", 7)
    assert hx._word_shares(text.strip())[1] == 200
    n = 100_000
    assert len(blocks("<div>x" * n + "</b>" * n + "</div>" * n)) == n


def test_given_pages(spark, sf, labeller):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r.page_id: r.text for r in hx.extract_text(pages, labeller=labeller).collect()}
    for r in pages.collect():
        article = re.search(r"<article>(.*?)(?:</article>|$)", r.html, re.S)[1]
        assert got[r.page_id] == " ".join(html.unescape(re.sub(r"<[^>]*>", " ", article)).split())


def test_table(spark, labeller):
    nav = "<nav><a href=/>Home</a> <a href=/x>News</a></nav>"
    long = "word " * 200_000
    rows = [(1, None, "u"), (2, "", "u"), (3, nav, None), (4, f"{nav}<article><h1>T</h1><p>{long}</p></article>", "u"), (None, f"{nav}<article><h1>T</h1><p>x</p></article>", "u")]
    docs = spark.createDataFrame(rows, "page_id long, html string, text string")
    got = {r.page_id: r.text for r in hx.extract_text(docs, labeller=labeller).collect()}
    assert got == {1: "", 2: "", 3: "", 4: f"T {long.strip()}", None: "T x"}
    assert hx.extract_text(docs.where("false"), labeller=labeller).count() == 0
