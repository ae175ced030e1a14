import hashlib
import re

import duckdb
import pytest

from minimax_match.llm import exact_dedup as ed
from minimax_match.llm import source_mix as sm
from minimax_match.llm import url_filter as uf
from minimax_match.llm.registry import oracle_sql, queries

SCHEMA = "doc_id long, text string, source string, row int, name string, size int"


def table(spark, rows):
    return spark.createDataFrame([(*r, 1, "n", 2) for r in rows], SCHEMA)


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_against_sql(spark, sf, name):
    got = queries()[name](spark, sf)
    con = duckdb.connect()
    for t in ("documents", "pages", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    cur = con.execute(oracle_sql()[name])
    columns = [d[0] for d in cur.description]
    assert sorted(map(repr, map(tuple, got.select(*columns).collect()))) == sorted(map(repr, cur.fetchall()))


def norm(text):
    return re.sub(r"[\x20\x09-\x0D]+", " ", text or "")


DOCS = [
    (3, "a b", "x"), (1, "a \t\n b", "x"), (2, None, None), (4, "", "x"), (5, "z" * 9000, "y"), (6, "z" * 9000, "y"),
    (7, "z" * 8999, "y"), (None, "a b", "x"), (8, " " * 5000, "y"), (9, "é" * 3000 + "x", "z"), (10, "x" + "é" * 3000, "z"), (11, "q", "q"), (11, "q", "q"),
]


@pytest.mark.parametrize("block", [1, 7, 2048])
def test_exact_dedup(spark, block):
    groups = {}
    for d, t, _ in DOCS:
        groups.setdefault(norm(t), []).append(d)
    want = []
    for t, ids in groups.items():
        least = min((i for i in ids if i is not None), default=None)
        kept = [i == least for i in ids]
        kept = [k and kept.index(True) == n for n, k in enumerate(kept)]
        want += [(i, least, len(ids), k, hashlib.sha256(t.encode()).hexdigest()) for i, k in zip(ids, kept)]
    docs = DOCS if block > 1 else [r for r in DOCS if len(r[1] or "") < 100]
    want = [w for w in want if w[4] in {hashlib.sha256(norm(t).encode()).hexdigest() for _, t, _ in docs}]
    got = [tuple(r) for r in ed.exact_dedup(table(spark, docs), block_bytes=block).collect()]
    assert sorted(got, key=repr) == sorted(want, key=repr)
    assert ed.exact_dedup(table(spark, [])).count() == 0


def test_many_copies_are_named_by_broadcast(spark, monkeypatch):
    monkeypatch.setattr(ed, "HOT_ROWS", 3)
    rows = [(i, "copy " * 2000 if i % 2 else f"single {i}", "s") for i in range(40)]
    got = {r.doc_id: (r.keep_id, r.group_size, r.kept) for r in ed.exact_dedup(table(spark, rows), block_bytes=64).collect()}
    assert got == {i: (1, 20, i == 1) if i % 2 else (i, 1, True) for i in range(40)}


def test_drop_exact_duplicates(spark):
    got = ed.drop_exact_duplicates(table(spark, DOCS))
    assert got.columns == table(spark, []).columns
    assert sorted((r.doc_id, norm(r.text)[:9]) for r in got.collect()) == sorted(
        {(min(d for d, u, _ in DOCS if d is not None and norm(u) == norm(t)), norm(t)[:9]) for _, t, _ in DOCS}
    )


def test_mix_targets(spark):
    sources = spark.createDataFrame([("a", 10), ("b", 100), ("c", 1000), (None, 5), ("d", 0)], "source string, source_size long")
    got = {r.source: r.target for r in sm.water_fill(sources).collect()}
    # weights: a 5, b 2, c 1, d 5, null 2; a, d and null are capped, then b; c takes what is left
    assert got == {"a": 30, "d": 0, None: 15, "b": 300, "c": 1115 - 345}


def test_mix(spark):
    docs = [(i, "w " * (i % 7), "s" + str(i % 3 if i % 2 else 0)) for i in range(300)] + [(300, None, None), (None, "x y", None), (4, "w w w w", "s0"), (4, "w w w w", "s0")]
    got = sm.mix_sources(table(spark, docs)).collect()
    assert len(got) == len(docs) and all(r.taken <= 3 * r.size and r.taken == r.size * r.repetitions for r in got)
    taken, target = {}, {}
    for r in got:
        taken[r.source] = taken.get(r.source, 0) + r.taken
        target[r.source] = r.target
    assert all(abs(taken[s] - target[s]) <= 4 for s in taken)
    assert sorted(got, key=repr) == sorted(sm.mix_sources(table(spark, docs).repartition(7)).collect(), key=repr)
    assert sm.mix_sources(table(spark, [])).count() == 0
    times = {r.doc_id: r.repetitions for r in got if r.doc_id not in (4, None)}
    rows = sm.mixed_documents(table(spark, docs)).where("doc_id <> 4").collect()
    assert sorted(r.doc_id for r in rows) == sorted(d for d, n in times.items() for _ in range(n))


def test_no_document_is_repeated_more_than_the_cap(spark):
    docs = [(i, "", "small") for i in range(5)] + [(5, "a b", "small"), (6, None, "small")] + [(i, "w " * 50, "large") for i in range(7, 60)] + [(60, "", "empty")]
    got = {r.doc_id: r for r in sm.mix_sources(table(spark, docs)).collect()}
    assert got[5].target == 6 and max(r.repetitions for r in got.values()) == 3
    rows = [r.doc_id for r in sm.mixed_documents(table(spark, docs)).collect()]
    assert {rows.count(i) for i in range(7)} == {3} and rows.count(60) <= 3


def test_urls(spark):
    urls = {
        1: ("http://Blog.Example.COM/en/7?x", "blog.example.com", "/en/7", "example.com/en/7", "allow"),
        2: ("http://example.com/en/8", "example.com", "/en/8", "com/en/", "block"),
        3: ("https://notexample.com#/en/7", "notexample.com", "", None, "allow"),
        4: (None, "", "", None, "allow"),
        5: ("no scheme", "", "", None, "allow"),
        6: ("x://a.net/de/81#y", "a.net", "/de/81", "net/de/", "allow"),
        7: ("x://a.example.net/de/81", "a.example.net", "/de/81", "example.net/de/8", "block"),
        8: ("ftp://org/es/", "org", "/es/", "org/es/", "block"),
    }
    pages = spark.createDataFrame([(k, v[0], "h", "v") for k, v in urls.items()], "page_id long, url string, host string, rule string")
    outcomes = spark.createDataFrame([(1, 0), (3, None)], "id long, bad int")
    got = {r.page_id: tuple(r)[1:5] for r in uf.filter_urls(pages, outcomes).collect()}
    assert got == {k: v[1:] for k, v in urls.items()}
    assert uf.filter_urls(pages.where("false"), outcomes).count() == 0


def test_rules_are_those_of_the_contract(spark):
    listed = "block com/en/, allow example.com/en/7, allow net/de/, block example.net/de/8, block org/es/"
    assert ", ".join(f"{verdict} {rule}" for verdict, rule in uf.RULES) == listed
    for entry in listed.split(", "):
        verdict, rule = entry.split(" ")
        assert f"'rule': '{rule}', 'verdict': '{verdict}'" in uf.OP7_SQL
    # a host with bad pages only: the rule still allows
    pages = spark.createDataFrame([(i, f"http://a.net/de/{i}") for i in range(50)], "page_id long, url string")
    outcomes = spark.createDataFrame([(i, 1) for i in range(50)], "id long, bad int")
    assert {(r.rule, r.verdict) for r in uf.filter_urls(pages, outcomes).collect()} == {("net/de/", "allow")}


def test_reputation_is_shrunk(spark):
    hosts = [(f"h{i}.bad.com", 20, 20) for i in range(5)] + [(f"h{i}.good.com", 40, i % 2) for i in range(5)]
    hosts += [("new.bad.com", 0, 0), ("new.good.com", 0, 0), ("one.good.com", 1, 1), ("b.co.uk", 3, 1)]
    got = {r.host: r for r in uf.host_reputation(spark.createDataFrame(hosts, "host string, n long, bad long")).collect()}
    assert got["new.bad.com"].mean > 0.5 > got["new.good.com"].mean
    assert got["h0.bad.com"].lower > 0.5 > got["one.good.com"].lower
    assert got["new.good.com"].upper - got["new.good.com"].lower > got["h0.good.com"].upper - got["h0.good.com"].lower
