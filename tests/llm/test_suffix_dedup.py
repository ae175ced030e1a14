import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_match.llm import suffix_dedup as sd


def brute_spans(rows, length=50):
    first = {}
    for d, t in rows:
        t, d = (t or "").encode(), sd.LATE if d is None else d
        for i in range(len(t) - length + 1):
            w = t[i : i + length]
            first[w] = min(d, first.get(w, d))
    out = []
    for d, t in rows:
        t, key = (t or "").encode(), sd.LATE if d is None else d
        gone = bytearray(len(t))
        for i in range(len(t) - length + 1):
            if first[t[i : i + length]] < key:
                gone[i : i + length] = b"\1" * length
        spans, kept = [], bytes(b for b, g in zip(t, gone) if not g)
        for i, g in enumerate(gone):
            if g and (not i or not gone[i - 1]):
                spans.append([i, i])
            if g:
                spans[-1][1] = i + 1
        out.append((d, len(t), [tuple(s) for s in spans], kept))
    return sorted(out, key=repr)


def run(spark, rows, **options):
    docs = spark.createDataFrame([(d, t, 1) for d, t in rows], "doc_id long, text string, b int")
    found = sd.remove_repeats(docs, **options).collect()
    return sorted(((r.doc_id, r.n_bytes, [(s.start, s.stop) for s in r.spans], bytes(r.kept)) for r in found), key=repr)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.binary(max_size=40).map(lambda b: bytes(x % 3 for x in b)), min_size=1, max_size=8), st.integers(2, 9))
def test_kernel_against_brute_force(texts, length):
    owners = np.array([(7 * i) % 5 for i in range(len(texts))])
    want = []
    for t in texts:
        for i in range(len(t) - length + 1):
            w = t[i : i + length]
            want.append(min(o for o, u in zip(owners, texts) if w in u))
    flat = np.frombuffer(b"".join(texts), np.uint8)
    assert sd.least_owner(flat, np.array([len(t) for t in texts]), owners, length).tolist() == want


def test_contexts_cover_each_window_once(monkeypatch):
    rng = np.random.default_rng(3)
    sizes = np.array([0, 10, 49, 50, 51, 400, 0, 3000])
    data = rng.integers(0, 3, sizes.sum()).astype(np.uint8)
    data[600:1500] = np.tile(data[600:606], 150)
    whole = sd.window_contexts(data, np.cumsum(sizes))
    monkeypatch.setattr(sd, "BLOCK", 64)
    blocks = sd.window_contexts(data, np.cumsum(sizes))
    assert all((a == b).all() for a, b in zip(whole, blocks))
    start, windows, _, document = whole
    seen = np.concatenate([np.arange(a, a + n) for a, n in zip(start, windows)])
    begin = np.cumsum(sizes) - sizes
    assert seen.tolist() == [p for b, s in zip(begin, sizes) for p in range(b, b + s - 49)]


@pytest.mark.parametrize("options", [{}, {"batch_bytes": 3000, "shard_bytes": 700}])
def test_small_cases(spark, options):
    a, b = "the quick brown fox jumps over the lazy dog and runs away " * 3, "0123456789" * 30
    rows = [
        (1, a), (2, "x" + a + "y"), (3, a), (3, a), (4, None), (5, ""), (6, "é" * 40), (7, "é" * 40 + "é"), (None, a + b), (8, b),
        (9, b[:49]), (10, b[3:53]), (11, a[:80] + "|" + a[20:90]), (0, "unique text of no importance that is long enough here"),
    ]
    want = [(None if d == sd.LATE else d, *rest) for d, *rest in brute_spans(rows)]
    assert run(spark, rows, **options) == sorted(want, key=repr)
    assert run(spark, []) == []


def test_given_documents(spark, sf, monkeypatch):
    monkeypatch.setattr(sd, "KERNEL_BYTES", 2000)
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    assert run(spark, rows, batch_bytes=50000, shard_bytes=20000) == brute_spans(rows)
