import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_match.llm import simhash

SCHEMA = "doc_id long, text string, fp string, node long"


def brute_fingerprint(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)
    words = [w for w in low.encode().split()]
    shingles = [words[i : i + 3] for i in range(len(words) - 2)] or ([words] if words else [])
    hashes = [xxhash.xxh64_intdigest(b" ".join(s), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(rows):
    ids = [(d, brute_fingerprint(t or "")) for d, t in rows]
    label = list(range(len(ids)))
    changed = True
    while changed:
        changed = False
        for i, (_, a) in enumerate(ids):
            for j, (_, b) in enumerate(ids):
                if (a ^ b).bit_count() <= 3 and label[i] > label[j]:
                    label[i], changed = label[j], True
    least = {}
    for (d, _), c in zip(ids, label):
        if d is not None:
            least[c] = min(d, least.get(c, d))
    return sorted(((d, f"{f:016x}", least.get(c)) for (d, f), c in zip(ids, label)), key=repr)


def run(spark, rows):
    docs = spark.createDataFrame([(d, t, "x", 1) for d, t in rows], SCHEMA)
    return sorted(
        ((r.doc_id, f"{r.fp & (1 << 64) - 1:016x}", r.component_id) for r in simhash.near_duplicates(docs).collect()), key=repr
    )


def test_small_cases(spark):
    rows = [
        (5, None), (1, ""), (2, " \t\n"), (3, "one"), (4, "One"), (6, "one two"), (7, "a b c"), (8, "a b c"), (8, "a b c"),
        (None, "a b c"), (9, "Ä ö ß"), (10, "ä ö ß"), (11, "x " * 30000),
    ]
    assert run(spark, rows) == brute_components(rows)


def test_empty_table(spark):
    assert run(spark, []) == []


def test_given_documents_against_brute_force(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    words = rows[3][1].split()
    rows += [(1000 + i, " ".join(words[:i] + ["changed"] + words[i + 1 :])) for i in range(40)]
    assert run(spark, rows) == brute_components(rows)


def brute_links(fps):
    label = {f: f for f in fps}
    changed = True
    while changed:
        changed = False
        for a in fps:
            for b in fps:
                if (a ^ b).bit_count() <= 3 and label[a] > label[b]:
                    label[a], changed = label[b], True
    return label


@pytest.mark.parametrize("cap", [8, 64, 2048])
def test_crowded_buckets_lose_no_link(spark, cap):
    rng = np.random.default_rng(1)
    fps = {int(rng.integers(0, 1 << 40)) for _ in range(30)}
    centre = int(rng.integers(0, 1 << 60))
    for _ in range(90):
        f = centre
        for b in rng.integers(0, 63, rng.integers(0, 6)):
            f ^= 1 << int(b)
        fps.add(f)
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    from minimax_match.plans.components import connected_components

    found = {r.node: r.component for r in connected_components(simhash.fingerprint_links(df, cap)).collect()}
    assert {f: found.get(f, f) for f in fps} == brute_links(sorted(fps))


@settings(max_examples=60, deadline=None)
@given(st.text(st.characters(codec="utf-8"), max_size=60))
def test_fingerprint(text):
    assert simhash.fingerprint(text.encode()) & (1 << 64) - 1 == brute_fingerprint(text)


def test_chunks_do_not_matter(monkeypatch):
    data = ("alpha beta gamma delta " * 50).encode()
    whole = simhash.fingerprint(data)
    monkeypatch.setattr(simhash, "CHUNK", 7)
    assert simhash.fingerprint(data) == whole
