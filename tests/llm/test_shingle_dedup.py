import random

import numpy as np

from minimax_match.llm import shingle_dedup as sd

SCHEMA = "doc_id long, text string, source string"


def brute_sets(texts):
    found = []
    for t in texts:
        words = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "").encode().split()
        found.append({tuple(words[i : i + 5]) for i in range(len(words) - 4)} or {tuple(words)})
    return found


def similar(a, b):
    return 5 * len(a & b) >= 4 * len(a | b)


def brute_kept(rows):
    """Rows that stay, and the number of similar pairs."""
    sets, label, pairs = brute_sets([t for _, t in rows]), list(range(len(rows))), []
    for i in range(len(rows)):
        for j in range(i):
            if 5 * min(len(sets[i]), len(sets[j])) >= 4 * max(len(sets[i]), len(sets[j])) and similar(sets[i], sets[j]):
                pairs.append((j, i))
                old, new = label[i], label[j]
                label = [new if x == old else x for x in label]
    least = {}
    for (d, _), c in zip(rows, label):
        least[c] = min((d is None, d or 0), least.get(c, (True, 1 << 60)))
    return sorted((x[1] if not x[0] else None for x in least.values()), key=repr), len(pairs)


def kept(spark, rows):
    docs = spark.createDataFrame([(d, t, "x") for d, t in rows], SCHEMA)
    return sorted((r.doc_id for r in sd.drop_similar(docs).collect()), key=repr)


def edited(rng, words, changes):
    words = list(words)
    for i in rng.sample(range(len(words)), changes):
        words[i] = f"new{rng.randrange(10**9)}"
    return " ".join(words)


def test_far_fingerprints_of_similar_texts_are_found(spark):
    """Copies at every similarity around the threshold, most with fingerprints more than three bits apart."""
    rng = random.Random(3)
    rows = []
    for g in range(12):
        words = [f"w{rng.randrange(3000)}" for _ in range(rng.randrange(60, 700))]
        rows += [(100 * g + k, edited(rng, words, len(words) * k // 240)) for k in range(9)]
    want, pairs = brute_kept(rows)
    assert pairs > 100 and kept(spark, rows) == want


def test_bounds_and_short_texts(spark):
    a = [f"a{i}" for i in range(13)]  # nine shingles; one word more or less at the end
    rows = [(1, None), (2, ""), (3, " \n"), (4, "one"), (5, "ONE"), (6, "one two"), (7, " ".join(a)), (8, " ".join(a[:12])), (9, " ".join(a[:10])), (10, " ".join(a[:11]))]
    rows += [(None, "no id"), (20, "no  ID"), (7, "again"), (7, "again")]
    assert kept(spark, rows) == brute_kept([(d, t) for d, t in rows[:-1]])[0]
    assert kept(spark, []) == []


def test_given_documents_against_brute_force(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    words = [r[1].split() for r in rows if r[1] and len(r[1].split()) > 100][:20]
    rng = random.Random(5)
    rows += [(10_000 + 10 * i + k, edited(rng, w, 1 + len(w) * k // 100)) for i, w in enumerate(words) for k in range(4)]
    assert kept(spark, rows) == brute_kept(rows)[0]


def test_a_passage_that_all_share_links_nobody(spark):
    rng = random.Random(7)
    line = [f"c{i}" for i in range(40)]
    rows = [(i, " ".join(line + [f"w{rng.randrange(500)}" for _ in range(rng.randrange(3, 60))])) for i in range(80)]
    assert kept(spark, rows) == brute_kept(rows)[0]


def test_recall_at_the_threshold():
    """Signatures of sets of similarity 0.8 share a key far more often than any corpus has pairs there."""
    rng = np.random.default_rng(1)
    missed = 0
    for _ in range(3000):
        values = rng.integers(-(2**63), 2**63 - 1, 90)
        missed += not len(np.intersect1d(sd.signature_keys(values[:80]), sd.signature_keys(np.r_[values[:72], values[82:]])))
    assert missed == 0  # 72 of 88: one miss in two million
    far = sum(bool(len(np.intersect1d(sd.signature_keys(v[:90]), sd.signature_keys(v[70:160])))) for v in rng.integers(-(2**63), 2**63 - 1, (500, 160)))
    assert far <= 25  # 20 of 160 shared


def test_fingerprints_of_similar_sets_are_close():
    rng = np.random.default_rng(4)
    bits = lambda a, b: sum(int(x).bit_count() for x in (sd.fingerprint(a) ^ sd.fingerprint(b)).view(np.uint64))
    for n in (16, 17, 18, 27, 90, 300, 1000):
        for _ in range(150):
            v = rng.integers(-(2**63), 2**63 - 1, 2 * n)
            both = -(-8 * n // 9)  # similarity 0.8 or a little more
            a, b = v[:n], np.r_[v[:both], v[n : 2 * n - both]]
            assert len(np.intersect1d(a, b)) / len(np.union1d(a, b)) >= 0.8 and bits(a, b) <= sd.most_bits(0.8)
            assert bits(v[:n], v[: -(-8 * n // 10)]) <= sd.most_bits(0.8)
    for few, many in ((4, 5), (5, 6), (6, 7), (7, 8), (8, 9), (8, 10), (9, 11), (12, 15)):
        for _ in range(150):
            v = rng.integers(-(2**63), 2**63 - 1, many)
            assert bits(v[:few], v) <= sd.most_bits(0.8, 1.25) < 256
    v = rng.integers(-(2**63), 2**63 - 1, 400)
    assert bits(v[:300], v[100:]) > sd.most_bits(0.8)  # similarity a half


def test_steps_do_not_matter(monkeypatch):
    values = np.random.default_rng(2).integers(-(2**63), 2**63 - 1, 1000)
    whole, bits = sd.signature_keys(values), sd.fingerprint(values)
    monkeypatch.setattr(sd, "SKETCH_STEP", 7)
    assert np.array_equal(bits, sd.fingerprint(values))
    assert np.array_equal(whole, sd.signature_keys(values)) and len(set(whole.tolist())) == 50


def test_wide_fingerprints_of_similar_sets_are_close():
    rng = np.random.default_rng(6)
    bits = lambda a, b: sum(int(x).bit_count() for x in (a ^ b).view(np.uint64))
    limit = sd.most_bits(0.8, words=sd.WIDE_WORDS)
    for n in (16, 27, 90, 300):
        for _ in range(100):
            v = rng.integers(-(2**63), 2**63 - 1, 2 * n)
            both = -(-8 * n // 9)  # similarity 0.8 or a little more
            a, b = (sd.fingerprint(x, words=sd.WIDE_WORDS) for x in (v[:n], np.r_[v[:both], v[n : 2 * n - both]]))
            assert bits(a, b) <= limit
    for few, many in ((4, 5), (8, 10), (12, 15)):
        for _ in range(100):
            v = rng.integers(-(2**63), 2**63 - 1, many)
            assert bits(*(sd.fingerprint(x, words=sd.WIDE_WORDS) for x in (v[:few], v))) <= sd.most_bits(0.8, 1.25, words=sd.WIDE_WORDS)
    v = rng.integers(-(2**63), 2**63 - 1, 500)
    far = [sd.fingerprint(x, words=sd.WIDE_WORDS) for x in (v[:400], v[80:480])]
    assert bits(*far) > limit  # similarity two thirds
