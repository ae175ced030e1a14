import zlib

import numpy as np
from pyspark.sql import functions as F

from minimax_match.llm import toxicity as tx


def corpus(n=240, seed=5):
    rng = np.random.default_rng(seed)
    common = ["the", "and", "river", "house", "green", "walk", "paper", "stone", "light", "water"]
    rows, labels = [], []
    for i in range(n):
        toxic = i % 4 == 0
        words = list(rng.choice(common, 40))
        if toxic:
            for k in rng.integers(0, 40, 5):
                words[k] = rng.choice(["vilescum", "vilewretch", "dolt"]) + rng.choice(["", "s", "er"])
        rows.append((i, " ".join(words)))
        labels.append((i, int(toxic)))
    return rows, labels


def test_held_out_accuracy(spark):
    rows, labels = corpus()
    docs = spark.createDataFrame([(d, t, 0.5, 1) for d, t in rows], "doc_id long, text string, score double, __id int")
    marks = spark.createDataFrame([*labels, (5, None), (None, 1), (9999, 1)], "doc_id long, toxic int")
    scored = tx.score_toxicity(docs, tx.fit(docs, marks))
    truth = dict(labels)
    out = [(r.score, truth[r.doc_id]) for r in scored.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 == 2]
    assert len(out) > 30 and all((s >= 0.3) == bool(y) for s, y in out)
    kept = tx.drop_toxic(docs, marks)
    assert kept.columns == docs.columns and kept.count() == 180


def test_held_out_rows_and_other_columns_teach_nothing(spark):
    rows, labels = corpus()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    flipped = [(d, 1 - y if zlib.crc32(str(d).encode()) % 4 == 2 else y) for d, y in labels]
    a, b = (tx.fit(docs, spark.createDataFrame(x, "doc_id long, toxic int")) for x in (labels, flipped))
    assert a.model.gram == b.model.gram and a.curve.tolist() == b.curve.tolist()


def test_edges(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "?!"), (None, "a b"), (4, "x" * 100000), (4, "y " * 50000)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, toxic int")
    one = spark.createDataFrame([(4, 1)], "doc_id long, toxic int")
    for labels in (none, one):
        got = tx.score_toxicity(docs, tx.fit(docs, labels)).collect()
        assert len(got) == 6 and all(0 <= r.score <= 1 for r in got)
    assert tx.score_toxicity(docs.where("false"), tx.fit(docs.where("false"), one)).count() == 0
    held = {r.doc_id: r.h for r in docs.select("doc_id", tx.held_out(F.col("doc_id")).alias("h")).collect()}
    assert held[1] == (zlib.crc32(b"1") % 4 == 2)


def test_chunks_do_not_matter(monkeypatch):
    model = tx.RatioModel(["bad worse"] * 5, ["good better"] * 5)
    text = "bad good  better \n worse unseen " * 9
    whole = model.ratios(text)
    monkeypatch.setattr(tx, "CHUNK", 11)
    assert np.array_equal(model.ratios(text), whole) and len(whole) == 45
    assert model.ratios("bad Bad, bad good").tolist() == model.ratios("bad good").tolist()


def naive_probability(own, everyone, word, i, order):
    """The probability of letter i of a marked word, by the definitions and without tables."""

    def grams(texts):
        out = {}
        for t in texts:
            for w in set(tx.words(t)):
                w = f" {w} "
                for j in range(1, len(w)):
                    g = w[max(0, j - order + 1) : j + 1]
                    out[g] = out.get(g, 0) + 1
        return out

    levels = {order: {g: n for g, n in grams(everyone).items()}}
    tables = {order: {g: n for g, n in levels[order].items() if len(g) == order}}
    for k in range(order - 1, 0, -1):
        t = {g: n for g, n in levels[order].items() if len(g) == k}
        for g in tables[k + 1]:
            t[g[1:]] = t.get(g[1:], 0) + 1
        tables[k] = t

    def shared(g):
        if not g:
            return 1 / (len(tables[1]) + 1)
        t = tables[len(g)]
        here = {x: n for x, n in t.items() if x[:-1] == g[:-1]}
        once, twice = (sum(n == c for n in t.values()) for c in (1, 2))
        d = once / (once + 2 * twice) if once and twice else 0.5
        if not here:
            return shared(g[1:])
        return (max(here.get(g, 0) - d, 0) + d * len(here) * shared(g[1:])) / sum(here.values())

    g = word[max(0, i - order + 1) : i + 1]
    t = grams(own)
    here = {x: n for x, n in t.items() if x[:-1] == g[:-1]}
    if not here:
        return shared(g)
    total = sum(here.values())
    n = here.get(g, 0)  # counts of up to two are left to the shared model
    return max(n - 2, 0) / total + sum(min(n, 2) for n in here.values()) / total * shared(g)


def test_ratios_equal_the_definitions():
    rng = np.random.default_rng(3)
    stems = ["ab", "ba", "cab", "abra", "dab", "cc"]
    make = lambda n, favour: [" ".join(rng.choice(stems) + rng.choice(["", favour, "d"]) for _ in range(12)) for _ in range(n)]
    toxic, ordinary = make(7, "rr"), make(19, "d")
    for order in (3, 5, 8):
        model, counts = tx.RatioModel(toxic, ordinary, order), [tx.gram_counts(c, order) for c in (toxic, ordinary)]
        for w in ("abra", "cabrr", "abrard", "unseen", "dabd", "a"):
            marked = f" {w} "
            total = 0.0
            for i in range(1, len(marked)):
                p = [naive_probability(c, toxic + ordinary, marked, i, order) for c in (toxic, ordinary)]
                told = max(c[marked[max(0, i - order + 1) : i + 1]] for c in counts) > 2
                total += np.log(p[0] / p[1]) if told else min(0.0, np.log(p[0] / p[1]))
            assert abs(model.word(w) - total) < 1e-9


def test_probabilities_sum_to_one():
    grams = tx.gram_counts(["a b c a b", "abc abd b cab abcabcab", "abc abd ab", "abc"], 4)
    letters = {x for g in grams for x in g}
    one = tx.gram_counts(["abc abd", "abc ab", "abc", "abc abd", "ab ba"], 4)
    own = tx.ClassCounts(one, {g for g, n in one.items() if n > 2})
    for h in {g[:-1] for g in grams}:
        shared = tx.SharedBackoff([grams], {h + x for x in letters}, 4).of
        left = 1 - sum(shared[h + x] for x in letters)  # of letters never seen
        assert -1e-9 < left < 0.2
        assert abs(sum(own.probability(h + x, shared[h + x]) for x in letters) + left * own.backoff(h) - 1) < 1e-9


def test_the_order_of_texts_and_a_long_clean_text_do_not_matter():
    rows, labels = corpus()
    split = [[t for (_, t), (_, y) in zip(rows, labels) if y == k] for k in (1, 0)]
    a, b = tx.ToxicityModel(*split), tx.ToxicityModel(*(s[::-1] for s in split))
    assert a.model.gram == b.model.gram and a.curve.tolist() == b.curve.tolist()
    clean = " ".join(t for t, (_, y) in zip((t for _, t in rows), labels) if not y)
    assert a.score(clean[:6000]) < 0.3 < a.score(clean[:3000] + " vilescums dolts " + clean[3000:6000])


def test_the_bounds_of_the_sample(spark):
    rows, labels = corpus()
    docs = spark.createDataFrame([*rows, (0, "short"), (0, None)], "doc_id long, text string")
    marks = spark.createDataFrame([*labels, (0, 0)], "doc_id long, toxic int")
    whole = tx.fit(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int"))
    assert tx.fit(docs, marks).model.gram == whole.model.gram  # repeated ids add no text
    few = tx.fit(docs, marks, fit_chars=4000)
    assert len(few.model.gram) < len(whole.model.gram)
    assert tx.fit(docs, marks, per_class=0).model.gram == {}
