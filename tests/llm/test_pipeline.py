import zlib

import corpus_pipeline as cp
from minimax_match.llm import packing, simhash, source_mix
from minimax_match.plans.tables import materialise


def corpus(spark):
    """Clean texts, exact and near copies, toxic texts, nulls and repeated rows over three sources."""
    common = "the river runs past green hills and old stone houses where people walk on quiet paths under tall trees".split()
    rows, labels = [], []
    for i in range(120):
        words = [common[(i * 7 + k * (i % 5 + 1)) % len(common)] + ("" if k % 3 else chr(97 + (i + k) % 26)) for k in range(60)]
        toxic = i % 6 == 0
        if toxic:
            for k in range(0, 60, 9):
                words[k] = "vilescum" + chr(97 + (i + k) % 26)
        rows.append((i, " ".join(words), "en", f"s{i % 3 if i % 2 else 0}"))
        labels.append((i, 1, int(toxic)))
    rows += [(200, rows[1][1], "en", "s0"), (201, rows[1][1].replace(" ", "\n"), "en", "s1"), (202, rows[2][1] + " end", None, None)]
    rows += [(203, None, "en", "s0"), (204, "", "en", "s0"), (None, "no id at all", "en", "s1"), (7, rows[7][1], "en", "s1"), (7, rows[7][1], "en", "s1")]
    docs = spark.createDataFrame([(*r, len(r[1] or "")) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    return docs, spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_stages(spark, tmp_path):
    docs, labels = corpus(spark)
    sf = str(tmp_path)
    docs.write.parquet(f"{sf}/documents.parquet")
    labels.write.parquet(f"{sf}/labels.parquet")
    now, ids = spark.read.parquet(f"{sf}/documents.parquet"), []
    for name, stage in cp.STAGES[:-1]:
        now = materialise(stage(spark, now, sf), "test-stage")
        assert now.columns == docs.columns, name
        ids.append(sorted((r.doc_id for r in now.select("doc_id").collect()), key=str))
    toxic, exact, near, mixed = ids
    held = [i for i in range(0, 120, 6)]
    assert not set(toxic) & set(held) and len(toxic) == docs.count() - len(held)
    assert 200 not in exact and 201 not in exact and {1, 2, 202, 203} <= set(exact) and 204 not in exact and exact.count(7) == 1
    assert 202 not in near and {1, 2} <= set(near) and set(near) <= set(exact) and len(near) == len(set(near))
    assert set(mixed) <= set(near) and max(map(mixed.count, mixed)) <= source_mix.MAX_EPOCHS
    packed = cp.STAGES[-1][1](spark, now, sf).collect()
    tokens = packing.TokenBytes(packing.default_vocabulary())
    text = {r.doc_id: r.text or "" for r in now.collect()}
    assert sorted((r.doc_id for r in packed if r.start == 0), key=str) == mixed
    for r in packed:
        part = (tokens.ids(text[r.doc_id]) + b"\1\0\0\0")[4 * r.start : 4 * (r.start + r.length)]
        assert zlib.crc32(part) == r.ids_crc32
    run = sorted(map(repr, cp.run(spark, sf).drop("sequence_id", "offset").collect()))
    assert run == sorted(map(repr, [r for r in cp.run(spark, sf).drop("sequence_id", "offset").collect()])) and len(run) == len(packed)


def test_empty_documents(spark, tmp_path):
    docs, labels = corpus(spark)
    docs.where("false").write.parquet(f"{tmp_path}/documents.parquet")
    labels.where("false").write.parquet(f"{tmp_path}/labels.parquet")
    assert cp.run(spark, str(tmp_path)).count() == 0


def test_names():
    assert [name for name, _ in cp.STAGES] == ["toxicity", "exact_dedup", "simhash", "source_mix", "packing"] and cp.ORACLE_SQL is None


def test_near_stage_is_simhash(spark):
    docs, _ = corpus(spark)
    docs = docs.where("doc_id NOT IN (7, 204)")
    found = simhash.near_duplicates(docs).where("doc_id = component_id").select("doc_id").collect()
    kept = cp.simhash_dedup(spark, docs, "").select("doc_id").collect()
    assert sorted(r.doc_id for r in kept if r.doc_id is not None) == sorted(r.doc_id for r in found)
    assert len(found) < docs.where("doc_id IS NOT NULL").count()
    # a word in the middle differs: alike by five-word shingles, but eight bits of the fingerprints differ
    words = [f"w{i}" for i in range(80)]
    pair = spark.createDataFrame([(1, " ".join(words), "en", "s", 1), (2, " ".join([*words[:50], "x", *words[51:]]), "en", "s", 1)], docs.schema)
    assert cp.simhash_dedup(spark, pair, "").count() == 2
