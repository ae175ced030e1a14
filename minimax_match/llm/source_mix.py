"""Mix sources to target weights by capped water-filling, in DataFrame functions only.

Each source wants a share of the total in proportion to its weight but gives at most max_epochs times its own
size; what is cut off is shared among the others by weight until none is above its cap. The level is found in
closed form: sources sorted by cap over weight, the capped ones are a prefix. A source's target is then made
of whole repetitions of all its documents and one fractional repetition, a seeded random set of documents
whose sizes add up to the remainder.

Scale: texts are read once and only (doc_id, source, size, hash) is kept. The random order within a source is
never sorted as a whole: sizes are summed in BUCKETS hash ranges a source, ranges below the remainder are
taken, and only the range in which it falls is sorted, a part of the source that shrinks as BUCKETS grows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from minimax_match.llm.rows import fresh, unique_rows
from minimax_match.plans.tables import materialise

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
SEED = 42
BUCKETS = 4096
HASH_DIGITS = 15


def word_count(text: Column) -> Column:
    """Number of runs of anything but ASCII white space; null counts none."""
    marks = F.regexp_replace(F.coalesce(text, F.lit("")), r"[^\x20\x09-\x0D]+", "x")
    return F.length(F.translate(marks, " \t\n\x0b\f\r", "")).cast("long")


def water_fill(sources: DataFrame, weights=WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """Add weight and target to (source, source_size); weights repeat over the sources by code point, null last."""
    ordered = W.orderBy(F.col("source").isNull(), F.col("source").cast("binary"))
    choice = F.array(*[F.lit(int(w)) for w in weights])
    weighed = sources.withColumn(
        "weight", F.element_at(choice, F.pmod(F.row_number().over(ordered) - 1, F.lit(len(weights))) + 1).cast("long")
    ).withColumn("cap", F.col("source_size") * max_epochs)
    # cap / weight ascending; ties keep the order of the sources, which changes no target
    by_level = W.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source").cast("binary"))
    before = by_level.rowsBetween(W.unboundedPreceding, -1)
    everything = W.partitionBy()
    parts = (
        weighed.withColumn("total", F.sum("source_size").over(everything))
        .withColumn("capped_before", F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("weight_left", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
    )
    # a source is capped if the level reached with all before it capped lies at or above its cap
    left = F.col("total") - F.col("capped_before")
    parts = parts.withColumn("capped", left * F.col("weight") >= F.col("cap") * F.col("weight_left"))
    free = parts.withColumn("free_weight", F.sum(F.when(~F.col("capped"), F.col("weight"))).over(everything)).withColumn(
        "rest", F.col("total") - F.coalesce(F.sum(F.when(F.col("capped"), F.col("cap"))).over(everything), F.lit(0))
    )
    return free.select(
        "source",
        "source_size",
        "weight",
        F.when(F.col("capped"), F.col("cap").cast("double"))
        .otherwise(F.col("rest").cast("double") * F.col("weight").cast("double") / F.col("free_weight").cast("double"))
        .alias("target"),
    )


def mix_sources(
    docs: DataFrame, text: str = "text", source: str = "source", doc_id: str = "doc_id",
    weights=WEIGHTS, max_epochs: int = MAX_EPOCHS, seed: int = SEED, hashed: str | None = None,
) -> DataFrame:
    """Repetitions of each document in the mix, one row per input row.

    Returns doc_id, source, size (words), source_size, target, repetitions, taken (= size * repetitions). The
    fractional set is ordered by md5 of seed and doc_id, so reruns and other cluster sizes agree; a document
    is in it if at least half of its words lie below the remainder. A capped source has none, so no document, not
    even one without words, is repeated more than max_epochs times. Null texts and texts without words have
    size 0 and 0 words are taken; another column may be named to be hashed instead; a null source is a source of its own; a null doc_id hashes as an empty one.
    An empty table gives an empty result. Other columns are ignored.
    """
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(hashed or doc_id).cast("string"), F.lit(""))))
    order = F.conv(F.substring(digest, 1, HASH_DIGITS), 16, 10).cast("long")
    sized = materialise(
        docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"), order.alias("h")),
        "mix-sizes",
    ).withColumn("bucket", F.shiftright("h", 4 * HASH_DIGITS - BUCKETS.bit_length() + 1))
    sums = materialise(sized.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size")), "mix-sums")
    targets = water_fill(sums.groupBy("source").agg(F.sum("bucket_size").alias("source_size")), weights, max_epochs)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    targets = targets.withColumn("whole", F.floor(ratio)).withColumn(
        "remainder", F.col("target") - F.col("whole") * F.col("source_size")
    )
    below = W.partitionBy("s").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    ranges = (
        sums.select(F.col("source").alias("s"), "bucket", "bucket_size")
        .withColumn("start", F.coalesce(F.sum("bucket_size").over(below), F.lit(0)))
        .join(targets, F.col("s").eqNullSafe(F.col("source")))
        .select(
            "s", F.col("bucket").alias("k"), "start", "source_size", "target", "whole", "remainder",
            F.when(F.col("whole") >= max_epochs, 0)
            .when(F.col("start") + F.col("bucket_size") <= F.col("remainder"), 1)
            .when(F.col("start") > F.col("remainder"), 0).alias("in_set"),
        )
    )
    ranges = materialise(ranges, "mix-ranges")
    placed = sized.join(ranges, sized["source"].eqNullSafe(ranges["s"]) & (sized["bucket"] == ranges["k"]))
    within = W.partitionBy("s", "k").orderBy("h", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    edge = placed.where("in_set IS NULL").withColumn(
        "extra",
        (F.col("start") + F.coalesce(F.sum("size").over(within), F.lit(0)) + F.col("size") / 2 <= F.col("remainder")).cast("int"),
    )
    settled = placed.where("in_set IS NOT NULL").withColumn("extra", F.col("in_set"))
    return settled.union(edge).select(
        "doc_id", "source", "size", "source_size", "target",
        (F.col("whole") + F.col("extra")).cast("int").alias("repetitions"),
        (F.col("size") * (F.col("whole") + F.col("extra"))).alias("taken"),
    )


def mixed_documents(docs: DataFrame, doc_id: str = "doc_id", **options) -> DataFrame:
    """docs with each row repeated as often as the mix takes it, or left out; all columns stay.

    Null texts have no words, a null source is a source of its own, repeated rows are taken one by one, and an
    empty table stays empty. Rows without words come along as often as their place in the order says.
    """
    rows, key = unique_rows(docs, doc_id)
    match, times = fresh(rows, "__match"), fresh(rows, "__times")
    taken = mix_sources(rows, doc_id=key, hashed=doc_id, **options).where("repetitions > 0").select(
        F.col("doc_id").alias(match), F.explode(F.sequence(F.lit(1), F.col("repetitions"))).alias(times)
    )
    return rows.join(taken, rows[key] == F.col(match)).select(*[rows[c] for c in docs.columns])


def op8_source_mix(spark, sf_dir: str) -> DataFrame:
    mixed = mix_sources(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return mixed.select("doc_id", "size", "source_size", "target", "repetitions", "taken")


OP8_SQL = r"""
WITH sized AS (
  SELECT doc_id, source,
         length(translate(regexp_replace(coalesce(text, ''), '[^\x20\x09-\x0D]+', 'x', 'g'),
                          ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), ''))::BIGINT AS size,
         ('0x' || substr(md5('42:' || coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h
  FROM documents
), src AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source
), weighed AS (
  SELECT *, source_size * 3 AS cap,
         [5, 2, 1][((row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 + 1)::INT]::BIGINT AS weight
  FROM src
), parts AS (
  SELECT *, sum(source_size) OVER () AS total,
         coalesce(sum(cap) OVER before, 0) AS capped_before,
         sum(weight) OVER () - coalesce(sum(weight) OVER before, 0) AS weight_left
  FROM weighed
  WINDOW before AS (ORDER BY cap::DOUBLE / weight, source IS NULL, encode(source) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), level AS (
  SELECT *, (total - capped_before) * weight >= cap * weight_left AS capped FROM parts
), targets AS (
  SELECT source, source_size,
         CASE WHEN capped THEN cap::DOUBLE
              ELSE (total - coalesce(sum(CASE WHEN capped THEN cap END) OVER (), 0))::DOUBLE * weight::DOUBLE
                   / (sum(CASE WHEN NOT capped THEN weight END) OVER ())::DOUBLE END AS target
  FROM level
), split AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM targets
), placed AS (
  SELECT s.doc_id, s.size, t.source_size, t.target, t.whole, t.target - t.whole * t.source_size AS remainder,
         coalesce(sum(s.size) OVER (PARTITION BY s.source ORDER BY s.h, s.doc_id, s.size
                                    ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM sized s JOIN split t ON s.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target, repetitions::INT AS repetitions, (size * repetitions)::BIGINT AS taken
FROM (SELECT *, whole + CASE WHEN whole < 3 AND before + size / 2.0 <= remainder THEN 1 ELSE 0 END AS repetitions FROM placed)
"""
