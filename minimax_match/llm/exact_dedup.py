"""Exact dedup by deterministic block naming, in DataFrame functions only.

A text is cut into blocks of a fixed number of bytes. The distinct blocks are sorted and numbered, so every
block has an integer name and equal names mean equal bytes: no hash decides anything. Adjacent names are then
paired, the distinct pairs sorted and numbered in the same way, and so on until each document has one name.
Documents with the same number of blocks and the same name are equal.

Scale: a block's text is shuffled twice (once reduced to distinct blocks, once to fetch names), the later
levels move three longs a pair and halve each time. Blocks that occur very often are recognised beforehand by
counting 64-bit hashes; at most HOT_BLOCKS of them, a bound that doesn't depend on the data, fetch their names
from a broadcast table, so that their rows are never shuffled by block. Every level ends in a table in the
shared folder.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minimax_match.llm.rows import keep_rows, unique_rows
from minimax_match.plans.tables import materialise

BLOCK_BYTES = 2048
HOT_BLOCKS = 1024
HOT_ROWS = 1000
SPACE_RUN = r"[\x20\x09-\x0D]+"


def normalised(text: Column) -> Column:
    """Text with each run of ASCII white space as one space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE_RUN, " ")


def _numbered(keys: DataFrame, name: str) -> DataFrame:
    """Number the distinct rows of keys in the order of a sort."""
    return keys.distinct().sortWithinPartitions(*keys.columns).withColumn(name, F.monotonically_increasing_id())


def _first_names(docs: DataFrame, block_bytes: int) -> DataFrame:
    """(row, doc_id, text_sha256, names): the names of each document's blocks, in order."""
    text = docs.select("doc_id", F.col("norm").cast("binary").alias("bytes"))
    pieces = F.transform(
        F.sequence(F.lit(0), F.greatest(F.lit(0), F.floor((F.length("bytes") - 1) / block_bytes).cast("int"))),
        lambda i: F.substring(F.col("bytes"), i * block_bytes + 1, F.lit(block_bytes)),
    )
    # numbered before the blocks are exploded; the number only has to hold within this one job
    rows = (
        text.withColumn("row", F.monotonically_increasing_id())
        .withColumn("sha", F.sha2("bytes", 256))
        .select("row", "doc_id", "sha", F.posexplode(pieces).alias("pos", "block"))
        .withColumn("h", F.xxhash64("block"))
    )
    only_blocks = text.select(F.explode(pieces).alias("block"))
    counted = only_blocks.select(F.xxhash64("block").alias("h")).groupBy("h").agg(F.count(F.lit(1)).alias("n"))
    hot = [r.h for r in counted.where(F.col("n") >= HOT_ROWS).orderBy(F.desc("n"), "h").limit(HOT_BLOCKS).collect()]
    is_hot = F.col("h").isin(hot) if hot else F.lit(False)

    cold_names = _numbered(only_blocks.where(~is_hot_block(hot)), "name")
    named = rows.where(~is_hot).join(cold_names, "block").select("row", "doc_id", "sha", "pos", "name")
    if hot:
        hot_names = _numbered(only_blocks.where(is_hot_block(hot)), "number")
        hot_names = hot_names.select("block", (-1 - F.col("number")).alias("name"))
        named = named.union(
            rows.where(is_hot).join(F.broadcast(hot_names), "block").select("row", "doc_id", "sha", "pos", "name")
        )
    return named.groupBy("row").agg(
        F.max(F.struct("doc_id", "sha")).alias("head"),
        F.transform(F.array_sort(F.collect_list(F.struct("pos", "name"))), lambda x: x["name"]).alias("names"),
    ).select("row", "head.doc_id", "head.sha", F.size("names").alias("blocks"), "names")


def is_hot_block(hot: list[int]) -> Column:
    return F.xxhash64("block").isin(hot) if hot else F.lit(False)


def _paired(named: DataFrame) -> DataFrame:
    """One level up: names of adjacent pairs, for documents that still have more than one name."""
    halves = F.transform(
        F.sequence(F.lit(0), F.floor((F.size("names") - 1) / 2).cast("int")),
        lambda i: F.struct(
            F.get("names", i * 2).alias("left"),
            F.coalesce(F.get("names", i * 2 + 1), F.lit(None).cast("long")).alias("right"),
        ),
    )
    pairs = named.select("row", "doc_id", "sha", "blocks", F.posexplode(halves).alias("pos", "pair")).select(
        "row", "doc_id", "sha", "blocks", "pos", "pair.left", "pair.right"
    )
    # a last name without a neighbour keeps its right side null; the sort gives that pair a number of its own
    keys = pairs.select(F.col("left").alias("l"), F.col("right").alias("r")).distinct().orderBy("l", "r")
    numbers = keys.withColumn("name", F.monotonically_increasing_id())
    return (
        pairs.join(numbers, (F.col("left") == F.col("l")) & F.col("right").eqNullSafe(F.col("r")))
        .groupBy("row")
        .agg(
            F.max(F.struct("doc_id", "sha", "blocks")).alias("head"),
            F.transform(F.array_sort(F.collect_list(F.struct("pos", "name"))), lambda x: x["name"]).alias("names"),
        )
        .select("row", "head.doc_id", "head.sha", "head.blocks", "names")
    )


def document_names(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(row, doc_id, sha, blocks, name): one row per document; equal (blocks, name) means equal normalised text."""
    source = docs.select(F.col(doc_id).alias("doc_id"), normalised(F.col(text)).alias("norm"))
    level = materialise(_first_names(source, block_bytes), "block-names")
    done = None
    while True:
        single = level.where(F.size("names") == 1).select("row", "doc_id", "sha", "blocks", F.element_at("names", 1).alias("name"))
        done = single if done is None else done.union(single)
        rest = level.where(F.size("names") > 1)
        if rest.isEmpty():
            return done
        level = materialise(_paired(rest), "block-names")


def exact_dedup(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Exact duplicates of docs, one row per input row.

    Returns doc_id, keep_id, group_size, kept, text_sha256. Texts are equal when identical after each run of
    ASCII white space became one space; a null text counts as empty. The row with the least doc_id stays (nulls
    last); of rows that also share the doc_id exactly one stays. An empty table gives an empty result; other
    columns of docs are ignored, whatever their names.
    """
    named = document_names(docs, text, doc_id, block_bytes)
    order = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id").alias("id"), F.col("row").alias("row"))
    groups = named.groupBy(F.col("blocks").alias("b"), F.col("name").alias("n")).agg(
        F.min(order).alias("first"), F.count(F.lit(1)).alias("group_size")
    )
    return named.join(groups, (F.col("blocks") == F.col("b")) & (F.col("name") == F.col("n"))).select(
        "doc_id",
        F.col("first.id").alias("keep_id"),
        "group_size",
        (F.col("row") == F.col("first.row")).alias("kept"),
        F.col("sha").alias("text_sha256"),
    )


def drop_exact_duplicates(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """docs without the rows that exact_dedup() doesn't keep; all columns stay, of repeated rows one."""
    rows, key = unique_rows(docs, doc_id)
    kept = exact_dedup(rows, text, key).where("kept").select("doc_id")
    return keep_rows(rows, key, kept).select(*docs.columns)


def op1_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP1_SQL = r"""
WITH norm AS (
  SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents
)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM norm WINDOW w AS (PARTITION BY t)
"""
