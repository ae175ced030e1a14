"""A corpus pipeline of five operators: documents in, packed training windows out.

Each stage takes (spark, docs, sf_dir) and returns a table; it is written as Parquet and reread as the next
stage's docs. All but the last return the columns of documents. Each stage judges the rows that its
predecessor kept; learned parts take their labels from sf_dir.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from minimax_match.llm.exact_dedup import drop_exact_duplicates
from minimax_match.llm.packing import pack
from minimax_match.llm.simhash import drop_near_duplicates
from minimax_match.llm.source_mix import mixed_documents
from minimax_match.llm.toxicity import drop_toxic
from minimax_match.plans.tables import materialise


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that don't look toxic; the models learn from labelled rows of docs."""
    return drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group of equal texts."""
    return drop_exact_duplicates(docs)


def simhash_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each component of SimHash fingerprints that link at three or fewer differing bits."""
    return drop_near_duplicates(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated or left out so that sources meet their target weights."""
    return mixed_documents(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of windows that hold every token of docs."""
    return pack(docs)


STAGES = [
    ("toxicity", toxicity),
    ("exact_dedup", exact_dedup),
    ("simhash", simhash_dedup),
    ("source_mix", source_mix),
    ("packing", packing),
]
#: No SQL expresses the learned score, xxHash or the tokenizer; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
