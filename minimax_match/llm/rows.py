"""Row identity for operators that return some rows of a table of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.plans.tables import materialise


def fresh(docs: DataFrame, name: str) -> str:
    """name, or name with underscores, whichever docs doesn't have (names compare without case)."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name


def unique_rows(docs: DataFrame, doc_id: str) -> tuple[DataFrame, str]:
    """docs and the name of a column that tells its rows apart and sorts as doc_id does.

    That is doc_id itself unless it repeats or is null somewhere; then docs is written with a key of doc_id
    (nulls last) and a number. Only the ids are read to find out.
    """
    if docs.groupBy(doc_id).count().where((F.col("count") > 1) | F.col(doc_id).isNull()).isEmpty():
        return docs, doc_id
    key = fresh(docs, "__key")
    parts = F.struct(F.col(doc_id).isNull().alias("last"), F.col(doc_id).alias("id"), F.monotonically_increasing_id().alias("row"))
    return materialise(docs.withColumn(key, parts), "keyed-documents"), key


def keep_rows(docs: DataFrame, key: str, kept: DataFrame) -> DataFrame:
    """Rows of docs whose key is in the only column of kept."""
    name = fresh(docs, "__kept")
    return docs.join(kept.toDF(name), docs[key] == F.col(name), "left_semi")
