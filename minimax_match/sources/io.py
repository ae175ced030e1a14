"""Readers and writers of instances and assignments, and a generator of synthetic points."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from minimax_match.functions import geometry as geo

SIDE = "grp bigint, id bigint, x0 bigint, x1 bigint, w bigint"


def read_side(spark: SparkSession, path: str, key: str, format: str = "parquet", dim: int = 2, **options) -> DataFrame:
    """(key, x, w, grp) from flat files with columns grp, id, x0.., w; csv and json get the schema, nothing is inferred."""
    reader = spark.read.format(format).options(**options)
    if format in ("csv", "json"):
        reader = reader.schema("grp bigint, id bigint, " + ", ".join(f"x{i} bigint" for i in range(dim)) + ", w bigint")
    flat = reader.load(path)
    return flat.select(F.col("id").alias(key), F.array(*[F.col(f"x{i}") for i in range(dim)]).alias("x"), "w", "grp")


def write_side(side: DataFrame, path: str, key: str, format: str = "parquet", dim: int = 2) -> None:
    flat = side.select("grp", F.col(key).alias("id"), *[F.col("x")[i].alias(f"x{i}") for i in range(dim)], "w")
    flat.write.format(format).mode("overwrite").save(path)


def write_assignment(assignment: DataFrame, path: str) -> None:
    """Parquet by group, so that one group is read alone."""
    assignment.write.mode("overwrite").partitionBy("grp").parquet(path)


def generated(spark: SparkSession, kind: str, n: int, dim: int = 2) -> DataFrame:
    """n synthetic customers or providers without any input."""
    ids = spark.range(n)
    if kind == "customer":
        return ids.select(F.col("id").alias("o_id"), geo.customer_point(F.col("id"), dim).alias("x"), geo.demand(F.col("id")).alias("w"), F.lit(0).cast("bigint").alias("grp"))
    return ids.select(F.col("id").alias("p_id"), geo.provider_point(F.col("id"), dim).alias("x"), geo.base_capacity(F.col("id")).alias("w"), F.lit(0).cast("bigint").alias("grp"))


class _Slice(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class _PointReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.parts, self.kind = int(options.get("n", 1000)), int(options.get("partitions", 4)), options.get("kind", "customer")

    def partitions(self):
        edges = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Slice(a, b) for a, b in zip(edges, edges[1:])]

    def read(self, partition):
        p = geo.PRIME
        mixes = geo.CUSTOMER_MIX if self.kind == "customer" else geo.PROVIDER_MIX
        a, b, c = geo.DEMAND_MIX if self.kind == "customer" else geo.CAPACITY_MIX
        low, span = (1, 9) if self.kind == "customer" else (80, 40)
        for key in range(partition.start, partition.stop):
            k = key % p
            x = [((k * k % p) * m[0] + k * m[1] + m[2]) % p for m in mixes[:2]]
            yield 0, key, x[0], x[1], low + ((k * k % p) * a + k * b + c) % p % span


class SyntheticPoints(DataSource):
    """spark.read.format("synthetic_points").option("n", ...).option("kind", "customer").load()"""

    @classmethod
    def name(cls):
        return "synthetic_points"

    def schema(self):
        return SIDE

    def reader(self, schema):
        return _PointReader(self.options)
