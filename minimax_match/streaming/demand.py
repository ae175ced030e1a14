"""Demand from event streams: windows of counts a user, solved against fixed providers as they close."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minimax_match.functions import geometry as geo
from minimax_match.model import Instance
from minimax_match.operators import local, quality
from minimax_match.plans.tables import shared_dir
from minimax_match.sources import workloads as wl


def demand_windows(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """(start, o_id, w): events of each user in each window; rows later than the watermark are dropped."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    counted = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(window.alias("span"), F.col("user_id").alias("o_id")).agg(F.count(F.lit(1)).alias("w"))
    return counted.select(F.col("span.start").alias("start"), "o_id", "w")


def demand_sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    counted = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("span"), F.col("user_id").alias("o_id")).agg(F.count(F.lit(1)).alias("w"))
    return counted.select(F.col("span.start").alias("start"), "o_id", "w")


def solve_windows(demand: DataFrame, providers: DataFrame, twice_k: int = 4) -> DataFrame:
    """(start, mmd) of each window in demand, an instance each; providers (p_id, x, w) serve every window anew."""
    grp = F.unix_seconds("start").alias("grp")
    o = demand.select(F.col("o_id").cast("bigint").alias("o_id"), geo.customer_point(F.col("o_id")).alias("x"), F.col("w").cast("bigint").alias("w"), grp)
    spans = o.select("grp").distinct()
    p = providers.select("p_id", "x", "w").crossJoin(spans)
    inst = Instance(o, wl.scaled(p, o, twice_k))
    return quality.mmd(local.split(local.solve_groups(inst, "exchange"))[0]).select(F.timestamp_seconds("grp").alias("start"), "mmd")


def run_stream(spark: SparkSession, events: DataFrame, providers: DataFrame, out: str, checkpoint: str) -> None:
    """Solve windows as they close and append them to out; each batch writes a folder of its own, so a retry is idempotent."""

    def batch(rows: DataFrame, number: int) -> None:
        solve_windows(rows, providers).write.mode("overwrite").parquet(f"{out}/batch={number}")

    query = (
        demand_windows(events).writeStream.outputMode("append").foreachBatch(batch).option("checkpointLocation", checkpoint)
        .trigger(availableNow=True).start()
    )
    query.awaitTermination()


def windows_from_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream against suppliers; (start, mmd) of the windows that the watermark has closed."""
    schema = wl.read(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "false").parquet(f"{sf_dir}/events.parquet" if _is_folder(spark, sf_dir) else sf_dir)
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    providers = wl.keyed_providers(wl.read(spark, sf_dir, "supplier"), F.col("s_suppkey")).drop("grp")
    run_stream(spark, stream, providers, f"{base}/out", f"{base}/state")
    return spark.read.option("basePath", f"{base}/out").schema("start timestamp, mmd bigint").parquet(f"{base}/out").select("start", "mmd")


def _is_folder(spark: SparkSession, sf_dir: str) -> bool:
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()
