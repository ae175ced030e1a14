"""Time the headline queries on $BENCH_SF_DIR and print one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
from minimax_match import queries as q  # noqa: E402
from minimax_match.kernels.flows import ALGORITHMS  # noqa: E402
from minimax_match.operators import local, quality  # noqa: E402
from minimax_match.plans.tables import release  # noqa: E402
from minimax_match.sources import workloads as wl  # noqa: E402


def workloads(spark, d):
    def mmd(inst, method, **options):
        return lambda: quality.mmd(local.split(local.solve_groups(inst, method, **options))[0]).collect()

    for table in ("customer", "orders"):
        inst = wl.against_parts(spark, d, table)
        for init in ("fair", "order"):
            yield f"cardinality_{table}_exchange_{init}", mmd(inst, "exchange", init=init)
    customers = wl.read(spark, d, "customer").count()
    default = wl.parts(spark, d, n=customers, ratio=10)
    for init in ("fair", "order"):
        yield f"cardinality_exchange_{init}", mmd(default, "exchange", init=init)
    yield "cardinality_ap_fair", mmd(default, "exchange", neighbours="list")
    yield "driving_proxy_exchange_fair", mmd(q._with_costs(default, wl.driving_proxy), "exchange")
    yield "driving_proxy_exchange_order", mmd(q._with_costs(default, wl.driving_proxy), "exchange", init="order")
    fifth = wl.parts(spark, d, n=customers // 5, ratio=10)
    yield "cardinality_fifth_exchange_fair", mmd(fifth, "exchange")
    for algo in ALGORITHMS:
        if algo != "pseudoflow":
            yield f"cardinality_fifth_threshold_{algo}", mmd(fifth, "threshold", flow=algo, variant="bracket")
    # the slowest kernel by far: a run at a fifth of the customers didn't end in a minute
    yield "cardinality_thirtieth_threshold_pseudoflow", mmd(wl.parts(spark, d, n=customers // 30, ratio=10), "threshold", flow="pseudoflow", variant="bracket")
    yield "driving_proxy_fifth_threshold", mmd(q._with_costs(fifth, wl.driving_proxy), "threshold", variant="bracket")
    yield "scalability_line_items_fair", mmd(wl.line_items(spark, d), "exchange")
    yield "scalability_line_items_order", mmd(wl.line_items(spark, d), "exchange", init="order")
    for init in ("fair", "order"):
        yield f"regions_exchange_{init}", mmd(wl.regions(spark, d), "exchange", init=init)
    yield "unit_weights_exchange", mmd(wl.unit(spark, d, n=1000), "exchange")
    yield "unit_weights_planar", lambda: _planar(wl.unit(spark, d, n=1000))
    for name in ("exchange_fair_by_nation", "knn_join", "network_edges", "quality_ratios", "reverse_nn_counts"):
        yield name, lambda n=name: q.QUERIES[n](spark, d).write.format("noop").mode("overwrite").save()


def _planar(inst):
    from minimax_match.operators.planar import planar_unit_match

    return planar_unit_match(inst).collect()


def main():
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    times = {}
    for name, run in workloads(spark, d):
        began = time.perf_counter()
        run()
        times[name] = round(time.perf_counter() - began, 3)
        print(f"{name}: {times[name]}", file=sys.stderr, flush=True)
        release(spark)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": d.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
