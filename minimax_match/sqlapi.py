"""SQL surface: a table function over edges, partitioned by group, and views of the workloads."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from minimax_match.sources import workloads as wl


@udtf(returnType="grp bigint, o_id bigint, p_id bigint, w bigint, cost bigint")
class MinimaxMatch:
    """SELECT * FROM minimax_match(TABLE(edges) PARTITION BY grp): edges (grp, o_id, p_id, cost, o_w, p_w)."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["grp"], row["o_id"], row["p_id"], row["cost"], row["o_w"], row["p_w"]))

    def terminate(self):
        import numpy as np

        from minimax_match.kernels.problem import from_edges
        from minimax_match.operators.local import run_kernel

        if not self.rows:
            return
        grp, o, p, cost, o_w, p_w = map(np.array, zip(*self.rows))
        ids_o, first_o, at_o = np.unique(o, return_index=True, return_inverse=True)
        ids_p, first_p, at_p = np.unique(p, return_index=True, return_inverse=True)
        matches, _ = run_kernel(from_edges(o_w[first_o], p_w[first_p], at_o, at_p, cost), "exchange", {"root": False})
        for i, j, w, c in matches:
            yield int(grp[0]), int(ids_o[i]), int(ids_p[j]), int(w), int(c)


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Register minimax_match and, given a folder, the views customers_by_nation and providers_by_nation."""
    spark.udtf.register("minimax_match", MinimaxMatch)
    if sf_dir:
        inst = wl.by_nation(spark, sf_dir)
        inst.customers.createOrReplaceTempView("customers_by_nation")
        inst.providers.createOrReplaceTempView("providers_by_nation")
