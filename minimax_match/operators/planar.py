"""The planar baseline for unit weights, one group a task."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.kernels.unit import planar_unit
from minimax_match.model import Instance


def planar_unit_match(inst: Instance) -> DataFrame:
    """(grp, mmd) of groups of customers and at least as many providers of weight one in the plane; none for other groups."""
    o = inst.customers.select("grp", "o_id", *[F.col("x")[i].alias(f"x{i}") for i in (0, 1)])
    p = inst.providers.select("grp", "p_id", *[F.col("x")[i].alias(f"x{i}") for i in (0, 1)])

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or len(left) > len(right):
            return pd.DataFrame(columns=["grp", "mmd"])
        axes = ["x0", "x1"]
        return pd.DataFrame([(left["grp"].iloc[0], planar_unit(left[axes].to_numpy(), right[axes].to_numpy()))], columns=["grp", "mmd"])

    return o.groupBy("grp").cogroup(p.groupBy("grp")).applyInPandas(run, "grp bigint, mmd bigint")
