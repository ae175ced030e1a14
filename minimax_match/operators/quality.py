"""Measures and checks of assignments (o_id, p_id, w, cost[, grp]); all are aggregations, nothing is collected."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from minimax_match.model import Instance
from minimax_match.operators.neighbors import range_join


def capacity_violations(assignment: DataFrame, providers: DataFrame) -> DataFrame:
    """(grp, p_id, used, w) of providers that serve more than they have, or that don't exist."""
    used = assignment.groupBy(F.col("grp").alias("g"), F.col("p_id").alias("id")).agg(F.sum("w").alias("used"))
    joined = used.join(providers.select("grp", "p_id", "w"), (F.col("g") == F.col("grp")) & (F.col("id") == F.col("p_id")), "left")
    return joined.where(F.col("w").isNull() | (F.col("used") > F.col("w"))).select(F.col("g").alias("grp"), F.col("id").alias("p_id"), "used", "w")


def demand_violations(assignment: DataFrame, customers: DataFrame) -> DataFrame:
    """(grp, o_id, served, w) of customers that get more or less than they need."""
    got = assignment.groupBy(F.col("grp").alias("g"), F.col("o_id").alias("id")).agg(F.sum("w").alias("served"))
    joined = got.join(customers.select("grp", "o_id", "w"), (F.col("g") == F.col("grp")) & (F.col("id") == F.col("o_id")), "full")
    return joined.where(~F.coalesce("served", F.lit(0)).eqNullSafe(F.col("w"))).select(
        F.coalesce("g", "grp").alias("grp"), F.coalesce("id", "o_id").alias("o_id"), F.coalesce("served", F.lit(0)).alias("served"), "w"
    )


def is_full(assignment: DataFrame, inst: Instance) -> bool:
    return capacity_violations(assignment, inst.providers).isEmpty() and demand_violations(assignment, inst.customers).isEmpty()


def mmd(assignment: DataFrame) -> DataFrame:
    """(grp, mmd): the largest cost over which anything flows."""
    return assignment.groupBy("grp").agg(F.max("cost").alias("mmd"))


def sum_md(assignment: DataFrame, root: bool = True) -> DataFrame:
    """(grp, sum_md, sum_md_unweighted, n_matches); root: costs are squared distances."""
    d = F.sqrt(F.col("cost").cast("double")) if root else F.col("cost").cast("double")
    return assignment.groupBy("grp").agg(F.sum(F.col("w") * d).alias("sum_md"), F.sum(d).alias("sum_md_unweighted"), F.count(F.lit(1)).alias("n_matches"))


def extreme_matches(assignment: DataFrame) -> DataFrame:
    """All matches of the largest cost of their group."""
    top = mmd(assignment).withColumnRenamed("grp", "g")
    return assignment.join(top, (F.col("grp") == F.col("g")) & (F.col("cost") == F.col("mmd"))).select(*assignment.columns)


def match_bound(assignment: DataFrame, inst: Instance) -> DataFrame:
    """(grp, n_matches, bound, within): at most |P| + |O| - 1 matches if the match graph has no cycle."""
    sizes = inst.customers.select("grp").union(inst.providers.select("grp")).groupBy(F.col("grp").alias("g")).agg((F.count(F.lit(1)) - 1).alias("bound"))
    counts = assignment.groupBy("grp").agg(F.count(F.lit(1)).alias("n_matches"))
    return counts.join(sizes, F.col("grp") == F.col("g")).select("grp", "n_matches", "bound", (F.col("n_matches") <= F.col("bound")).alias("within"))


def residuals(assignment: DataFrame, inst: Instance) -> tuple[DataFrame, DataFrame]:
    """(grp, o_id, deficit) and (grp, p_id, free) of all customers and providers."""
    out = []
    for side, key, name in ((inst.customers, "o_id", "deficit"), (inst.providers, "p_id", "free")):
        got = assignment.groupBy(F.col("grp").alias("g"), F.col(key).alias("k")).agg(F.sum("w").alias("got"))
        joined = side.join(got, (F.col("grp") == F.col("g")) & (F.col(key) == F.col("k")), "left")
        out.append(joined.select("grp", key, (F.col("w") - F.coalesce("got", F.lit(0))).alias(name)))
    return out[0], out[1]


def blocking_pairs(assignment: DataFrame, inst: Instance) -> DataFrame:
    """Pairs that would both rather serve each other than what they have: none in a fair assignment.

    The customer has a costlier match and the provider has capacity left or serves someone costlier. Only pairs
    shorter than the longest match of their group are made, by a range join.
    """
    worst_o = assignment.groupBy(F.col("grp").alias("go"), F.col("o_id").alias("oo")).agg(F.max("cost").alias("worst_o"))
    worst_p = assignment.groupBy(F.col("grp").alias("gp"), F.col("p_id").alias("pp")).agg(F.max("cost").alias("worst_p"))
    _, free = residuals(assignment, inst)
    free = free.select(F.col("grp").alias("gf"), F.col("p_id").alias("pf"), "free")
    near = range_join(inst, mmd(assignment).withColumnRenamed("mmd", "limit"), strict=True)
    near = near.join(worst_o, (F.col("grp") == F.col("go")) & (F.col("o_id") == F.col("oo"))).where("cost < worst_o")
    near = near.join(free, (F.col("grp") == F.col("gf")) & (F.col("p_id") == F.col("pf"))).join(worst_p, (F.col("grp") == F.col("gp")) & (F.col("p_id") == F.col("pp")), "left")
    return near.where("free > 0 OR cost < worst_p").select("grp", "o_id", "p_id", "cost")


def compare(named: dict[str, DataFrame], root: bool = True) -> DataFrame:
    """(name, grp, mmd, sum_md, ...) of several assignments, with the ratios to the least of each group."""
    rows = None
    for name, assignment in named.items():
        part = mmd(assignment).join(sum_md(assignment, root), "grp").withColumn("name", F.lit(name))
        rows = part if rows is None else rows.unionByName(part)
    d = F.sqrt(F.col("mmd").cast("double")) if root else F.col("mmd").cast("double")
    rows = rows.withColumn("d", d)
    w = W.partitionBy("grp")
    return rows.select(
        "name", "grp", "mmd", "sum_md", "n_matches",
        (F.col("d") / F.min("d").over(w)).alias("mmd_ratio"), (F.col("sum_md") / F.min("sum_md").over(w)).alias("sum_ratio"),
    )


def weighted_order_stat(rows: DataFrame, value: str, weight: str, limit: float) -> DataFrame:
    """(grp, stat): the least value at which the running weight of its group exceeds limit of the total.

    Values are combined before they are ordered, so a group orders its distinct values only.
    """
    sums = rows.groupBy("grp", value).agg(F.sum(weight).alias("w"))
    run = W.partitionBy("grp").orderBy(value).rowsBetween(W.unboundedPreceding, W.currentRow)
    ordered = sums.withColumn("upto", F.sum("w").over(run)).withColumn("all", F.sum("w").over(W.partitionBy("grp")))
    return ordered.where(F.col("upto") > F.col("all") * F.lit(limit)).groupBy("grp").agg(F.min(value).alias("stat"))


def count_full_unit(n: int) -> int:
    """Full assignments of n unit customers to n unit providers."""
    return math.factorial(n)
