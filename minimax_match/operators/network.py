"""Flow networks as edge tables, their exact reductions, and the distributed feasibility test.

An edge table has (grp, o_id, p_id, cost, o_w, p_w). Reductions commit service that can't do harm, so that only
contested parts reach a flow kernel: a provider that can serve all who can reach it does so; a customer with one
provider is committed; one with none proves that no full assignment exists. What is left falls into connected
components, each solved in a task of its own. Every round ends in a table in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from minimax_match.kernels.flows import ALGORITHMS  # noqa: F401  (names of algo)
from minimax_match.model import Instance
from minimax_match.operators.local import flow_kernel
from minimax_match.operators.neighbors import range_join
from minimax_match.plans.components import connected_components
from minimax_match.plans.tables import materialise

MATCH = "grp bigint, o_id bigint, p_id bigint, w bigint, cost bigint"


def build_network(inst: Instance, d2: int) -> DataFrame:
    """(p_id, o_id, cap, cost, grp): arcs between providers and customers within d2; source and sink are the weights."""
    return range_join(inst, d2).select("grp", "p_id", "o_id", F.least("o_w", "p_w").alias("cap"), "cost")


def network_degree(edges: DataFrame) -> DataFrame:
    return edges.groupBy("grp", "o_id").agg(F.count(F.lit(1)).alias("degree"))


def assignment_from_flow(flow: DataFrame) -> DataFrame:
    return flow.where("flow > 0").select("grp", "o_id", "p_id", F.col("flow").alias("w"), "cost")


def isolated_customers(inst: Instance, edges: DataFrame) -> DataFrame:
    seen = edges.select(F.col("grp").alias("g"), F.col("o_id").alias("o")).distinct()
    return inst.customers.join(seen, (F.col("grp") == F.col("g")) & (F.col("o_id") == F.col("o")), "left_anti")


def ample_providers(edges: DataFrame) -> DataFrame:
    """(grp, p_id, demand, p_w): providers whose capacity covers the demand of all customers that can reach them."""
    sums = edges.groupBy("grp", "p_id").agg(F.sum("o_w").alias("demand"), F.first("p_w").alias("p_w"))
    return sums.where("p_w >= demand")


def forced_customers(edges: DataFrame) -> DataFrame:
    """(grp, o_id, p_id, o_w, cost): customers with a single provider."""
    one = edges.groupBy("grp", "o_id").agg(F.count(F.lit(1)).alias("n"), F.first("p_id").alias("p_id"), F.first("o_w").alias("o_w"), F.first("cost").alias("cost"))
    return one.where("n = 1").select("grp", "o_id", "p_id", "o_w", "cost")


def signature_collapse(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(collapsed edges with sig in place of o_id, members): customers with the same providers become one node.

    members: (grp, sig, o_id, o_w, lo, hi) with the running sum of demand, to undo the collapse by overlap.
    """
    sets = edges.groupBy("grp", "o_id").agg(F.sort_array(F.collect_set("p_id")).alias("providers"), F.first("o_w").alias("o_w"))
    sets = sets.withColumn("sig", F.sha2(F.concat_ws(",", F.transform("providers", lambda p: p.cast("string"))), 256))
    run = W.partitionBy("grp", "sig").orderBy("o_id").rowsBetween(W.unboundedPreceding, W.currentRow)
    members = sets.withColumn("hi", F.sum("o_w").over(run)).withColumn("lo", F.col("hi") - F.col("o_w")).select("grp", "sig", "o_id", "o_w", "lo", "hi")
    nodes = sets.groupBy("grp", "sig").agg(F.sum("o_w").alias("o_w"), F.first("providers").alias("providers"))
    capacity = edges.select(F.col("grp").alias("g"), F.col("p_id").alias("p"), "p_w").distinct()
    flat = nodes.select("grp", "sig", "o_w", F.explode("providers").alias("p_id"))
    return flat.join(capacity, (F.col("grp") == F.col("g")) & (F.col("p_id") == F.col("p"))).select("grp", "sig", "p_id", "o_w", "p_w"), members


def expand_signatures(flow: DataFrame, members: DataFrame) -> DataFrame:
    """(grp, o_id, p_id, w) from flows (grp, sig, p_id, w) of collapsed nodes: running sums that overlap."""
    run = W.partitionBy("grp", "sig").orderBy("p_id").rowsBetween(W.unboundedPreceding, W.currentRow)
    f = flow.withColumn("hi2", F.sum("w").over(run)).withColumn("lo2", F.col("hi2") - F.col("w")).select(F.col("grp").alias("g"), F.col("sig").alias("s"), "p_id", "lo2", "hi2")
    pairs = members.join(f, (F.col("grp") == F.col("g")) & (F.col("sig") == F.col("s")) & (F.col("lo") < F.col("hi2")) & (F.col("lo2") < F.col("hi")))
    return pairs.select("grp", "o_id", "p_id", (F.least("hi", "hi2") - F.greatest("lo", "lo2")).alias("w"))


def reduce_network(edges: DataFrame, rounds: int = 50) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(failed (grp), committed matches, remaining edges); a group fails as soon as a customer is left without room."""
    spark = edges.sparkSession
    committed = spark.createDataFrame([], MATCH)
    edges = materialise(edges, "net-edges")
    failed = edges.select("grp").where("false")
    for _ in range(rounds):
        ample = ample_providers(edges).select(F.col("grp").alias("g"), F.col("p_id").alias("p"))
        served = (
            edges.join(ample, (F.col("grp") == F.col("g")) & (F.col("p_id") == F.col("p"))).groupBy("grp", "o_id")
            .agg(F.min(F.struct("p_id", "cost", "o_w")).alias("m"))
            .select("grp", "o_id", "m.p_id", F.col("m.o_w").alias("w"), "m.cost")
        )
        forced = forced_customers(edges).select("grp", "o_id", "p_id", F.col("o_w").alias("w"), "cost")
        step = materialise(
            served.union(forced).groupBy("grp", "o_id").agg(F.min(F.struct("p_id", "w", "cost")).alias("m"))
            .select("grp", "o_id", "m.p_id", "m.w", "m.cost"), "net-step",
        )
        if step.isEmpty():
            break
        committed = committed.union(step)
        used = step.groupBy(F.col("grp").alias("gu"), F.col("p_id").alias("pu")).agg(F.sum("w").alias("used"))
        gone = step.select(F.col("grp").alias("gg"), F.col("o_id").alias("oo"))
        after = edges.join(gone, (F.col("grp") == F.col("gg")) & (F.col("o_id") == F.col("oo")), "left_anti")
        after = after.join(used, (F.col("grp") == F.col("gu")) & (F.col("p_id") == F.col("pu")), "left").select(
            "grp", "o_id", "p_id", "cost", "o_w", (F.col("p_w") - F.coalesce("used", F.lit(0))).alias("p_w")
        )
        over = used.join(
            edges.select("grp", "p_id", "p_w").distinct(), (F.col("grp") == F.col("gu")) & (F.col("p_id") == F.col("pu"))
        ).where("used > p_w").select("grp")
        left = materialise(after.where("p_w > 0"), "net-edges")
        lost = after.select("grp", "o_id").distinct().join(left.select("grp", "o_id").distinct(), ["grp", "o_id"], "left_anti").select("grp")
        now = materialise(failed.union(over).union(lost).distinct(), "net-failed")
        if not now.isEmpty():
            failed, left = now, materialise(left.join(now, "grp", "left_anti").select(*edges.columns), "net-edges")
        edges = left
    return failed, committed.join(failed, "grp", "left_anti").select(*committed.columns), edges


def components(edges: DataFrame) -> DataFrame:
    """edges with comp, the least node of their connected component; groups never share one."""
    o = F.concat_ws(":", F.col("grp").cast("string"), F.lit("o"), F.col("o_id").cast("string"))
    p = F.concat_ws(":", F.col("grp").cast("string"), F.lit("p"), F.col("p_id").cast("string"))
    marked = edges.withColumn("a", o).withColumn("b", p)
    found = connected_components(marked)
    return marked.join(found, F.col("a") == F.col("node")).select("grp", "o_id", "p_id", "cost", "o_w", "p_w", F.col("component").alias("comp"))


def max_flow(edges: DataFrame, algo: str = "incremental_two_tree") -> DataFrame:
    """(grp, o_id, p_id, w, cost): a maximum flow, component by component."""
    schema = "comp string, o_id bigint, p_id bigint, w bigint, cost bigint"
    flows = components(edges).groupBy("comp").applyInPandas(flow_kernel(algo), schema)
    return flows.select(F.split("comp", ":")[0].cast("bigint").alias("grp"), "o_id", "p_id", "w", "cost")


def collapsed_flow(edges: DataFrame, algo: str = "incremental_two_tree") -> DataFrame:
    """(grp, o_id, p_id, w, cost): a maximum flow in which customers with the same providers are one node.

    Costs play no part in a flow, so the collapsed edges carry none; pairs get theirs back at the end.
    """
    nodes, members = signature_collapse(edges)
    members = materialise(members, "net-members")
    ids = materialise(members.groupBy("grp", "sig").agg(F.min("o_id").alias("o_id")), "net-nodes")
    small = nodes.join(ids, ["grp", "sig"]).select("grp", "o_id", "p_id", F.lit(0).cast("bigint").alias("cost"), "o_w", "p_w")
    flow = materialise(max_flow(small, algo).join(ids, ["grp", "o_id"]).select("grp", "sig", "p_id", "w"), "net-collapsed")
    pairs = expand_signatures(flow, members)
    return pairs.join(edges.select("grp", "o_id", "p_id", "cost"), ["grp", "o_id", "p_id"])


def decide(inst: Instance, limits: int | DataFrame, algo: str = "incremental_two_tree", reduce: bool = True, collapse: bool = True) -> tuple[DataFrame, DataFrame]:
    """(failed (grp), full assignments of all other groups): can every demand be met over pairs within the limit?

    limits is one number or a table (grp, limit); only counts reach the driver.
    """
    edges = materialise(range_join(inst, limits), "net-edges")
    failed = materialise(isolated_customers(inst, edges).select("grp").distinct(), "net-failed")
    edges = edges.join(failed, "grp", "left_anti").select(*edges.columns)
    found = None
    if reduce:
        short, found, edges = reduce_network(edges)
        failed = failed.union(short)
    if not edges.isEmpty():
        flow = materialise((collapsed_flow if collapse else max_flow)(edges, algo).select("grp", "o_id", "p_id", "w", "cost"), "net-flow")
        found = flow if found is None else found.union(flow)
    if found is None:
        found = edges.select("grp", "o_id", "p_id", F.col("o_w").alias("w"), "cost")
    found = found.groupBy("grp", "o_id", "p_id").agg(F.sum("w").alias("w"), F.first("cost").alias("cost"))
    served = found.groupBy(F.col("grp").alias("g")).agg(F.sum("w").alias("served"))
    need = inst.customers.groupBy("grp").agg(F.sum("w").alias("need"))
    short = need.join(served, F.col("grp") == F.col("g"), "left").where("coalesce(served, 0) < need").select("grp")
    failed = materialise(failed.union(short).distinct(), "net-failed")
    return failed, found.join(failed, "grp", "left_anti")
