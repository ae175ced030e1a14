"""One call for all methods."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.model import Instance, InvalidInstance, orient, swap_back, validate
from minimax_match.operators import frames, local, neighbors, network
from minimax_match.plans.tables import materialise

#: Pairs of a group up to which it is solved in one task by methods that store them.
LOCAL_PAIRS = 50_000_000
#: Customers and providers of a group up to which the exchange, which looks distances up, solves it in one task.
LOCAL_POINTS = 250_000
MOST_CANDIDATES = 1000


@dataclass(frozen=True)
class Solution:
    assignment: DataFrame
    stats: DataFrame
    instance: Instance


def largest_group(inst: Instance) -> int:
    """Pairs of the largest group."""
    o = inst.customers.groupBy("grp").agg(F.count(F.lit(1)).alias("n"))
    p = inst.providers.groupBy("grp").agg(F.count(F.lit(1)).alias("m"))
    return o.join(p, "grp").agg(F.max(F.col("n") * F.col("m")).alias("k")).first().k or 0


def fits_a_task(inst: Instance, method: str, neighbours: str = "range", secondary: str | None = None) -> bool:
    if inst.costs is None and method in ("auto", *local.INDEXED) and neighbours == "range" and not secondary:
        sides = inst.customers.select("grp").unionByName(inst.providers.select("grp"))
        return (sides.groupBy("grp").count().agg(F.max("count").alias("k")).first().k or 0) <= LOCAL_POINTS
    return largest_group(inst) <= LOCAL_PAIRS


def solve(
    customers: DataFrame, providers: DataFrame, *, method: str = "auto", init: str = "fair", flow: str = "incremental_two_tree",
    variant: str = "bisect", distance: str | DataFrame = "euclidean", secondary: str | None = None, partition_by: str | None = None,
    neighbours: str = "range", mode: str = "auto", acyclic: bool = True, dim: int = 2,
) -> Solution:
    """Assign customers to providers so that the longest distance used is as short as possible.

    method: exchange, threshold, bulk_exchange, or auto (exchange in a task, bulk_exchange across tasks); fair,
    order and sum give the baselines. distance may be a cost relation (o_id, p_id, cost). secondary minimises
    sum_md, fewest or lexi among the optimal assignments. partition_by names a column of both sides that makes
    each of its values an instance of its own. mode local solves each group in one task, distributed never does.
    """
    if partition_by:
        customers, providers = (d.withColumn("grp", F.col(partition_by)) for d in (customers, providers))
    costs = None if isinstance(distance, str) else distance
    inst = orient(validate(customers, providers, costs, dim))
    if mode == "auto":
        mode = "local" if fits_a_task(inst, method, neighbours, secondary) else "distributed"
    if method == "auto":
        method = "exchange" if mode == "local" else "bulk_exchange"
    whole = costs is None or costs.schema["cost"].dataType.typeName() in ("byte", "short", "integer", "long")
    if mode == "distributed" and (secondary or method == "sum"):
        raise InvalidInstance(f"a second objective and least totals are solved in one task a group, up to {LOCAL_PAIRS} pairs: pass mode='local'")
    if mode == "local":
        name = "two_step" if secondary else method
        raw = materialise(
            local.solve_groups(inst, name, init=init, flow=flow, variant=variant, neighbours=neighbours, acyclic=acyclic, secondary=secondary or "sum_md"),
            "solution",
        )
        assignment, stats = local.split(raw, whole)
        return Solution(swap_back(assignment, inst), stats, inst)
    if not whole:
        raise InvalidInstance("the distributed tier takes whole-number costs")
    if method in ("fair", "order"):
        found = (frames.fair_init if method == "fair" else frames.order_init)(inst)
        counters: dict = {}
    elif method == "threshold":
        found, counters = threshold_distributed(inst, flow)
    else:
        found, counters = frames.bulk_exchange(inst, init)
    stats = inst.customers.sparkSession.createDataFrame([(k, float(v)) for k, v in counters.items()], "name string, value double")
    return Solution(swap_back(found, inst), stats, inst)


def bulk_exchange(inst: Instance, init: str = "fair") -> DataFrame:
    """Optimal assignment: all matches above a target broken at once and served again, until the target is as short as can be.

    A group of up to LOCAL_POINTS points is one task, where what is broken flows in waves of arrays; larger groups go through
    rounds on frames side by side.
    """
    if inst.costs is not None or inst.metric is not None:
        return frames.bulk_exchange(inst, init)[0]
    sides = inst.customers.select("grp").unionByName(inst.providers.select("grp"))
    large = sides.groupBy("grp").count().where(F.col("count") > LOCAL_POINTS).select("grp")
    large = materialise(large, "bulk-large")
    if large.isEmpty():
        return local.split(local.solve_groups(inst, "bulk_exchange", init=init))[0]
    small = sides.distinct().join(large, "grp", "left_anti")
    found = local.split(local.solve_groups(frames.of_groups(inst, small), "bulk_exchange", init=init))[0]
    return found.unionByName(frames.bulk_exchange(frames.of_groups(inst, large), init)[0].select(*found.columns))


def threshold_distributed(inst: Instance, flow: str = "incremental_two_tree") -> tuple[DataFrame, dict]:
    """(optimal assignment, counters): whole-number costs bisected group by group with a flow test on frames.

    Candidates are never listed as a whole. flow names a kernel for the contested components, or frame_pulse.
    """

    def test(part: Instance, limits: DataFrame, current: DataFrame):
        if flow == "frame_pulse":
            return frames.frame_pulse(part, neighbors.range_join(part, limits))
        return network.decide(part, limits, flow)

    return frames.bisect_groups(inst, frames.fair_init(inst), test)


def certify(assignment: DataFrame, inst: Instance) -> DataFrame:
    """(grp, mmd, demand, capacity, optimal): is the longest match of each group of a full assignment as short as can be?

    Nothing is solved anew: see certify_groups(). A witness (demand above capacity) proves each optimal group.
    """
    return local.certify_groups(inst, assignment)


def best_new_provider(customers: DataFrame, providers: DataFrame, candidates: DataFrame) -> DataFrame:
    """(p_id, mmd): the optimum with each candidate added alone; all candidates are solved side by side.

    The instance is repeated for each candidate, so there may be MOST_CANDIDATES of them at most.
    """
    if candidates.limit(MOST_CANDIDATES + 1).count() > MOST_CANDIDATES:
        raise InvalidInstance(f"more than {MOST_CANDIDATES} candidates")
    inst = validate(customers, providers)
    added = validate(customers, candidates).providers
    ids = added.select(F.col("p_id").alias("c"))
    o = inst.customers.drop("grp").crossJoin(F.broadcast(ids)).withColumnRenamed("c", "grp")
    p = inst.providers.drop("grp").crossJoin(F.broadcast(ids)).withColumnRenamed("c", "grp")
    p = p.select("p_id", "x", "w", "grp").union(added.select((-1 - F.col("p_id")).alias("p_id"), "x", "w", F.col("p_id").alias("grp")))
    found = local.split(local.solve_groups(replace(inst, customers=o, providers=p), "exchange"))[0]
    return found.groupBy(F.col("grp").alias("p_id")).agg(F.max("cost").alias("mmd"))
