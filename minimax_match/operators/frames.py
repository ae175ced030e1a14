"""Distributed rounds on frames: deferred acceptance, pulses of an auction for flow, and bulk exchange.

State is a table of what is held; each round joins those that still lack service with the providers they may
ask, lets providers keep the best up to capacity by a running sum, and writes the new state to the shared
folder. Only emptiness checks and counts reach the driver.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from minimax_match.model import Instance, InvalidInstance
from minimax_match.operators.neighbors import knn_join, nn_lower_bound, range_join
from minimax_match.plans.tables import materialise

#: Nearest providers of a customer that are looked up at first.
REACH = 16


def _lacking(inst: Instance, held: DataFrame) -> DataFrame:
    got = held.groupBy(F.col("grp").alias("g"), F.col("o_id").alias("o")).agg(F.sum("w").alias("got"))
    joined = inst.customers.join(got, (F.col("grp") == F.col("g")) & (F.col("o_id") == F.col("o")), "left")
    return joined.select("grp", "o_id", (F.col("w") - F.coalesce("got", F.lit(0))).alias("lack")).where("lack > 0")


def _kept(offers: DataFrame, providers: DataFrame, *order) -> DataFrame:
    """offers (grp, o_id, p_id, w, ...) cut to each provider's capacity in the given order."""
    limits = providers.select(F.col("grp").alias("g"), F.col("p_id").alias("p"), F.col("w").alias("room"))
    before = W.partitionBy("grp", "p_id").orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
    kept = offers.join(limits, (F.col("grp") == F.col("g")) & (F.col("p_id") == F.col("p")))
    kept = kept.withColumn("ahead", F.coalesce(F.sum("w").over(before), F.lit(0)))
    return kept.withColumn("w", F.greatest(F.lit(0).cast("bigint"), F.least(F.col("w"), F.col("room") - F.col("ahead")))).where("w > 0").drop("g", "p", "room", "ahead")


def deferred_acceptance(inst: Instance, priority: list[str], rounds: int = 10_000, reach: int = REACH) -> DataFrame:
    """Stable assignment (grp, o_id, p_id, w, cost) by proposals.

    Customers prefer cheaper providers (ties by p_id). What a customer lacks is offered to the first provider that
    hasn't refused it; providers keep the best by priority (ties by o_id). A provider that refused once only
    improves, so one pointer a customer is enough. The lists hold the reach nearest providers and grow fourfold for
    customers that were refused by all of them, so pairs far apart are never made.
    """
    shape = ["grp", "o_id", "p_id", "w", "cost", "rank"]
    prefs = materialise(knn_join(inst, reach).select("grp", "o_id", "p_id", "cost", "rank"), "prefs")
    held = prefs.select("grp", "o_id", "p_id", F.lit(0).cast("bigint").alias("w"), "cost", "rank").where("false")
    pointer = materialise(inst.customers.select("grp", "o_id", F.lit(1).cast("bigint").alias("at"), F.lit(reach).cast("bigint").alias("known")), "prefs-pointer")
    sizes = inst.providers.groupBy(F.col("grp").alias("gs")).agg(F.count(F.lit(1)).alias("m"))
    for _ in range(rounds):
        lacking = materialise(_lacking(inst, held).join(pointer, ["grp", "o_id"]), "prefs-lacking")
        beyond = lacking.where("at > known").join(sizes, (F.col("grp") == F.col("gs")) & (F.col("known") < F.col("m"))).select("grp", "o_id", "known")
        more = beyond.agg(F.max("known").alias("k")).first().k
        if more is not None:
            left = materialise(beyond.select("grp", "o_id", F.col("known").alias("had")), "prefs-beyond")
            some = inst.customers.join(left.select("grp", "o_id"), ["grp", "o_id"], "left_semi").select(*inst.customers.columns)
            wider = knn_join(replace(inst, customers=some), 4 * more).join(left, ["grp", "o_id"]).where("rank > had")
            prefs = prefs.unionByName(materialise(wider.select(*prefs.columns), "prefs"))
            pointer = materialise(
                pointer.join(left, ["grp", "o_id"], "left").select("grp", "o_id", "at", F.when(F.col("had").isNull(), F.col("known")).otherwise(4 * more).cast("bigint").alias("known")),
                "prefs-pointer",
            )
        asks = lacking.select("grp", "o_id", "lack", "at").join(prefs, ["grp", "o_id"]).where(F.col("rank") == F.col("at"))
        offers = asks.select(*[F.col("lack").alias("w") if c == "w" else F.col(c) for c in shape])
        both = held.unionByName(offers).groupBy("grp", "o_id", "p_id").agg(F.sum("w").alias("w"), F.first("cost").alias("cost"), F.first("rank").alias("rank"))
        both = materialise(both.select(*shape), "prefs-offers")
        held = materialise(_kept(both, inst.providers, *[F.col(c) for c in priority], F.col("o_id")).select(*shape), "prefs-held")
        cut = both.groupBy("grp", "o_id", "p_id").agg(F.sum("w").alias("asked"), F.first("rank").alias("rank")).join(
            held.select("grp", "o_id", "p_id", F.col("w").alias("has")), ["grp", "o_id", "p_id"], "left"
        )
        refused = cut.where("coalesce(has, 0) < asked").groupBy("grp", "o_id").agg(F.max("rank").alias("refused"))
        if refused.isEmpty():
            return held.select("grp", "o_id", "p_id", "w", "cost")
        pointer = materialise(
            pointer.join(refused, ["grp", "o_id"], "left").select(
                "grp", "o_id", F.greatest(F.col("at"), F.coalesce(F.col("refused") + 1, F.lit(1))).cast("bigint").alias("at"), "known"
            ),
            "prefs-pointer",
        )
    raise RuntimeError("deferred acceptance did not settle")


def fair_init(inst: Instance) -> DataFrame:
    """Nearest-first assignment: providers prefer closer customers. Also the stable start under general costs."""
    return deferred_acceptance(inst, ["cost"])


def order_init(inst: Instance) -> DataFrame:
    """Customers in the order of their ids: all providers prefer earlier ones."""
    return deferred_acceptance(inst, ["o_id"])


def start_of(inst: Instance, init: str) -> DataFrame:
    if init not in ("fair", "order"):
        raise InvalidInstance(f"unknown start {init!r}: the distributed tier has fair and order")
    return fair_init(inst) if init == "fair" else order_init(inst)


def frame_pulse(inst: Instance, edges: DataFrame, start: DataFrame | None = None, rounds: int = 100_000) -> tuple[DataFrame, DataFrame]:
    """(failed (grp), held (grp, o_id, p_id, w, cost)): a flow over edges by synchronous pulses of an auction.

    Each unit is held at a level. A provider with room asks level 0, a full one asks one more than its lowest
    level; what customers lack goes to the lowest asking provider at the level of the second lowest. Levels are
    distance labels of push-relabel: a customer whose lowest asking level exceeds the number of providers has
    no augmenting path. A group fails with its first such customer, or one without edges, and is left out from
    then on; held serves all other groups in full. start is a partial assignment over edges to begin from.
    """
    edges = materialise(edges.select("grp", "o_id", "p_id", "cost"), "pulse-edges")
    limits = materialise(inst.providers.groupBy("grp").agg(F.count(F.lit(1)).alias("limit")), "pulse-limits")
    failed = inst.customers.select("grp").where("false")
    level = F.lit(0).cast("bigint").alias("level")
    held = (edges.withColumn("w", F.lit(0).cast("bigint")).where("false") if start is None else start).select("grp", "o_id", "p_id", F.col("w").cast("bigint").alias("w"), "cost", level)
    room = inst.providers.select("grp", "p_id", F.col("w").alias("room"))
    for _ in range(rounds):
        lacking = materialise(_lacking(inst, held).join(failed, "grp", "left_anti"), "pulse-lack")
        if lacking.isEmpty():
            served = held.join(failed, "grp", "left_anti")
            return failed, served.groupBy("grp", "o_id", "p_id").agg(F.sum("w").alias("w"), F.first("cost").alias("cost"))
        used = held.groupBy("grp", "p_id").agg(F.sum("w").alias("used"), F.min("level").alias("lowest"))
        ask = F.when(F.coalesce("used", F.lit(0)) < F.col("room"), F.lit(0)).otherwise(F.coalesce("lowest", F.col("limit")) + 1)
        asks = room.join(used, ["grp", "p_id"], "left").join(limits, "grp").select("grp", "p_id", ask.cast("bigint").alias("ask"), "limit")
        # the two lowest asks of a customer: the window keeps two rows a customer before anything is shuffled
        nth = F.row_number().over(W.partitionBy("grp", "o_id").orderBy("ask", "cost", "p_id"))
        seen = lacking.join(edges, ["grp", "o_id"]).join(asks, ["grp", "p_id"]).withColumn("nth", nth).where("nth <= 2")
        best = seen.groupBy("grp", "o_id").agg(F.min(F.struct("nth", "p_id", "cost", "ask", "limit")).alias("b"), F.first("lack").alias("w"), F.max("ask").alias("high"), F.count(F.lit(1)).alias("n"))
        second = F.when(F.col("n") > 1, F.col("high")).otherwise(F.col("b.limit") + 1)
        bids = best.select("grp", "o_id", "b.p_id", "w", "b.cost", second.cast("bigint").alias("level"), F.col("b.ask").alias("low"), "b.limit")
        bids = materialise(lacking.select("grp", "o_id").join(bids, ["grp", "o_id"], "left"), "pulse-bids")
        lost = bids.where("p_id IS NULL OR low > limit").select("grp").distinct()
        if not lost.isEmpty():
            failed = materialise(failed.union(lost).distinct(), "pulse-failed")
        bids = bids.where("p_id IS NOT NULL").drop("low", "limit").join(failed, "grp", "left_anti")
        both = held.join(failed, "grp", "left_anti").unionByName(bids).groupBy("grp", "o_id", "p_id", "level").agg(F.sum("w").alias("w"), F.first("cost").alias("cost"))
        held = materialise(_kept(both, inst.providers, F.desc("level"), F.col("o_id")), "pulse-held")
    raise RuntimeError("pulses did not settle")


def of_groups(inst: Instance, groups: DataFrame) -> Instance:
    """The part of an instance whose groups are in groups (grp)."""
    chosen = groups.select("grp")
    keep = lambda side: side.join(chosen, "grp", "left_semi").select(*side.columns)
    return replace(inst, customers=keep(inst.customers), providers=keep(inst.providers), costs=None if inst.costs is None else keep(inst.costs))


def bisect_groups(inst: Instance, start: DataFrame, test) -> tuple[DataFrame, dict]:
    """(optimal assignment, counters) of all groups side by side, from a full assignment.

    Each group has ends of its own: every cost up to low is proven too short, high is the longest match of its
    best assignment. test(part, limits, current) tries a limit for each open group and returns the groups that
    failed and full assignments of the others. The nearest-provider bound is tried first, as slack often makes it
    feasible; then the middle one of the costs that occur between the ends. A group without such a cost is done.
    """
    current = materialise(start.select("grp", "o_id", "p_id", "w", "cost"), "bisect-start")
    longest = lambda a: a.groupBy("grp").agg(F.max("cost").alias("high"))
    bounds = nn_lower_bound(inst).select("grp", (F.col("bound") - 1).alias("low"))
    ends = materialise(longest(current).join(bounds, "grp"), "bisect-ends")
    limits = materialise(ends.where("low + 1 < high").select("grp", (F.col("low") + 1).alias("limit")), "bisect-limits")
    counters = {"rounds": 0, "checks": 0}
    while not limits.isEmpty():
        counters["rounds"] += 1
        counters["checks"] += limits.count()
        part = of_groups(inst, limits)
        failed, found = test(part, limits, current.join(limits.select("grp"), "grp", "left_semi"))
        failed, found = materialise(failed.distinct(), "bisect-failed"), materialise(found.select(*current.columns), "bisect-found")
        current = materialise(current.join(found.select("grp").distinct(), "grp", "left_anti").select(*current.columns).union(found), "bisect-current")
        proven = failed.join(limits, "grp").select("grp", "limit")
        ends = materialise(
            longest(current).join(ends.select("grp", F.col("low").alias("before")), "grp").join(proven, "grp", "left")
            .select("grp", "high", F.greatest("before", F.coalesce("limit", "before")).alias("low")), "bisect-ends",
        )
        open_ends = ends.join(limits.select("grp"), "grp", "left_semi").where("low + 1 < high")
        between = range_join(of_groups(inst, open_ends), open_ends.select("grp", F.col("high").alias("limit")), strict=True)
        between = between.select("grp", "cost").join(open_ends.select("grp", "low"), "grp").where("cost > low")
        limits = materialise(between.groupBy("grp").agg(F.percentile_approx("cost", F.lit(0.5), F.lit(10_000)).alias("limit")), "bisect-limits")
    return current, counters


def bulk_exchange(inst: Instance, init: str = "fair") -> tuple[DataFrame, dict]:
    """(optimal assignment, counters): break all matches above a target at once and re-route them, group by group.

    Costs are whole numbers. The target of each group is found by bisect_groups().
    """
    counted = {"broken": 0}

    def test(part: Instance, limits: DataFrame, current: DataFrame):
        held = current.join(limits, "grp")
        counted["broken"] += held.where("cost > limit").count()
        return frame_pulse(part, range_join(part, limits), held.where("cost <= limit").drop("limit"))

    found, counters = bisect_groups(inst, start_of(inst, init), test)
    return found, counters | counted
