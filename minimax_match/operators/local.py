"""Solve every group of an instance in one task with a kernel: co-grouped, never collected.

The assignment comes back as rows (grp, o_id, p_id, w, cost) and the run's statistics as (grp, name, value).
"""

from __future__ import annotations

import json
import math
import resource
import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.kernels import bulk, exchange, flows, sums, threshold, unit
from minimax_match.kernels.points import DRIVING, L1, LINF, SQUARED, PointProblem
from minimax_match.kernels.problem import Problem, completed, from_edges, from_points
from minimax_match.model import Instance, InvalidInstance

SCHEMA = "grp bigint, o_id bigint, p_id bigint, w bigint, cost double, exact bigint, stats string"
#: Costs that are square roots of squared distances enter sums as whole thousandths.
FIXED_POINT = 1000
#: What using a pair costs, where the number of matches counts.
FIXED_CHARGE = 10**9
#: Methods that look distances of points up in an index; all others store the pairs.
INDEXED = ("exchange", "bulk_exchange", "two_step", "fair", "order")
#: Methods that take points and store the pairs that they can need, or none.
OF_POINTS = (*INDEXED, "threshold", "sum")
#: Limits tried between a distance proven too short and one that is enough, where an exchange over the stored pairs follows.
EXCHANGED = 1
#: Partitions a core that groups are dealt to.
TASKS = 8
#: Relations that the tasks make themselves, by name.
METRICS = {"squared": SQUARED, "l1": L1, "linf": LINF, "driving": DRIVING}


def prices(problem: Problem, root: bool) -> np.ndarray:
    """Edge prices as integers: thousandths of the distance, or of the cost itself."""
    return np.rint((np.sqrt(problem.cost.astype(float)) if root else problem.cost.astype(float)) * FIXED_POINT).astype(np.int64)


def run_kernel(problem: Problem | PointProblem, method: str, options: dict) -> tuple[list[tuple] | tuple[np.ndarray, ...], dict]:
    """(matches, statistics) of a local problem by the named method; matches are tuples, or four arrays where there are very many points."""
    began = time.perf_counter()
    root = options.get("root", True)
    init = options.get("init", "fair")
    phases = {}
    sentinel = None
    if options.get("relation"):  # no optimum needs a row above the bound
        problem = threshold.bounded(problem, halved=threshold.HALVED if method == "threshold" else EXCHANGED)
    stored = isinstance(problem, Problem)
    if stored and method in INDEXED and len(problem.cost) < problem.n * problem.m:
        problem, sentinel = completed(problem)
    plain = init == "fair" and options.get("neighbours", "range") == "range" and options.get("acyclic", True) != "each"
    if not stored and plain and (method == "bulk_exchange" or method == "exchange" and problem.n + problem.m >= bulk.LARGE):
        a = bulk.exchange(problem, options.get("acyclic", True))
        matches = a.arrays()
        _describe(problem, a)
    elif method in ("exchange", "bulk_exchange"):
        start = exchange.start_of(problem, init)
        if not stored and options.get("neighbours") == "list" and start.size:
            # whoever can be served better can be over pairs within a bound that holds a full assignment; longer matches only give way
            problem, first = threshold.bounded(problem, halved=EXCHANGED), start
            start = exchange.Assignment(problem)
            start.restart(first.matches())
        phases["init_seconds"] = time.perf_counter() - began
        a = exchange.chain_exchange(problem, neighbours=options.get("neighbours", "range"), acyclic=options.get("acyclic", True), start=start)
        matches = a.matches()
        _describe(problem, a)
    elif method == "threshold":
        flow = options.get("flow", "incremental_two_tree")
        problem = problem if stored else threshold.bounded(problem, flow)
        _, found = threshold.threshold(problem, flow, options.get("variant", "bisect"))
        matches = [(o, p, w, problem.cost_of(o, p)) for o, p, w in found]
        # the stored pairs, the sorted candidates and two arcs of three numbers a pair
        problem.counters["bytes"] = problem.nbytes + 8 * len(problem.cost) + 48 * len(problem.cost)
    elif method in ("fair", "order"):
        matches = exchange.start_of(problem, method).matches()
    elif method == "sum":
        if stored:
            price = prices(problem, root)
            a = sums.auction(problem, price) if options.get("algo") == "auction" else sums.few_providers(problem, price) or sums.shortest_paths(problem, price)
            matches = a.matches()
        elif root and (a := sums.few_providers(problem)) is not None:
            matches = a.matches()
        else:
            price = (lambda c: round(math.sqrt(c) * FIXED_POINT)) if root else (lambda c: c * FIXED_POINT)
            matches = sums.shortest_paths_of_points(problem, price).matches()
    elif method == "two_step":
        first = exchange.chain_exchange(problem, init)
        phases["first_seconds"] = time.perf_counter() - began
        kind = options.get("secondary", "sum_md")
        matches = first.matches()
        if sentinel is not None and matches and first.longest()[0] == sentinel:
            raise exchange.Infeasible(getattr(problem, "witness", []))
        if matches:
            second = problem.restricted(first.longest()[0])
            price = secondary_prices(second, kind, root)
            a = sums.few_providers(second, price) or sums.shortest_paths(second, price)
            if kind == "fewest":
                least = sum(w * int(price[_edge(second, o, p)]) for o, p, w, _ in a.matches())
                problem.counters["fewest_bound"] = -(-least // FIXED_CHARGE)
                exchange.cancel_cycles(a)
                a = min(first, a, key=lambda x: x.size)
            matches = a.matches()
    elif method == "threshold_unit":
        _, matches = unit.threshold_unit(problem)
    else:
        raise ValueError(f"unknown method {method!r}")
    if sentinel is not None and any(c == sentinel for *_, c in matches):
        if method not in ("fair", "order"):
            raise exchange.Infeasible(getattr(problem, "witness", []))
        raise exchange.Infeasible([o for o, _, _, c in matches if c == sentinel])
    peak = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss * 1024  # of the worker so far
    n_matches = len(matches[0]) if isinstance(matches, tuple) else len(matches)
    stats = {"seconds": time.perf_counter() - began, "n_matches": n_matches, "peak_rss": peak, **phases, **problem.counters}
    return matches, stats


def _describe(problem: Problem | PointProblem, a: exchange.Assignment) -> None:
    """Counters of an exchange that ended with a."""
    top = a.longest()
    if problem.witness and top is not None:
        need, room = exchange.hall_witness(problem, problem.witness, top[0])
        problem.counters["witness_demand"], problem.counters["witness_capacity"] = need, room
    turns = problem.counters.get("r_extreme", 0)
    problem.counters["t_mean"] = problem.counters.get("chains", 0) / max(1, turns)
    problem.counters["c_mean"] = problem.counters.get("cycles", 0) / max(1, turns)
    problem.counters["bytes"] = problem.nbytes + a.nbytes


def _edge(problem: Problem, o: int, p: int) -> int:
    row = problem.row(o)
    return row.start + int(np.flatnonzero(problem.provider[row] == p)[0])


def secondary_prices(problem: Problem, kind: str, root: bool) -> np.ndarray:
    if kind == "sum_md":
        return prices(problem, root)
    if kind == "fewest":
        # A pair costs one as soon as it is used. Spread over the most it can carry, that is a linear price whose least
        # total is a lower bound of the number of matches; the assignment is an approximation within |P| + |O| - 1.
        owner = np.repeat(np.arange(problem.n), np.diff(problem.start))
        return FIXED_CHARGE // np.maximum(1, np.minimum(problem.need[owner], problem.room[problem.provider]))
    if kind == "lexi":  # every cost outweighs all units of any smaller one
        values = np.unique(problem.cost)
        units = int(problem.need.sum()) + 1
        rank = np.searchsorted(values, problem.cost)
        return np.array([units ** int(r) for r in rank], dtype=object)
    raise ValueError(f"unknown secondary objective {kind!r}")


def _rows(grp: int, ids_o, ids_p, matches, stats) -> pd.DataFrame:
    if isinstance(matches, tuple):
        o, p, w, cost = matches
        row = lambda v: pd.array(np.r_[v, 0], dtype="Int64")
        out = pd.DataFrame({"grp": grp, "o_id": row(ids_o[o]), "p_id": row(ids_p[p]), "w": row(w), "cost": np.r_[cost.astype(float), np.nan], "exact": row(cost)})
        out.loc[len(o), ["o_id", "p_id", "w", "exact"]] = pd.NA
        out["stats"] = None
        out.loc[len(o), "stats"] = json.dumps(stats, default=float)
        return out
    whole = not matches or isinstance(matches[0][3], (int, np.integer))
    whole_number = lambda values: pd.array([*values, None], dtype="Int64")
    return pd.DataFrame(
        {
            "grp": grp,
            "o_id": whole_number(int(ids_o[o]) for o, _, _, _ in matches),
            "p_id": whole_number(int(ids_p[p]) for _, p, _, _ in matches),
            "w": whole_number(int(w) for _, _, w, _ in matches),
            "cost": [*(float(c) for *_, c in matches), None],
            "exact": whole_number(int(c) if whole else None for *_, c in matches),
            "stats": [*[None] * len(matches), json.dumps(stats, default=float)],
        }
    )


def _solved(grp: int, ids_o, ids_p, make: Callable[[], Problem], method: str, options: dict) -> pd.DataFrame:
    try:
        matches, stats = run_kernel(make(), method, options)
    except exchange.Infeasible as e:
        matches, stats = [], {"infeasible": 1, "witness": [int(ids_o[o]) for o in e.witness[:1000]]}
    return _rows(grp, ids_o, ids_p, matches, stats)


def dealt(rows: DataFrame, key: str) -> DataFrame:
    """rows with each group in one of several partitions, which adaptive execution leaves apart: small tables may be long work."""
    return rows.repartition(rows.sparkSession.sparkContext.defaultParallelism * TASKS, key)


def solve_groups(inst: Instance, method: str, **options) -> DataFrame:
    """Raw rows of SCHEMA for every group; see split()."""
    dim = inst.dim
    if inst.metric is not None:
        if method not in ("exchange", "bulk_exchange", "threshold"):
            raise InvalidInstance(f"{method} takes given relations only")
        options = {"root": False, "relation": True} | options
    if inst.costs is None:
        metric = METRICS[inst.metric or "squared"]
        o = inst.customers.select("grp", "o_id", "w", *[F.col("x")[i].alias(f"x{i}") for i in range(dim)])
        # new names: both sides may stem from one table
        p = inst.providers.select(F.col("grp").alias("g"), F.col("p_id").alias("p_id"), F.col("w").alias("w"), *[F.col("x")[i].alias(f"x{i}") for i in range(dim)])

        def on_points(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
            if not len(left):
                return pd.DataFrame(columns=["grp", "o_id", "p_id", "w", "cost", "exact", "stats"])
            left, right = left.sort_values("o_id"), right.sort_values("p_id")
            axes = [f"x{i}" for i in range(dim)]
            kind = PointProblem if method in OF_POINTS and options.get("algo") != "auction" else from_points
            more = {} if kind is from_points else {"metric": metric}
            make = lambda: kind(left["w"], right["w"], left[axes].to_numpy(), right[axes].to_numpy(), **more)
            return _solved(int(left["grp"].iloc[0]), left["o_id"].to_numpy(), right["p_id"].to_numpy(), make, method, options)

        return dealt(o, "grp").groupBy("grp").cogroup(dealt(p, "g").groupBy("g")).applyInPandas(on_points, SCHEMA)
    options = {"root": False} | options
    p = inst.providers.select(F.col("grp").alias("gp"), F.col("p_id").alias("pp"), F.col("w").alias("p_w"))
    edges = inst.costs.join(p, (F.col("grp") == F.col("gp")) & (F.col("p_id") == F.col("pp"))).select("grp", "o_id", "p_id", "cost", "p_w")
    # new names on the edges: both sides may stem from one table
    edges = edges.select(F.col("grp").alias("g"), F.col("o_id").alias("o"), F.col("p_id").alias("p"), F.col("cost").alias("c"), "p_w")
    o = inst.customers.select("grp", "o_id", "w")

    def on_edges(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left):
            return pd.DataFrame(columns=["grp", "o_id", "p_id", "w", "cost", "exact", "stats"])
        left = left.sort_values("o_id")
        ids_o = left["o_id"].to_numpy()
        known = np.isin(right["o"], ids_o)
        right = right if known.all() else right[known]
        ids_p, first, index = np.unique(right["p"], return_index=True, return_inverse=True)
        make = lambda: from_edges(left["w"], right["p_w"].to_numpy()[first], np.searchsorted(ids_o, right["o"]), index, right["c"].to_numpy())
        return _solved(int(left["grp"].iloc[0]), ids_o, ids_p, make, method, options)

    return dealt(o, "grp").groupBy("grp").cogroup(dealt(edges, "g").groupBy("g")).applyInPandas(on_edges, SCHEMA)


def _with_assignment(inst: Instance, assignment: DataFrame, run, schema: str) -> DataFrame:
    """run(customer ids, assignment) for each group of points with its part of an assignment, in a task each."""
    if inst.costs is not None:
        raise InvalidInstance("this takes points")
    axes = [f"x{i}" for i in range(inst.dim)]
    held = assignment.groupBy(F.col("grp").alias("ga"), F.col("o_id").alias("oa")).agg(F.collect_list("p_id").alias("ps"), F.collect_list("w").alias("ws"))
    o = inst.customers.join(held, (F.col("grp") == F.col("ga")) & (F.col("o_id") == F.col("oa")), "left")
    o = o.select("grp", "o_id", "w", "ps", "ws", *[F.col("x")[i].alias(c) for i, c in enumerate(axes)])
    p = inst.providers.select(F.col("grp").alias("g"), F.col("p_id").alias("p_id"), F.col("w").alias("w"), *[F.col("x")[i].alias(c) for i, c in enumerate(axes)])

    def of_group(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        left, right = left.sort_values("o_id"), right.sort_values("p_id")
        problem = PointProblem(left["w"], right["w"], left[axes].to_numpy(), right[axes].to_numpy())
        place = {p: k for k, p in enumerate(right["p_id"].tolist())}
        a = exchange.Assignment(problem)
        for k, (ps, ws) in enumerate(zip(left["ps"], left["ws"])):
            for p, w in zip(ps if ps is not None else (), ws if ws is not None else ()):
                a.add(k, place[p], int(w), problem.cost_of(k, place[p]))
        return run(left["grp"].iloc[0] if len(left) else None, left["o_id"].to_numpy(), a)

    return dealt(o, "grp").groupBy("grp").cogroup(dealt(p, "g").groupBy("g")).applyInPandas(of_group, schema)


def certify_groups(inst: Instance, assignment: DataFrame) -> DataFrame:
    """(grp, mmd, demand, capacity, optimal) of a full assignment of points, each group in a task.

    A search for shorter hops starts from the assignment itself. Where it fails, the customers that it reached
    need more (demand) than all providers strictly within mmd of them have (capacity).
    """

    def run(grp, ids, a: exchange.Assignment) -> pd.DataFrame:
        rows = []
        if len(ids):
            if any(a.lack) or (a.free < 0).any():
                raise ValueError("the assignment isn't full")
            top = a.longest()
            optimal, witness = exchange.certified(a)
            rows.append((grp, top[0], *(exchange.hall_witness(a.problem, witness, top[0]) if optimal else (None, None)), optimal))
        out = pd.DataFrame(rows, columns=["grp", "mmd", "demand", "capacity", "optimal"])
        return out.astype({"demand": "Int64", "capacity": "Int64"})

    return _with_assignment(inst, assignment, run, "grp bigint, mmd bigint, demand bigint, capacity bigint, optimal boolean")


def satisfiable_groups(inst: Instance, assignment: DataFrame, limit: int) -> DataFrame:
    """(grp, o_id, satisfiable, available, occupied): can a customer get more over hops shorter than limit?

    available and occupied count the providers strictly within limit that have, and don't have, capacity left. The
    assignment may be partial. Each group is searched in a task, once, backward from the capacity that is left.
    """

    def run(grp, ids, a: exchange.Assignment) -> pd.DataFrame:
        can = exchange.satisfiable(a, limit)
        at, near, _ = a.problem.reach(np.arange(len(ids)), limit, True)
        free = a.free[near] > 0
        count = lambda chosen: np.bincount(at[chosen], minlength=len(ids))[: len(ids)]
        return pd.DataFrame({"grp": grp, "o_id": ids, "satisfiable": can, "available": count(free), "occupied": count(~free)})

    return _with_assignment(inst, assignment, run, "grp bigint, o_id bigint, satisfiable boolean, available bigint, occupied bigint")


def split(raw: DataFrame, whole: bool = True) -> tuple[DataFrame, DataFrame]:
    """(assignment, stats) of solve_groups() rows; costs are bigint, or double if whole is false."""
    cost = F.col("exact") if whole else F.col("cost")
    assignment = raw.where("stats IS NULL").select("grp", "o_id", "p_id", "w", cost.alias("cost"))
    return assignment, raw.where("stats IS NOT NULL").select("grp", "stats")


def flow_kernel(algo: str):
    """applyInPandas function over edges (comp, o_id, p_id, cost, o_w, p_w): positive flows of one component."""

    def run(edges: pd.DataFrame) -> pd.DataFrame:
        ids_o, index_o = np.unique(edges["o_id"], return_inverse=True)
        ids_p, index_p = np.unique(edges["p_id"], return_inverse=True)
        need, room = np.zeros(len(ids_o), np.int64), np.zeros(len(ids_p), np.int64)
        need[index_o], room[index_p] = edges["o_w"], edges["p_w"]
        problem = from_edges(need, room, index_o, index_p, edges["cost"].to_numpy())
        _, found, _ = flows.max_flow(problem, problem.cost.max(), algo)
        comp = edges["comp"].iloc[0]
        return pd.DataFrame([(comp, ids_o[o], ids_p[p], w, problem.cost_of(o, p)) for o, p, w in found], columns=["comp", "o_id", "p_id", "w", "cost"])

    return run
