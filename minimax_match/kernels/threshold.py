"""Bisection over candidate costs with a maximum-flow test, and its variants."""

from __future__ import annotations

import numpy as np

from minimax_match.kernels import waves
from minimax_match.kernels.exchange import Infeasible, fair_init
from minimax_match.kernels.flows import max_flow
from minimax_match.kernels.points import PointProblem
from minimax_match.kernels.problem import Problem

#: Limits that are tried between a distance proven too short and one that is enough, before flow tests begin.
HALVED = 8


def feasible(problem: Problem, limit, algo: str):
    """(flows or None, customers on the short side of a minimum cut)."""
    value, flows, graph = max_flow(problem, limit, algo)
    if value == problem.need.sum():
        return flows, []
    seen = graph.reached()
    return None, [o for o in range(problem.n) if not seen[o]]


def threshold(problem: Problem, algo: str = "incremental_two_tree", variant: str = "bisect"):
    """(optimum, flows). variant: scan, bisect, bracket or cutjump.

    scan tests every candidate from the smallest up; bisect halves the sorted list; bracket first bounds it by
    the largest cheapest provider and by a greedy assignment; cutjump raises a lower bound to the least cost
    that can leave the cut found, and never stores the candidates.
    """
    if not problem.n:
        return None, []
    if (problem.start[1:] == problem.start[:-1]).any():
        raise Infeasible(np.flatnonzero(problem.start[1:] == problem.start[:-1]).tolist())
    if variant == "cutjump":
        return _cutjump(problem, algo)
    values = np.unique(problem.cost)
    problem.counters["n_candidates"] = len(values)
    if variant == "scan":
        for v in values.tolist():
            flows, cut = feasible(problem, v, algo)
            if flows is not None:
                return v, flows
        raise Infeasible(cut)
    lo, hi = 0 if problem.proven is None else int(np.searchsorted(values, problem.proven, "right")), len(values) - 1
    if variant == "bracket":
        lo = max(lo, int(np.searchsorted(values, problem.cost[problem.start[:-1]].max())))
        try:
            hi = int(np.searchsorted(values, fair_init(problem).longest()[0]))
        except Infeasible:
            pass
    best, cut = None, []
    at = hi
    while best is None or lo < hi:
        flows, cut = feasible(problem, values[at].item(), algo)
        if flows is None:
            if best is None:
                raise Infeasible(cut)
            lo = at + 1
        else:
            best, hi = flows, at
        at = (lo + hi) // 2
    return values[hi].item(), best


def _holds(problem: PointProblem, stored: Problem, limit: int, algo: str) -> bool:
    """Is there a full assignment over the stored pairs, those of problem up to limit? By waves, where they fit."""
    pairs = waves.Pairs.within(problem, limit + 1)
    if pairs is None:
        return feasible(stored, limit, algo)[0] is not None
    return waves.Waves(problem, []).shorter(limit + 1, pairs) is not None


def bounded(problem: PointProblem, algo: str = "incremental_two_tree", halved: int = HALVED) -> Problem:
    """The stored pairs up to a distance within which a full assignment exists.

    The first one tried is the least at which every customer has a provider, a lower bound; it grows by half. Between the last that
    failed (proven) and the first that holds, halved more are tried. No optimum
    needs a longer pair, so threshold() finds it among these. All pairs, if there is no full assignment.
    """
    limit, widest = problem.first_limit(), problem.widest()
    stored = problem.restricted(limit)
    while limit < widest and (stored.start[1:] == stored.start[:-1]).any():
        limit = limit * 9 // 4 + 1
        stored = problem.restricted(limit)
    if limit < widest and problem.n:
        limit = int(stored.cost[stored.start[:-1]].max())
        stored = stored.restricted(limit)
        proven = None
        while limit < widest and not _holds(problem, stored, limit, algo):
            proven, limit = limit, limit * 9 // 4 + 1
            stored = problem.restricted(limit)
        for _ in range(halved if proven is not None and limit < widest else 0):
            middle = (proven + limit) // 2
            some = stored.restricted(middle)
            if _holds(problem, some, middle, algo):
                limit, stored = middle, some
            else:
                proven = middle
        stored.proven = proven
    return stored


def _cutjump(problem: Problem, algo: str):
    """Every limit tested is a lower bound of the optimum, so the first feasible one is the optimum."""
    limit = problem.cost[problem.start[:-1]].max()
    while True:
        flows, cut = feasible(problem, limit, algo)
        if flows is not None:
            return limit.item(), flows
        # a full assignment must use a pair that leaves the cut: the least cost above the limit among its customers
        rows = np.concatenate([problem.cost[problem.row(o)] for o in cut])
        rows = rows[rows > limit]
        if not len(rows):
            raise Infeasible(cut)
        limit = rows.min()
