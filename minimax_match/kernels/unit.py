"""Unit weights: phase-wise bipartite matching, its planar variant with a deletable index, and brute force."""

from __future__ import annotations

from itertools import permutations

import numpy as np

from minimax_match.kernels.exchange import Infeasible
from minimax_match.kernels.problem import Problem


def hopcroft_karp(n: int, m: int, near) -> list[int]:
    """Largest matching; near(o) gives the providers of customer o. Returns the provider of each customer or -1."""
    mate_o, mate_p = [-1] * n, [-1] * m
    rows = [list(near(o)) for o in range(n)]
    while True:
        level = {o: 0 for o in range(n) if mate_o[o] < 0}
        queue, found = list(level), False
        for o in queue:
            for p in rows[o]:
                c = mate_p[p]
                if c < 0:
                    found = True
                elif c not in level:
                    level[c] = level[o] + 1
                    queue.append(c)
        if not found:
            return mate_o
        at = [0] * n
        for root in [o for o in range(n) if mate_o[o] < 0]:
            path = [root]
            while path:
                o = path[-1]
                if at[o] == len(rows[o]):
                    level.pop(o, None)
                    path.pop()
                    continue
                p = rows[o][at[o]]
                at[o] += 1
                c = mate_p[p]
                if c < 0:
                    for x in reversed(path):
                        mate_o[x], p = p, mate_o[x]
                        mate_p[mate_o[x]] = x
                    break
                if level.get(c) == level[o] + 1:
                    path.append(c)


def threshold_unit(problem: Problem) -> tuple[object, list[tuple]]:
    """(bottleneck, matches (customer, provider, 1, cost)) of a unit instance: bisect the costs, test each with a largest matching."""
    values = np.unique(problem.cost)
    lo, hi, best = 0, len(values) - 1, None
    while lo < hi or best is None:
        mid = (lo + hi) // 2
        count = problem.within(values[mid])
        mates = hopcroft_karp(problem.n, problem.m, lambda o: problem.provider[problem.start[o] : problem.start[o] + count[o]].tolist())
        problem.count("checks")
        if min(mates) >= 0:
            best, hi = mates, mid
        elif lo == hi:
            raise Infeasible([o for o, p in enumerate(mates) if p < 0])
        else:
            lo = mid + 1
    return values[hi].item(), [(o, p, 1, problem.cost_of(o, p)) for o, p in enumerate(best)]


class Grid:
    """Points of the plane in cells; near() yields and delete() removes points, each at most once a phase."""

    def __init__(self, y: np.ndarray, side: int):
        self.side, self.cells = max(1, side), {}
        for p, (a, b) in enumerate(y.tolist()):
            self.cells.setdefault((a // self.side, b // self.side), {})[p] = (a, b)

    def take_near(self, x, limit: int, wanted) -> int:
        """Remove and return one point within squared distance limit of x for which wanted holds, or -1."""
        cx, cy = x[0] // self.side, x[1] // self.side
        for i in (cx - 1, cx, cx + 1):
            for j in (cy - 1, cy, cy + 1):
                cell = self.cells.get((i, j))
                if not cell:
                    continue
                for p, (a, b) in cell.items():
                    if (a - x[0]) ** 2 + (b - x[1]) ** 2 <= limit and wanted(p):
                        del cell[p]
                        return p
        return -1


def planar_match(x: np.ndarray, y: np.ndarray, limit: int) -> bool:
    """Does a perfect matching with squared distances up to limit exist? Edges are never stored."""
    side = int(np.ceil(np.sqrt(limit))) or 1
    n, m = len(x), len(y)
    points = x.tolist()
    mate_o, mate_p = [-1] * n, [-1] * m
    while True:
        grid, level_p, reached = Grid(y, side), {}, False
        level = {o: 0 for o in range(n) if mate_o[o] < 0}
        if not level:
            return True
        queue = list(level)
        for o in queue:  # each provider is taken from the index once: linear many queries in all
            while (p := grid.take_near(points[o], limit, lambda _: True)) >= 0:
                level_p[p] = level[o]
                c = mate_p[p]
                if c < 0:
                    reached = True
                elif c not in level:
                    level[c] = level[o] + 1
                    queue.append(c)
        if not reached:
            return False
        grid = Grid(y, side)
        for root in [o for o in range(n) if mate_o[o] < 0]:
            path = [root]
            while path:
                o = path[-1]
                p = grid.take_near(points[o], limit, lambda q: level_p.get(q) == level[o])
                if p < 0:
                    path.pop()
                    continue
                c = mate_p[p]
                if c < 0:
                    for v in reversed(path):
                        mate_o[v], p = p, mate_o[v]
                        mate_p[mate_o[v]] = v
                    break
                path.append(c)


def planar_unit(x: np.ndarray, y: np.ndarray) -> int:
    """Squared bottleneck of two equally large sets of integer points of the plane, by bisection on the integers."""
    x, y = np.asarray(x, np.int64), np.asarray(y, np.int64)
    lo, hi = -1, int(((np.maximum(x.max(0), y.max(0)) - np.minimum(x.min(0), y.min(0))) ** 2).sum())
    while hi - lo > 1:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if planar_match(x, y, mid) else (mid, hi)
    return hi


def brute_force(cost) -> int:
    """Bottleneck of a square unit instance over all n! full assignments."""
    n = len(cost)
    return min(max(cost[o][p] for o, p in enumerate(order)) for order in permutations(range(n))) if n else 0
