"""A local instance of points: distances are looked up in a grid of the providers and never stored."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

from minimax_match.kernels.problem import Problem, from_edges, from_points

#: Pairs whose distances are computed at once.
STEP = 1 << 20
#: Pairs of a ring that the fair start holds at once.
MOST = 1 << 22
#: Customers of the order start that are looked up at once.
TURN = 256
#: Pairs of it that are tried between two looks at who still lacks and has room.
BLOCK = 1 << 15


@dataclass(frozen=True)
class Metric:
    """A cost of two points: cost(x, y) of rows of coordinates, and reach(c), the most that one axis differs where the cost is at most c.

    rise(d) is a cost that no pair exceeds whose axes differ by d at most, in dim axes.
    """

    cost: Callable[[np.ndarray, np.ndarray], np.ndarray]
    reach: Callable[[int], int]
    rise: Callable[[int, int], int]


def _squared(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    out = np.zeros(len(x), np.int64)
    for k in range(x.shape[1]):
        diff = x[:, k] - y[:, k]
        out += diff * diff
    return out


SQUARED = Metric(_squared, math.isqrt, lambda d, dim: dim * d * d)
L1 = Metric(lambda x, y: np.abs(x - y).sum(axis=1), int, lambda d, dim: dim * d)
LINF = Metric(lambda x, y: np.abs(x - y).max(axis=1), int, lambda d, dim: d)


def _driving(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.abs(x - y).sum(axis=1) * np.where(x[:, 0] <= y[:, 0], 10, 13) + np.abs(x[:, 0] + y[:, 0]) % 1000


#: workloads.driving_proxy: a unit of the way costs 10 or 13, and less than 1000 are added.
DRIVING = Metric(_driving, lambda c: int(c) // 10, lambda d, dim: 13 * dim * d + 999)


@dataclass
class PointProblem:
    """Customers at x and providers at y (whole coordinates); costs are squared distances, or those of metric.

    The first two axes of the providers are cut into cells, about two providers each. A range query reads the
    cells that the range touches, a run of cells along the first axis at a time.
    """

    need: np.ndarray
    room: np.ndarray
    x: np.ndarray
    y: np.ndarray
    counters: dict = field(default_factory=dict)
    metric: Metric = SQUARED
    absent = None  # no pair is missing

    def __post_init__(self):
        self.need, self.room = np.asarray(self.need, np.int64), np.asarray(self.room, np.int64)
        self.x, self.y = np.asarray(self.x, np.int64), np.asarray(self.y, np.int64)
        axes = min(2, self.y.shape[1])
        self.low = self.y[:, :axes].min(axis=0) if self.m else np.zeros(axes, np.int64)
        extent = int((self.y[:, :axes].max(axis=0) - self.low).max()) + 1 if self.m else 1
        self.across = max(1, int(math.sqrt(self.m / 2)) if axes > 1 else self.m // 2)
        self.side = -(-extent // self.across)
        cell = (self.y[:, :axes] - self.low) // self.side
        self.down = self.across if axes > 1 else 1
        key = cell[:, 0] + (cell[:, 1] * self.across if axes > 1 else 0)
        self.order = np.argsort(key, kind="stable")
        self.first = np.searchsorted(key[self.order], np.arange(self.across * self.down + 1))

    @property
    def n(self) -> int:
        return len(self.need)

    @property
    def m(self) -> int:
        return len(self.room)

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.need, self.room, self.x, self.y, self.order, self.first))

    def count(self, name: str, by: float = 1) -> None:
        self.counters[name] = self.counters.get(name, 0) + by

    def cost_of(self, o: int, p: int) -> int:
        return int(self.metric.cost(self.x[o : o + 1], self.y[p : p + 1])[0])

    def costs(self, o: np.ndarray, p: np.ndarray) -> np.ndarray:
        return self.metric.cost(self.x[o], self.y[p])

    def restricted(self, limit) -> Problem:
        """The stored pairs up to limit (all pairs, if None)."""
        if self.metric is SQUARED:
            found = from_points(self.need, self.room, self.x, self.y, limit)
        else:
            found = from_edges(self.need, self.room, *self.reach(np.arange(self.n), self.widest() if limit is None else limit))
        found.counters = self.counters
        return found

    def reach(self, customers: np.ndarray, limit: int, strict: bool = False, wanted: np.ndarray | None = None, most: int | None = None):
        """(at, provider, cost) of pairs of customers[at] and wanted providers that cost at most limit (less, if strict).

        None as soon as there are more than most.
        """
        parts, held_rows = [[], [], []], 0
        span = self.metric.reach(max(0, int(limit))) // self.side + 1
        if (2 * span + 1) * min(self.down, 2 * span + 1) >= self.across * self.down:
            chosen = np.arange(self.m) if wanted is None else np.flatnonzero(wanted)
            runs = None
        else:
            cell = (self.x[customers][:, : len(self.low)] - self.low) // self.side
            rows = np.arange(-span, span + 1) if self.down > 1 else np.zeros(1, np.int64)
            row = cell[:, 1:2] + rows if self.down > 1 else np.zeros((len(customers), 1), np.int64)
            left = np.maximum(cell[:, 0] - span, 0)[:, None]
            right = np.minimum(cell[:, 0] + span, self.across - 1)[:, None]
            ok = (row >= 0) & (row < self.down) & (left <= right)
            base = np.clip(row, 0, self.down - 1) * self.across
            lo = np.where(ok, self.first[base + np.minimum(left, self.across - 1)], 0).ravel()
            size = np.where(ok, self.first[base + np.maximum(right, 0) + 1], 0).ravel() - lo
            runs = lo, np.where(ok.ravel(), size, 0), np.repeat(np.arange(len(customers)), rows.size)
        per = max(1, len(runs[1]) * STEP // max(1, int(runs[1].sum()))) if runs else max(1, STEP // max(1, len(chosen)))
        for a in range(0, len(runs[1]) if runs else len(customers), per):
            if runs:
                lo, size, owner = (v[a : a + per] for v in runs)
                at = np.repeat(owner, size)
                p = self.order[np.repeat(lo - (np.cumsum(size) - size), size) + np.arange(size.sum())]
                if wanted is not None:
                    keep = wanted[p]
                    at, p = at[keep], p[keep]
            else:
                at = np.repeat(np.arange(a, min(a + per, len(customers))), len(chosen))
                p = np.tile(chosen, len(at) // max(1, len(chosen)))
            cost = self.costs(customers[at], p)
            keep = cost < limit if strict else cost <= limit
            for held, v in zip(parts, (at, p, cost)):
                held.append(v[keep])
            held_rows += len(parts[0][-1])
            if most is not None and held_rows > most:
                return None
        none = np.zeros(0, np.int64)
        at, p, cost = (np.concatenate(v) if v else none for v in parts)
        return at, p, cost

    def table(self) -> np.ndarray:
        """Costs of all pairs by customer and provider."""
        return self.costs(np.repeat(np.arange(self.n), self.m), np.tile(np.arange(self.m), self.n)).reshape(self.n, self.m)

    def widest(self) -> int:
        """A cost that no pair exceeds."""
        if not self.n or not self.m:
            return 0
        both = np.maximum(self.x.max(axis=0), self.y.max(axis=0)) - np.minimum(self.x.min(axis=0), self.y.min(axis=0))
        return sum(int(v) ** 2 for v in both) if self.metric is SQUARED else self.metric.rise(int(both.max()), len(both))

    def first_limit(self) -> int:
        """Cost of a range that holds a few providers on average."""
        return self.metric.rise(2 * int(self.side), 1)


def fair_start(problem: PointProblem, a) -> list[int]:
    """Fill assignment a with pairs by increasing cost (ties by customer, then provider); returns customers left short.

    Rings grow by half, but stay narrow enough to hold at most MOST pairs or one cost: pairs of a ring are looked up only for
    customers that still lack and providers with room.
    """
    done, limit, widest = -1, problem.first_limit(), problem.widest()
    lack = np.array(a.lack)
    while True:
        short = np.flatnonzero(lack > 0)
        if not len(short) or done >= widest:
            return short.tolist()
        while (found := problem.reach(short, limit, wanted=a.free > 0, most=MOST if limit > done + 1 else None)) is None:
            limit = done + max(1, (limit - done) // 2)
        at, p, cost = found
        keep = cost > done
        o, p, cost = short[at[keep]], p[keep], cost[keep]
        order = np.lexsort((p, o, cost))
        for lo in range(0, len(order), BLOCK):
            some = order[lo : lo + BLOCK]
            some = some[(lack[o[some]] > 0) & (a.free[p[some]] > 0)]
            for c, q, d in zip(o[some].tolist(), p[some].tolist(), cost[some].tolist()):
                if a.lack[c]:
                    by = min(a.lack[c], int(a.free[q]))
                    if by:
                        a.add(c, q, by, d)
            touched = np.unique(o[some])
            lack[touched] = [a.lack[c] for c in touched.tolist()]
        done, limit = limit, limit * 9 // 4 + 1


def order_start(problem: PointProblem, a, order=None) -> list[int]:
    """Fill a customer by customer, each from its nearest providers with room; returns the first that stays short."""
    near, widest = problem.first_limit(), problem.widest()
    turn = np.arange(problem.n) if order is None else np.asarray(order)
    for lo in range(0, len(turn), TURN):
        some = turn[lo : lo + TURN]
        # one look-up for all of them; room only shrinks, so it is asked for again when a customer's turn comes
        while (found := problem.reach(some, near, wanted=a.free > 0, most=MOST if near else None)) is None:
            near //= 4
        by_cost = np.lexsort((found[1], found[2], found[0]))
        ends = np.searchsorted(found[0][by_cost], np.arange(len(some) + 1)).tolist()
        providers, costs, missed = found[1][by_cost].tolist(), found[2][by_cost].tolist(), 0
        for i, o in enumerate(some.tolist()):
            for k in range(ends[i], ends[i + 1]):
                if not a.lack[o]:
                    break
                a.add(o, providers[k], int(min(a.lack[o], a.free[providers[k]])), costs[k])
            limit, one, missed = near, np.array([o]), missed + bool(a.lack[o])
            while a.lack[o]:
                if limit >= widest:
                    return [o]
                limit = 4 * limit + 1
                _, p, cost = problem.reach(one, limit, wanted=a.free > 0)
                for k in np.lexsort((p, cost)).tolist():
                    a.add(o, int(p[k]), int(min(a.lack[o], a.free[p[k]])), int(cost[k]))
                    if not a.lack[o]:
                        break
        if 4 * missed > len(some):
            near = min(4 * near + 1, widest)
    return []
