"""A local instance: weights and, for each customer, its providers by increasing cost."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np


@dataclass
class Problem:
    """Customers 0..n-1 and providers 0..m-1; row i of the edges is provider[start[i]:start[i+1]], cheapest first.

    Ties are in the order of the provider's index, so costs and indices fix every choice. Costs are integers
    (squared distances) or floats; they are only ever compared, never recomputed. Missing pairs are forbidden, unless
    absent is their cost, which is above all others.
    """

    need: np.ndarray
    room: np.ndarray
    start: np.ndarray
    provider: np.ndarray
    cost: np.ndarray
    counters: dict = field(default_factory=dict)
    absent: object = None
    proven: object = None  # a limit that is known to be too short

    @property
    def n(self) -> int:
        return len(self.need)

    @property
    def m(self) -> int:
        return len(self.room)

    def count(self, name: str, by: float = 1) -> None:
        self.counters[name] = self.counters.get(name, 0) + by

    def row(self, i: int) -> slice:
        return slice(self.start[i], self.start[i + 1])

    def within(self, limit, strict: bool = False) -> np.ndarray:
        """For each customer how many of its providers cost at most limit (less than it, if strict)."""
        ok = self.cost < limit if strict else self.cost <= limit
        total = np.r_[0, np.cumsum(ok)]
        return total[self.start[1:]] - total[self.start[:-1]]

    def cost_of(self, i: int, p: int):
        row = self.row(i)
        at = np.flatnonzero(self.provider[row] == p)
        return self.cost[row][at[0]] if len(at) else self.absent

    def table(self) -> np.ndarray | None:
        """Costs of all pairs by customer and provider; None if some are missing."""
        if len(self.cost) < self.n * self.m:
            return None
        out = np.empty((self.n, self.m), self.cost.dtype)
        out[np.repeat(np.arange(self.n), np.diff(self.start)), self.provider] = self.cost
        return out

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.need, self.room, self.start, self.provider, self.cost))

    def reach(self, customers: np.ndarray, limit, strict: bool = False, wanted: np.ndarray | None = None):
        """(at, provider, cost) of pairs of customers[at] and wanted providers that cost at most limit (less, if strict)."""
        side = "left" if strict else "right"
        starts = [int(self.start[o]) for o in customers.tolist()]
        ends = [a + int(self.cost[a : self.start[o + 1]].searchsorted(limit, side)) for a, o in zip(starts, customers.tolist())]
        at = np.repeat(np.arange(len(starts)), [z - a for a, z in zip(starts, ends)])
        p = np.concatenate([self.provider[a:z] for a, z in zip(starts, ends)])
        cost = np.concatenate([self.cost[a:z] for a, z in zip(starts, ends)])
        if wanted is None:
            return at, p, cost
        keep = wanted[p]
        return at[keep], p[keep], cost[keep]

    def restricted(self, limit) -> Problem:
        keep = self.cost <= limit
        total = np.r_[0, np.cumsum(keep)]
        return Problem(self.need, self.room, total[self.start], self.provider[keep], self.cost[keep], self.counters)


def completed(problem: Problem) -> tuple[Problem, object]:
    """problem with every missing pair at a cost above all others, and that cost; missing pairs aren't stored.

    A greedy start can run into a dead end on a sparse problem that has a full assignment; on the completed one
    it can't, and an optimum at the added cost proves that there is none.
    """
    top = problem.cost.max().item() + 1 if len(problem.cost) else 1
    return replace(problem, absent=top), top


def from_edges(need, room, customer, provider, cost) -> Problem:
    """A problem from an edge list; a missing pair is forbidden."""
    customer, provider, cost = map(np.asarray, (customer, provider, cost))
    order = np.lexsort((provider, cost, customer))
    start = np.searchsorted(customer[order], np.arange(len(need) + 1))
    return Problem(np.asarray(need, np.int64), np.asarray(room, np.int64), start, provider[order].astype(np.int64), cost[order])


def from_points(need, room, x: np.ndarray, y: np.ndarray, limit=None) -> Problem:
    """All pairs of customers at x and providers at y (integer coordinates), up to squared distance limit."""
    x, y = np.asarray(x, np.int64), np.asarray(y, np.int64)
    if limit is not None and len(x) * len(y) > 2_000_000 and len(y) > 64:
        return _from_grid(need, room, x, y, int(limit))
    starts, providers, costs, at = [0], [], [], 0
    step = max(1, 2_000_000 // max(1, len(y)))
    for lo in range(0, len(x), step):
        d2 = _squares(x[lo : lo + step], y)
        order = np.argsort(d2, axis=1, kind="stable")
        d2 = np.take_along_axis(d2, order, axis=1)
        if limit is None:
            providers.append(order.ravel())
            costs.append(d2.ravel())
            sizes = np.full(len(d2), len(y))
        else:
            keep = d2 <= limit
            providers.append(order[keep])
            costs.append(d2[keep])
            sizes = keep.sum(axis=1)
        starts.append(at + np.cumsum(sizes))
        at = int(starts[-1][-1])
    start = np.concatenate([np.atleast_1d(s) for s in starts])
    none = np.zeros(0, np.int64)
    return Problem(
        np.asarray(need, np.int64), np.asarray(room, np.int64), start,
        np.concatenate(providers) if providers else none, np.concatenate(costs) if costs else none,
    )


def _squares(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    out = np.zeros((len(x), len(y)), np.int64)
    for k in range(x.shape[1]):
        diff = x[:, k, None] - y[None, :, k]
        out += diff * diff
    return out


def _from_grid(need, room, x, y, limit: int) -> Problem:
    """Edges up to limit from cells of that side, looked up in the first two dimensions only."""
    side = max(1, int(np.ceil(np.sqrt(limit))))
    dims = min(2, x.shape[1])
    low = np.minimum(x.min(axis=0), y.min(axis=0))[:dims]
    cx, cy = (x[:, :dims] - low) // side, (y[:, :dims] - low) // side
    width = int(max(cx.max(), cy.max())) + 3
    key = lambda c: (c[:, 0] + 1) * width + (c[:, 1] + 1 if dims > 1 else 0)
    ky = key(cy)
    order = np.argsort(ky, kind="stable")
    ky = ky[order]
    customers, providers, costs = [], [], []
    for dx in (-1, 0, 1):
        for dy in (-1, 0, 1) if dims > 1 else (0,):
            k = key(cx) + dx * width + dy
            lo, hi = np.searchsorted(ky, k), np.searchsorted(ky, k, "right")
            for a in range(0, len(x), 200_000):
                size = (hi - lo)[a : a + 200_000]
                c = np.repeat(np.arange(a, a + len(size)), size)
                p = order[np.repeat(lo[a : a + 200_000] - (np.cumsum(size) - size), size) + np.arange(size.sum())]
                d2 = np.zeros(len(c), np.int64)
                for j in range(x.shape[1]):
                    diff = x[c, j] - y[p, j]
                    d2 += diff * diff
                keep = d2 <= limit
                customers.append(c[keep])
                providers.append(p[keep])
                costs.append(d2[keep])
    return from_edges(need, room, np.concatenate(customers), np.concatenate(providers), np.concatenate(costs))
