"""Groups of very many points: assignments as arrays of (customer, provider, amount, cost), never as tables of each point."""

from __future__ import annotations

import numpy as np

from minimax_match.kernels import waves
from minimax_match.kernels.exchange import Assignment, Forest, Infeasible, Searcher, swap

#: Customers that are looked up at once, and pairs of a ring that are held at once.
ROWS, MOST = 1 << 15, 1 << 21
#: Pairs of a ring that are gone through one by one, as rounds of arrays would take few each.
SINGLY = 1 << 11
#: Points from which the exchange of a group works on arrays.
LARGE = 250_000


def reach(problem, customers: np.ndarray, limit, wanted: np.ndarray | None = None, most: int | None = None):
    """problem.reach() by slices of customers: (customer, provider, cost) of pairs up to limit, or None if there are more than most."""
    parts, held = [], 0
    for lo in range(0, len(customers), ROWS):
        some = customers[lo : lo + ROWS]
        found = problem.reach(some, limit, wanted=wanted, most=None if most is None else most - held)
        if found is None:
            return None
        at, p, cost = found
        parts.append((some[at].astype(np.int32), p.astype(np.int32), cost))
        held += len(p)
    return tuple(np.concatenate(v) for v in zip(*parts))


def nearest_first(o: np.ndarray, p: np.ndarray, need: np.ndarray, room: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places, amounts) of the pairs (o, p), given in order, that are served if each in turn gets as much as both still have.

    Pairs that are the first left of both their ends don't wait for any other, so all such are served at once. need and room are changed.
    """
    at, amounts, places = np.arange(len(o)), [], []
    first_o, first_p = np.zeros(len(need), np.int64), np.zeros(len(room), np.int64)
    while len(at := at[(need[o[at]] > 0) & (room[p[at]] > 0)]) > SINGLY:
        first_o[o[at[::-1]]] = at[::-1]
        first_p[p[at[::-1]]] = at[::-1]
        now = at[(first_o[o[at]] == at) & (first_p[p[at]] == at)]
        by = np.minimum(need[o[now]], room[p[now]])
        need[o[now]] -= by
        room[p[now]] -= by
        places.append(now)
        amounts.append(by)
    for k in at.tolist():
        if by := min(need[o[k]], room[p[k]]):
            need[o[k]] -= by
            room[p[k]] -= by
            places.append(np.array([k]))
            amounts.append(np.array([by]))
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *places]), np.concatenate([none, *amounts])


def fair_start(problem) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
    """((customers, providers, amounts, costs), customers left short) of points.fair_start(), in rings of pairs."""
    need, room = problem.need.copy(), problem.room.copy()
    done, limit, widest, out = -1, problem.first_limit(), problem.widest(), []
    while len(short := np.flatnonzero(need > 0)) and done < widest:
        while (found := reach(problem, short, limit, room > 0, MOST if limit > done + 1 else None)) is None:
            limit = done + max(1, (limit - done) // 2)
        o, p, cost = found
        order = np.lexsort((p, o, cost))
        o, p, cost = o[order], p[order], cost[order]
        at, by = nearest_first(o, p, need, room)
        out.append((o[at].astype(np.int64), p[at].astype(np.int64), by, cost[at]))
        done, limit = limit, limit * 9 // 4 + 1
    none = np.zeros(0, np.int64)
    return tuple(np.concatenate(v) for v in zip((none,) * 4, *out)), short


class Rows:
    """Tables (other end: value) of one end of given matches, each made when it is first asked for."""

    def __init__(self, ends: np.ndarray, others: np.ndarray, values: np.ndarray, n: int):
        self.order = np.argsort(ends, kind="stable")
        self.first = np.r_[0, np.cumsum(np.bincount(ends, minlength=n))]
        self.others, self.values, self.made = others, values, {}

    def __getitem__(self, k: int) -> dict:
        row = self.made.get(k)
        if row is None:
            at = self.order[self.first[k] : self.first[k + 1]]
            row = self.made[k] = dict(zip(self.others[at].tolist(), self.values[at].tolist()))
        return row


class Held(Assignment):
    """An assignment that begins with given matches, as arrays; only customers and providers that change get tables."""

    def __init__(self, problem, matches: tuple[np.ndarray, ...]):
        o, p, w, cost = self.given = matches
        self.problem = problem
        self.by_customer, self.by_provider = Rows(o, p, w, problem.n), Rows(p, o, w, problem.m)
        self.costs = Rows(o, p, cost, problem.n)
        self.lack = (problem.need - np.bincount(o, w, problem.n).astype(np.int64)).tolist()
        self.free = problem.room - np.bincount(p, w, problem.m).astype(np.int64)
        self.heap: list[tuple] = []
        self.size = len(o)
        self.forest: Forest | None = None
        self.falling, self.next = np.lexsort((p, o, -cost)), 0

    def longest(self):
        o, p, _, cost = self.given
        added = super().longest()
        while self.next < self.size_given:
            k = self.falling[self.next]
            c, q = int(o[k]), int(p[k])
            if c not in self.by_customer.made or q in self.by_customer[c]:
                first = cost[k].item(), c, q
                return first if added is None else min(first, added, key=lambda m: (-m[0], *m[1:]))
            self.next += 1
        return added

    @property
    def size_given(self) -> int:
        return len(self.given[0])

    @property
    def nbytes(self) -> int:
        made = [t for rows in (self.by_customer, self.by_provider, self.costs) for t in rows.made.values()]
        arrays = [*self.given, self.falling, self.free, *(v for rows in (self.by_customer, self.by_provider, self.costs) for v in (rows.order, rows.first))]
        return sum(a.nbytes for a in arrays) + sum(map(len, made)) * 100 + 8 * len(self.lack) + 96 * len(self.heap)

    def arrays(self) -> tuple[np.ndarray, ...]:
        """Customers, providers, amounts and costs of all matches, by customer and provider."""
        changed = np.zeros(self.problem.n, bool)
        changed[list(self.by_customer.made)] = True
        keep = ~changed[self.given[0]]
        own = [(o, p, w, self.costs[o][p]) for o, row in self.by_customer.made.items() for p, w in row.items()]
        more = zip(*own) if own else ((),) * 4
        out = [np.r_[v[keep], np.array(x, v.dtype)] for v, x in zip(self.given, more)]
        order = np.lexsort((out[1], out[0]))
        return tuple(v[order] for v in out)

    def matches(self) -> list[tuple]:
        return list(zip(*(v.tolist() for v in self.arrays())))


def on_cycles(o: np.ndarray, p: np.ndarray, n: int, m: int) -> np.ndarray:
    """Customers that may lie on a cycle of these matches: ends of a single match are taken off until none is left."""
    while True:
        keep = (np.bincount(o, minlength=n)[o] > 1) & (np.bincount(p, minlength=m)[p] > 1)
        if keep.all():
            return np.unique(o)
        o, p = o[keep], p[keep]


def exchange(problem, acyclic: bool = True) -> Held:
    """The exchange from the fair start: an assignment whose longest match is as short as can be.

    All matches from a target up are broken at once where the pairs within it can be stored; elsewhere, and for the proof
    (problem.witness), they give way one by one.
    """
    found, short = fair_start(problem)
    if len(short):
        raise Infeasible(short.tolist())
    problem.witness = []
    found = waves.shortened(problem, found) or found
    a = Held(problem, found)
    search = Searcher(a)
    while (top := a.longest()) is not None and swap(a, search, top[1], top[2], top[0], acyclic=False):
        pass
    if acyclic:
        o, p, *_ = a.arrays()
        a.forest = Forest(a)
        problem.count("cycles", a.forest.follow(on_cycles(o, p, problem.n, problem.m).tolist()))
    return a
