"""Serve many at once: all that providers hold beyond their capacity flows toward capacity that is left, in waves of arrays."""

from __future__ import annotations

import numpy as np

#: Pairs within a target that are stored at most (12 bytes each); what has more is exchanged without them.
STORED = 12_000_000
#: Pairs that are looked up at once.
PART = 1 << 20


class Pairs:
    """The customers of each provider p, with costs: entries first[p] to first[p + 1] of customer and cost."""

    def __init__(self, customer: np.ndarray, provider: np.ndarray, cost: np.ndarray, m: int):
        self.customer, self.provider, self.cost = customer, provider, cost
        self.first = np.r_[0, np.cumsum(np.bincount(provider, minlength=m))]

    @classmethod
    def within(cls, problem, limit) -> Pairs | None:
        """All pairs nearer than limit; None if there are more than STORED."""
        parts, total, lo, step = [], 0, 0, max(1, PART // max(1, problem.m))
        while lo < problem.n:
            hi = min(lo + step, problem.n)
            at, p, cost = problem.reach(np.arange(lo, hi), limit, True)
            problem.count("range_calls", hi - lo)
            problem.count("range_rows", len(p))
            parts.append(((at + lo).astype(np.int32), p.astype(np.int32), cost))
            total += len(p)
            if total > STORED:
                return None
            lo, step = hi, max(1, min(4 * step, PART * hi // max(1, total)))
        o, p, cost = (np.concatenate(v) for v in zip(*parts))
        parts.clear()
        order = np.argsort(p, kind="stable")
        return cls(o[order], p[order], cost[order], problem.m)

    def below(self, limit) -> Pairs:
        keep = self.cost < limit
        return Pairs(self.customer[keep], self.provider[keep], self.cost[keep], len(self.first) - 1)

    def of(self, providers: np.ndarray) -> np.ndarray:
        """Places of all entries of these providers, in their order."""
        size = self.first[providers + 1] - self.first[providers]
        return np.repeat(self.first[providers] - (np.cumsum(size) - size), size) + np.arange(size.sum())


class Waves:
    """Matches (customer, provider, amount, cost) as arrays; while they flow, providers may hold more than they have."""

    def __init__(self, problem, matches):
        self.problem = problem
        if isinstance(matches, tuple):  # of arrays
            self.o, self.p, self.w, self.cost = matches
        else:
            self.o, self.p, self.w = (np.array([x[k] for x in matches], np.int64) for k in range(3))
            self.cost = np.array([x[3] for x in matches])
        self.draw = np.random.default_rng(7)  # spreads customers over providers of a level; reruns agree

    def matches(self) -> list[tuple]:
        return list(zip(*(v.tolist() for v in self.arrays())))

    def arrays(self) -> tuple[np.ndarray, ...]:
        order = np.lexsort((self.p, self.o))
        return tuple(v[order] for v in (self.o, self.p, self.w, self.cost))

    def shorter(self, target, pairs: Pairs) -> Waves | None:
        """All matches from target up broken and served by pairs, which are shorter; None if that can't be done.

        What was broken is given to a provider in range. Providers with capacity left are at level 0; customers belong to the
        lowest level in range, and providers that serve them are one level above it. A wave takes what providers have
        too much from the highest level down, each to the level below. Too much without a level is the proof: customers
        reached from there have no other providers, and those hold more than they have.
        """
        problem, out = self.problem, object.__new__(Waves)
        broken = self.cost >= target
        problem.count("r_extreme", int(broken.sum()))
        out.problem, out.draw = problem, self.draw
        out.o, out.p, out.w, out.cost = (v[~broken] for v in (self.o, self.p, self.w, self.cost))
        lack = problem.need - np.bincount(out.o, out.w, problem.n).astype(np.int64)
        load, given = np.bincount(out.p, out.w, problem.m), np.full(problem.n, -1)
        for rows in (np.arange(problem.m), np.flatnonzero(load < problem.room)):  # rather one with capacity left
            at = pairs.of(self.draw.permutation(rows))
            given[pairs.customer[at]] = at
        short = np.flatnonzero(lack > 0)
        if (given[short] < 0).any():
            return None
        out._add(short, given[short], lack[short], pairs)
        while True:
            out._merge()
            excess = np.bincount(out.p, out.w, problem.m).astype(np.int64) - problem.room
            if not (excess > 0).any():
                return out
            level, below, toward = out._levels(excess, pairs)
            if (level[excess > 0] < 0).any():
                return None
            problem.count("waves")
            out._flow(excess, level, below, toward, pairs)

    def _add(self, o, at, w, pairs: Pairs) -> None:
        more = o, pairs.provider[at], w, pairs.cost[at]
        self.o, self.p, self.w, self.cost = (np.r_[a, b] for a, b in zip((self.o, self.p, self.w, self.cost), more))

    def _merge(self) -> None:
        key, one, at = np.unique(self.o * self.problem.m + self.p, return_index=True, return_inverse=True)
        w = np.bincount(at, self.w, len(key)).astype(np.int64)
        one, self.w = one[w > 0], w[w > 0]
        self.o, self.p, self.cost = self.o[one], self.p[one], self.cost[one]

    def _levels(self, excess, pairs: Pairs):
        """(levels of providers, levels of customers, place of a pair of each customer to its level): -1 for none."""
        level, below, toward = np.full(self.problem.m, -1), np.full(self.problem.n, -1), np.full(self.problem.n, -1)
        front, k = np.flatnonzero(excess < 0), 0
        while len(front):
            level[front] = k
            at = pairs.of(self.draw.permutation(front))
            at = at[below[pairs.customer[at]] < 0]
            found = pairs.customer[at]
            toward[found], below[found] = at, k
            if not (level[excess > 0] < 0).any():
                break
            above = self.p[below[self.o] == k]
            front, k = np.unique(above[level[above] < 0]), k + 1
        return level, below, toward

    def _flow(self, excess, level, below, toward, pairs: Pairs) -> None:
        can = np.flatnonzero((below[self.o] >= 0) & (below[self.o] + 1 == level[self.p]))
        can = can[np.lexsort((self.p[can], -level[self.p[can]]))]
        moves = []
        for part in np.split(can, np.flatnonzero(np.diff(level[self.p[can]])) + 1):
            part = part[excess[self.p[part]] > 0]
            if not len(part):
                continue
            p, w = self.p[part], self.w[part]
            head = np.flatnonzero(np.r_[True, p[1:] != p[:-1]])
            before = np.cumsum(w) - w
            before -= np.repeat(before[head], np.diff(np.r_[head, len(p)]))
            by = np.clip(excess[p] - before, 0, w)
            part, by = part[by > 0], by[by > 0]
            at = toward[self.o[part]]
            self.w[part] -= by
            np.subtract.at(excess, self.p[part], by)
            np.add.at(excess, pairs.provider[at], by)
            moves.append((self.o[part], at, by))
        self._add(*map(np.concatenate, zip(*moves)), pairs)


def nearest_bound(problem, matches: list[tuple] | tuple[np.ndarray, ...]):
    """The largest cost of a customer's nearest provider: no full assignment is shorter.

    Customers whose own cheapest match isn't above the bound so far can't raise it, so few are looked up.
    """
    o, cost = (matches[0], matches[3]) if isinstance(matches, tuple) else (np.array([m[k] for m in matches]) for k in (0, 3))
    if not len(o):
        return None
    ascending = np.lexsort((cost, o))
    order, one = np.unique(o[ascending], return_index=True)
    own = cost[ascending[one]]
    falling = np.argsort(-own, kind="stable")
    order, own = order[falling], own[falling]
    bound, lo, step = None, 0, 16
    while lo < len(order) and (bound is None or own[lo] > bound):
        part, least = order[lo : lo + step], own[lo : lo + step].copy()
        at, _, found = problem.reach(part, least[0].item(), False)
        problem.count("range_calls", len(part))
        problem.count("range_rows", len(found))
        np.minimum.at(least, at, found)
        bound = max(least.tolist() + ([] if bound is None else [bound]))
        lo, step = lo + step, min(2 * step, max(16, PART // max(1, problem.m)))
    return bound


def next_above(cost):
    return cost + 1 if isinstance(cost, (int, np.integer)) else float(np.nextafter(cost, np.inf))


def shortened(problem, matches: list[tuple] | tuple[np.ndarray, ...]) -> list[tuple] | tuple[np.ndarray, ...] | None:
    """Matches of an assignment whose longest is as short as can be, from those of a full one; None if it has too many pairs.

    Arrays (customers, providers, amounts, costs) come back as arrays.

    The first target is what no customer can do without, which often is enough. Then they rise through the costs in use until
    one holds. Its pairs are stored, and the costs among them are halved.
    """
    best, given = Waves(problem, matches), Waves.arrays if isinstance(matches, tuple) else Waves.matches
    if not len(best.o):
        return given(best)
    costs = np.sort(best.cost)
    low, top, above = nearest_bound(problem, matches), costs[-1].item(), len(costs) // 10 + 1
    if low == top:
        return given(best)
    target = next_above(low)
    while True:
        pairs = Pairs.within(problem, target)
        if pairs is None:
            return None
        problem.count("targets")
        held = best.shorter(target, pairs)
        if held is not None:
            best, top = held, held.cost.max().item()
            break
        if target == top:
            return given(best)
        # not far beyond the last one: too many pairs would be stored
        low, target = target, min(top, 4 * target + 1, max(costs[-above].item(), next_above(target)) if above else top)
        above //= 2
    values = np.unique(pairs.cost[pairs.cost >= low])
    lo, hi = 0, int(np.searchsorted(values, top))
    while lo < hi:
        at = (lo + hi) // 2
        target = values[at + 1]
        some = pairs.below(target)
        problem.count("targets")
        held = best.shorter(target, some)
        if held is None:
            lo = at + 1
        else:
            best, pairs, hi = held, some, int(np.searchsorted(values, held.cost.max()))
    return given(best)
