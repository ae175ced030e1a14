"""Least total cost: successive shortest paths, and an auction with shrinking steps."""

from __future__ import annotations

import heapq
import math

import numpy as np

from minimax_match.kernels.exchange import Assignment, Infeasible
from minimax_match.kernels.points import PointProblem
from minimax_match.kernels.problem import Problem

#: Pairs up to which prices are held in a table, and providers up to which what each hands on to each other is held.
TABLE, PROVIDERS = 1 << 22, 2800
#: A price above all others.
FAR = 1 << 60


def shortest_paths(problem: Problem, prices=None) -> Assignment:
    """Assignment of least total weight * price by successive shortest paths with node potentials.

    prices gives one non-negative price for each edge (default: the costs, square roots of squared distances are
    the caller's business). Each round augments along one path of least reduced price as far as it can carry.
    """
    prices = (problem.cost if prices is None else prices).tolist()
    start, provider, cost = problem.start.tolist(), problem.provider.tolist(), problem.cost.tolist()
    n, m = problem.n, problem.m
    price = [{provider[s]: prices[s] for s in range(start[o], start[o + 1])} for o in range(n)]
    exact = [{provider[s]: cost[s] for s in range(start[o], start[o + 1])} for o in range(n)]
    a = Assignment(problem)
    lift_o, lift_p = [0] * n, [0] * m
    for o in range(n):
        while a.lack[o]:
            dist_p: dict[int, float] = {}
            dist_o: dict[int, float] = {o: 0}
            came: dict[int, int] = {}
            via: dict[int, int] = {}
            done: set = set()
            heap = [(0, 0, o)]
            goal = -1
            while heap:
                d, kind, v = heapq.heappop(heap)
                if (kind, v) in done:
                    continue
                done.add((kind, v))
                if kind == 0:
                    base = d + lift_o[v]
                    for p, c in price[v].items():
                        nd = base + c - lift_p[p]
                        if (1, p) not in done and nd < dist_p.get(p, float("inf")):
                            dist_p[p], came[p] = nd, v
                            heapq.heappush(heap, (nd, 1, p))
                elif a.free[v] > 0:
                    goal = v
                    break
                else:
                    base = d + lift_p[v]
                    for c in a.by_provider[v]:
                        nd = base - price[c][v] - lift_o[c]
                        if (0, c) not in done and nd < dist_o.get(c, float("inf")):
                            dist_o[c], via[c] = nd, v
                            heapq.heappush(heap, (nd, 0, c))
            if goal < 0:
                raise Infeasible(list(dist_o))
            far = dist_p[goal]
            for kind, v in done:
                if kind == 0:
                    lift_o[v] += dist_o[v] - far
                elif v != goal:
                    lift_p[v] += dist_p[v] - far
            path, p = [], goal
            while True:
                c = came[p]
                path.append((c, p))
                if c == o:
                    break
                p = via[c]
                path.append((c, p))
            by = min([a.lack[o], int(a.free[goal])] + [a.by_customer[c][p] for c, p in path[1::2]])
            for c, p in path[1::2]:
                a.take(c, p, by)
            for c, p in path[0::2]:
                a.add(c, p, by, exact[c][p])
            problem.count("paths")
    return a


class Rows:
    """Prices of customers at all providers (FAR where a pair is missing): a table of few pairs, else made when asked for."""

    def __init__(self, problem: Problem | PointProblem, prices: np.ndarray | None):
        self.problem, self.prices, self.table = problem, prices, None
        if problem.n * problem.m <= TABLE:
            self.table = self._made(np.arange(problem.n))

    def _made(self, customers: np.ndarray) -> np.ndarray:
        problem, m = self.problem, self.problem.m
        if self.prices is None:
            cost = problem.costs(np.repeat(customers, m), np.tile(np.arange(m), len(customers)))
            return thousandths(cost).reshape(len(customers), m)
        out = np.full((len(customers), m), FAR)
        for row, o in zip(out, customers.tolist()):
            row[problem.provider[problem.row(o)]] = self.prices[problem.row(o)]
        return out

    def of(self, customers: list[int]) -> np.ndarray:
        return self._made(np.array(customers)) if self.table is None else self.table[customers]


def thousandths(cost: np.ndarray) -> np.ndarray:
    """Prices of squared distances: whole thousandths of their roots."""
    return np.rint(np.sqrt(cost.astype(float)) * 1000).astype(np.int64)


def few_providers(problem: Problem | PointProblem, prices: np.ndarray | None = None) -> Assignment | None:
    """The assignment of least total of shortest_paths(), by paths over providers only; None if those are too many, or prices too large.

    What it costs that a provider hands one of its customers on to another is held for all pairs of providers, so a
    path is found with array operations on rows of providers. Points pass no prices: theirs are thousandths of distances.
    """
    n, m = problem.n, problem.m
    if prices is not None and prices.dtype != np.int64 or m > PROVIDERS:
        return None
    top = int(prices.max()) if prices is not None and len(prices) else int(thousandths(np.array([problem.widest()]))[0]) if prices is None else 0
    if top * (2 * m + 2) >= FAR >> 2:
        return None
    rows, a = Rows(problem, prices), Assignment(problem)
    lift, taken = np.zeros(m, np.int64), a.free <= 0
    move, who = np.full((m, m), FAR), np.full((m, m), -1)

    def join(c: int, p: int, row: np.ndarray) -> None:
        extra = row - row[p]
        less = np.flatnonzero(extra < move[p])
        move[p, less], who[p, less] = extra[less], c

    def leave(c: int, p: int) -> None:
        at = np.flatnonzero(who[p] == c)
        others = list(a.by_provider[p])
        if not others:
            move[p, at], who[p, at] = FAR, -1
        elif len(at):
            row = rows.of(others)
            extra = row[:, at] - row[:, p, None]
            first = extra.argmin(axis=0)
            move[p, at], who[p, at] = extra[first, np.arange(len(at))], np.array(others)[first]

    for o in range(n):
        own = rows.of([o])[0]
        if a.lack[o] and own.min() >= FAR:
            raise Infeasible([o])
        while a.lack[o]:
            dist = own + lift
            dist -= dist.min()
            left, via, done = dist + taken, np.full(m, -1), []  # doubled, so that among equal ones those with capacity left come first
            left += dist
            while True:
                p = int(left.argmin())
                d = int(left[p])
                if d >= FAR or not d & 1:
                    break
                left[p] = FAR << 2
                done.append((p, d >> 1))
                found = move[p] + lift
                found += (d >> 1) - int(lift[p])
                less = np.flatnonzero(found < dist)
                if len(less):
                    dist[less], via[less] = found[less], p
                    left[less] = 2 * dist[less] + taken[less]
            if d >= FAR:
                raise Infeasible([o, *{c for q, _ in done for c in a.by_provider[q]} - {o}])
            near, at = (np.array(v, np.int64) for v in (zip(*done) if done else ((), ())))
            lift[near] += (d >> 1) - at
            hops, q = [], p
            while via[q] >= 0:
                before = int(via[q])
                hops.append((int(who[before, q]), before, q))
                q = before
            by = min([a.lack[o], int(a.free[p])] + [a.by_customer[c][x] for c, x, _ in hops])
            for c, x, _ in hops:
                a.take(c, x, by)
            for c, y in [*((c, y) for c, _, y in hops), (o, q)]:
                a.add(c, y, by, a.costs[c][y] if y in a.costs[c] else problem.cost_of(c, y))
            taken[p] = a.free[p] <= 0
            for c, x, y in hops:
                if x not in a.by_customer[c]:
                    leave(c, x)
                join(c, y, rows.of([c])[0])
            join(o, q, own)
            problem.count("paths")
    return a


class Nearby:
    """Providers of each customer by increasing cost, looked up in rings as far as they are asked for."""

    def __init__(self, problem: PointProblem, price):
        self.problem, self.price, self.widest = problem, price, problem.widest()
        self.limit = [problem.first_limit()] * problem.n
        self.rows: list[list | None] = [None] * problem.n

    def at(self, o: int, k: int):
        """(price, provider, cost) of the k-th provider; (bound, -1, None) if it lies beyond the rings so far, None if there is none."""
        if self.rows[o] is None:
            self._look(o)
        if k < len(self.rows[o]):
            return self.rows[o][k]
        return (self.price(self.limit[o]), -1, None) if self.limit[o] < self.widest else None

    def widen(self, o: int) -> None:
        self.limit[o] *= 4
        self._look(o)

    def _look(self, o: int) -> None:
        _, p, cost = self.problem.reach(np.array([o]), self.limit[o])
        order = np.lexsort((p, cost))
        self.rows[o] = [(self.price(c), q, c) for q, c in zip(p[order].tolist(), cost[order].tolist())]


def shortest_paths_of_points(problem: PointProblem, price=lambda cost: round(math.sqrt(cost) * 1000)) -> Assignment:
    """The assignment of least total weight * price(cost) of shortest_paths(), for prices that grow with the cost.

    Prices of providers are never above zero, so a customer's next provider bounds all after it: a search looks up no more
    than it settles, and pairs are not stored.
    """
    n, m, near = problem.n, problem.m, Nearby(problem, price)
    a = Assignment(problem)
    lift_o, lift_p = [0] * n, [0] * m
    for o in range(n):
        while a.lack[o]:
            dist_p: dict[int, float] = {}
            dist_o: dict[int, float] = {o: 0}
            came: dict[int, tuple] = {}
            via: dict[int, int] = {}
            done: set = set()
            heap = [(0, 0, o, 0)]  # kinds: a customer, a provider, the k-th provider of a customer
            goal = -1
            while heap:
                d, kind, v, k = heapq.heappop(heap)
                if kind < 2 and (kind, v) in done:
                    continue
                if kind == 1:
                    done.add((1, v))
                    if a.free[v] > 0:
                        goal = v
                        break
                    base = d + lift_p[v]
                    for c in a.by_provider[v]:
                        nd = base - price(a.costs[c][v]) - lift_o[c]
                        if (0, c) not in done and nd < dist_o.get(c, math.inf):
                            dist_o[c], via[c] = nd, v
                            heapq.heappush(heap, (nd, 0, c, 0))
                    continue
                base = dist_o[v] + lift_o[v]
                if kind == 0:
                    done.add((0, v))
                else:
                    c, p, cost = near.at(v, k)
                    if p < 0:
                        near.widen(v)
                    else:
                        nd, k = base + c - lift_p[p], k + 1
                        if (1, p) not in done and nd < dist_p.get(p, math.inf):
                            dist_p[p], came[p] = nd, (v, cost)
                            heapq.heappush(heap, (nd, 1, p, 0))
                following = near.at(v, k)
                if following is not None:
                    heapq.heappush(heap, (base + following[0], 2, v, k))
            if goal < 0:
                raise Infeasible(list(dist_o))
            far = dist_p[goal]
            for kind, v in done:
                if kind == 0:
                    lift_o[v] += dist_o[v] - far
                elif v != goal:
                    lift_p[v] += dist_p[v] - far
            path, p = [], goal
            while True:
                c, cost = came[p]
                path.append((c, p, cost))
                if c == o:
                    break
                p = via[c]
                path.append((c, p, None))
            by = min([a.lack[o], int(a.free[goal])] + [a.by_customer[c][p] for c, p, _ in path[1::2]])
            for c, p, _ in path[1::2]:
                a.take(c, p, by)
            for c, p, cost in path[0::2]:
                a.add(c, p, by, cost)
            problem.count("paths")
    return a


def auction(problem: Problem, prices=None) -> Assignment:
    """Assignment of least total by an auction of units with step scaling; exact for integer prices.

    Every customer bids its lacking units for the cheapest capacity, a provider keeps the highest bids; the step
    shrinks to less than one over the number of units, after which the total is optimal. Empty capacity keeps
    price zero because each phase starts from the outcome of a reverse pass with it.
    """
    raw = problem.cost if prices is None else prices
    units = int(problem.need.sum())
    if units == 0:
        return Assignment(problem)
    scale = units + 1
    start, provider = problem.start.tolist(), problem.provider.tolist()
    price = [[(int(raw[s]) * scale, provider[s], s) for s in range(start[o], start[o + 1])] for o in range(problem.n)]
    cost = problem.cost.tolist()
    # one round at the final step from zero prices: slack capacity must stay at price zero to be exact
    held: list[list] = [[] for _ in range(problem.m)]  # heaps of (bid, customer, amount, edge)
    used = [0] * problem.m
    lack = problem.need.tolist()
    room = problem.room.tolist()
    largest = max((c for row in price for c, _, _ in row), default=0)
    bound = (largest + 1) * (2 * min(problem.n, problem.m) + 2)
    queue = [o for o in range(problem.n) if lack[o]]
    while queue:
        o = queue.pop()
        while lack[o]:
            # asking price of a provider: zero while it has room, else its lowest bid
            best, second, pick = None, None, None
            for c, p, s in price[o]:
                ask = held[p][0][0] if used[p] >= room[p] else 0
                value = c + ask
                if best is None or value < best:
                    second = best
                    best, pick = value, (c, p, s, ask)
                elif second is None or value < second:
                    second = value
            if best is None or best > bound:
                raise Infeasible([o])
            c, p, s, ask = pick
            amount = lack[o]
            if used[p] < room[p]:
                amount = min(amount, room[p] - used[p])
                used[p] += amount
            else:
                _, other, theirs, edge = heapq.heappop(held[p])
                amount = min(amount, theirs)
                lack[other] += amount
                if other != o:
                    queue.append(other)
                if theirs > amount:
                    heapq.heappush(held[p], (ask, other, theirs - amount, edge))
            bid = (second - c if second is not None else bound) + 1
            heapq.heappush(held[p], (max(bid, ask + 1) if used[p] >= room[p] else max(bid, 0), o, amount, s))
            lack[o] -= amount
            problem.count("bids")
    a = Assignment(problem)
    for p, heap in enumerate(held):
        for _, o, amount, s in heap:
            a.add(o, p, amount, cost[s])
    return a


def total(a: Assignment, price=None) -> float:
    """Sum of amount * price over matches; price maps a cost to a number."""
    return sum(w * (c if price is None else price(c)) for _, _, w, c in a.matches())
