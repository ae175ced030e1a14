"""Starting assignments, chains of short hops, and the exchange that lowers the longest match."""

from __future__ import annotations

import heapq
import sys
import time
from collections import defaultdict

import numpy as np

from minimax_match.kernels import points, waves
from minimax_match.kernels.points import PointProblem
from minimax_match.kernels.problem import Problem

#: A search looks up distances in a table where there are at most so many pairs.
TABLE = 1 << 22
#: Customers of a level that are looked up at first (few: in a dense range one reaches all); four times as many each time after.
SLICE = 16
#: Stored lists that a search walks at once.
LISTS = 64
#: Chains of exchanges one at a time before many matches are broken at once, and so few matches are left to single exchanges after it.
SINGLY, FEW = 64, 64


class Infeasible(ValueError):
    """No full assignment exists; witness holds customers whose providers have too little capacity."""

    def __init__(self, witness: list[int]):
        super().__init__("demand cannot be met over the allowed pairs")
        self.witness = witness


class Assignment:
    """Matches of a local problem with what each customer lacks and each provider has left."""

    def __init__(self, problem: Problem | PointProblem):
        self.problem = problem
        self.by_customer: list[dict[int, int]] = [{} for _ in range(problem.n)]
        self.by_provider: list[dict[int, int]] = [{} for _ in range(problem.m)]
        self.lack = problem.need.tolist()
        self.free = problem.room.copy()
        self.costs: list[dict[int, object]] = [{} for _ in range(problem.n)]
        self.heap: list[tuple] = []
        self.size = 0
        self.forest: Forest | None = None

    def add(self, o: int, p: int, by: int, cost) -> None:
        """Serve o by p with `by` more; an existing match grows."""
        if not by:
            return
        if p not in self.by_customer[o]:
            heapq.heappush(self.heap, (-cost, o, p))
            self.size += 1
        self.costs[o][p] = cost
        self.by_customer[o][p] = self.by_provider[p][o] = self.by_customer[o].get(p, 0) + by
        self.lack[o] -= by
        self.free[p] -= by

    def restart(self, matches) -> None:
        """Hold these matches (customer, provider, amount, cost) and no others."""
        self.__init__(self.problem)
        for o, p, w, c in matches:
            self.add(o, p, w, c)

    def take(self, o: int, p: int, by: int) -> None:
        left = self.by_customer[o][p] - by
        if left:
            self.by_customer[o][p] = self.by_provider[p][o] = left
        else:
            del self.by_customer[o][p], self.by_provider[p][o]
            self.size -= 1
        self.lack[o] += by
        self.free[p] += by

    def longest(self):
        """(cost, customer, provider) of a match of the largest cost; ties by customer and provider."""
        while self.heap:
            cost, o, p = self.heap[0]
            if p in self.by_customer[o] and self.costs[o][p] == -cost:
                return -cost, o, p
            heapq.heappop(self.heap)
        return None

    @property
    def nbytes(self) -> int:
        """Memory of the tables of matches."""
        tables = (*self.by_customer, *self.by_provider, *self.costs)
        return sum(map(sys.getsizeof, tables)) + sys.getsizeof(self.lack) + self.free.nbytes + 96 * len(self.heap)

    def matches(self) -> list[tuple[int, int, int, object]]:
        return [(o, p, w, self.costs[o][p]) for o in range(self.problem.n) for p, w in sorted(self.by_customer[o].items())]


def order_init(problem: Problem, order=None) -> Assignment:
    """Customers in turn, each served by its cheapest providers that have capacity left."""
    a = Assignment(problem)
    if isinstance(problem, PointProblem):
        if short := points.order_start(problem, a, order):
            raise Infeasible(short)
        return a
    for o in range(problem.n) if order is None else order:
        row = problem.row(o)
        providers, costs = problem.provider[row], problem.cost[row]
        k = 0
        while a.lack[o]:
            rest = np.flatnonzero(a.free[providers[k:]] > 0)
            if not len(rest):
                if not _filled(a, o):
                    raise Infeasible([o])
                break
            k += int(rest[0])
            p = int(providers[k])
            a.add(o, p, int(min(a.lack[o], a.free[p])), costs[k].item())
    return a


def _filled(a: Assignment, o: int) -> bool:
    """Serve what o lacks over missing pairs, if they have a cost; False if it still lacks."""
    if a.problem.absent is not None:
        for p in np.flatnonzero(a.free > 0).tolist():
            a.add(o, p, int(min(a.lack[o], a.free[p])), a.problem.absent)
            if not a.lack[o]:
                break
    return not a.lack[o]


def fair_init(problem: Problem) -> Assignment:
    """Pairs by increasing cost (ties by customer, then provider), each given as much as both still have."""
    a = Assignment(problem)
    if isinstance(problem, PointProblem):
        if short := points.fair_start(problem, a):
            raise Infeasible(short)
        return a
    pointer = problem.start[:-1].tolist()
    end = problem.start[1:].tolist()
    heap = [(problem.cost[s].item(), o, s) for o, (s, e) in enumerate(zip(pointer, end)) if s < e and a.lack[o]]
    heapq.heapify(heap)
    provider, cost = problem.provider, problem.cost
    while heap:
        c, o, s = heapq.heappop(heap)
        p = int(provider[s])
        by = min(a.lack[o], int(a.free[p]))
        if by:
            a.add(o, p, by, c)
        if a.lack[o]:
            s += 1
            stop = end[o]
            while s < stop:  # skip exhausted providers in strides
                rest = a.free[provider[s : s + 64]] > 0
                rest = rest[: stop - s]
                if rest.any():
                    s += int(rest.argmax())
                    break
                s += 64
            if s < stop:
                heapq.heappush(heap, (cost[s].item(), o, s))
    short = [o for o in range(problem.n) if a.lack[o] and not _filled(a, o)]
    if short:
        raise Infeasible(short)
    return a


def start_of(problem, init: str) -> Assignment:
    """The fair, order or sum (least total of distances) start."""
    if init == "fair":
        return fair_init(problem)
    if init == "order":
        return order_init(problem)
    if init != "sum":
        raise ValueError(f"unknown start {init!r}: fair, order or sum")
    from minimax_match.kernels import sums

    if isinstance(problem, PointProblem):
        return sums.few_providers(problem) or sums.shortest_paths_of_points(problem)
    prices = sums.thousandths(problem.cost)
    return sums.few_providers(problem, prices) or sums.shortest_paths(problem, prices)


class Searcher:
    """Breadth-first search for a chain that starts at a customer and ends at a provider with capacity left.

    neighbours='range' asks the problem for the providers in range, a whole level of the search at a time, and
    never for a provider twice; 'list' walks the stored adjacency list of each customer up to the limit, as augmenting
    paths on a graph do. Both see the same pairs. Small problems without missing pairs are asked once, for a table.
    """

    def __init__(self, a: Assignment, neighbours: str = "range"):
        if neighbours not in ("range", "list"):
            raise ValueError(f"unknown neighbours {neighbours!r}: range or list")
        self.a, self.neighbours = a, neighbours
        problem = a.problem
        self.table = problem.table() if neighbours == "range" and 0 < problem.n * problem.m <= TABLE else None

    def reach(self, customers: np.ndarray, limit, strict: bool, unseen: np.ndarray):
        problem = self.a.problem
        if self.neighbours == "range":
            if self.table is None:
                found = problem.reach(customers, limit, strict, unseen)
            else:
                cost = self.table[customers]
                at, p = np.nonzero((cost < limit if strict else cost <= limit) & unseen)
                found = at, p, cost[at, p]
            problem.count("range_calls", len(customers))
            problem.count("range_rows", len(found[0]))
            return found
        parts, fresh = [], unseen.copy()
        for lo in range(0, len(customers), LISTS):
            at, p, cost = problem.reach(customers[lo : lo + LISTS], limit, strict)
            problem.count("list_calls", len(customers[lo : lo + LISTS]))
            problem.count("list_rows", len(p))
            keep = fresh[p]
            parts.append((at[keep] + lo, p[keep], cost[keep]))
            fresh[p] = False  # who reaches it first is enough
        return tuple(np.concatenate(v) for v in zip(*parts))

    def reach_many(self, customers: np.ndarray, limit, unseen: np.ndarray):
        """(at, provider) of all unseen providers nearer than limit to each of many customers; stored rows are walked as arrays."""
        if self.neighbours == "range":
            return self.reach(customers, limit, True, unseen)[:2]
        at, p, _ = self.a.problem.reach(customers, limit, True)
        self.a.problem.count("list_calls", len(customers))
        self.a.problem.count("list_rows", len(p))
        keep = unseen[p]
        return at[keep], p[keep]

    def chain(self, o: int, limit, strict: bool = True):
        """(pairs, visited customers): pairs (customer, provider) as odd and even alternately, or None."""
        a = self.a
        came: dict[int, int] = {}  # provider -> customer that reached it
        via: dict[int, int] = {o: -1}  # customer -> provider that it was reached through
        unseen = np.ones(a.problem.m, bool)
        level = np.array([o])
        while len(level):
            reached, lo, step = [], 0, SLICE
            while lo < len(level):  # by slices: what one has found isn't looked up for the next
                part = level[lo : lo + step]
                at, near, cost = self.reach(part, limit, strict, unseen)
                open_to = np.flatnonzero(a.free[near] > 0)
                if len(open_to):
                    best = open_to[np.lexsort((near[open_to], cost[open_to], at[open_to]))[0]]
                    p = int(near[best])
                    came[p] = int(part[at[best]])
                    pairs = []
                    while True:
                        c = came[p]
                        pairs.append((c, p))
                        p = via[c]
                        if p < 0:
                            break
                        pairs.append((c, p))
                    return pairs[::-1], list(via)
                found, first = np.unique(near, return_index=True)  # at ascends: the first customer that reaches it
                unseen[found] = False
                reached += zip(found.tolist(), part[at[first]].tolist())
                lo, step = lo + step, 4 * step
            following = []
            for p, c in sorted(reached):
                came[p] = c
                for other in a.by_provider[p]:
                    if other not in via:
                        via[other] = p
                        following.append(other)
            level = np.array(following, np.int64)
        return None, list(via)


def available_within(a: Assignment, o: int, limit) -> list[int]:
    """Providers strictly within limit of customer o that have capacity left."""
    _, near, _ = a.problem.reach(np.array([o]), limit, True, a.free > 0)
    return sorted(near.tolist())


def occupied_within(a: Assignment, o: int, limit) -> list[int]:
    """Providers strictly within limit of customer o that are used up."""
    _, near, _ = a.problem.reach(np.array([o]), limit, True, a.free <= 0)
    return sorted(near.tolist())


def satisfiable(a: Assignment, limit) -> list[bool]:
    """For each customer: can it get more over hops shorter than limit, matches of others giving way?

    One search backward from the providers with capacity left: whoever is in range of one can, then whoever is
    in range of a provider that serves someone who can.
    """
    at, near, _ = a.problem.reach(np.arange(a.problem.n), limit, True)
    of_provider: list[list[int]] = [[] for _ in range(a.problem.m)]
    for o, p in zip(at.tolist(), near.tolist()):
        of_provider[p].append(o)
    can, queue, seen = [False] * a.problem.n, np.flatnonzero(a.free > 0).tolist(), (a.free > 0).tolist()
    for p in queue:
        for o in of_provider[p]:
            if not can[o]:
                can[o] = True
                for q in a.by_customer[o]:
                    if not seen[q]:
                        seen[q] = True
                        queue.append(q)
    return can


def concatenated(head: list, tail: list) -> list:
    """The chain that goes on with tail where head ends: tail starts with the customer that head's last match frees."""
    if head and tail and head[-1][0] != tail[0][0]:
        raise ValueError("the chains don't meet")
    return [*head, *tail]


def odd_pairs(chain):
    return chain[0::2]


def even_pairs(chain):
    return chain[1::2]


def chain_amount(a: Assignment, chain) -> int:
    """The most that the chain can carry."""
    first, last = chain[0][0], chain[-1][1]
    # an even pair is (next customer, provider): the match that gives way
    return min([a.lack[first], int(a.free[last])] + [a.by_customer[o][p] for o, p in even_pairs(chain)])


def check_chain(a: Assignment, chain, limit, strict: bool = True) -> bool:
    """Odd pairs are short hops, even pairs existing matches, neighbours share an end, the last provider has room."""
    problem = a.problem
    short = all((c < limit) if strict else (c <= limit) for c in (problem.cost_of(o, p) for o, p in odd_pairs(chain)))
    held = all(p in a.by_customer[o] for o, p in even_pairs(chain))
    linked = all(x[1] == y[1] if i % 2 == 0 else x[0] == y[0] for i, (x, y) in enumerate(zip(chain, chain[1:])))
    return short and held and linked and len(chain) % 2 == 1 and a.free[chain[-1][1]] > 0


def apply_chain(a: Assignment, chain, by: int) -> None:
    """Move `by` along the chain: peel the matches at even places, serve the pairs at odd places."""
    for o, p in even_pairs(chain):
        a.take(o, p, by)
    for o, p in odd_pairs(chain):
        a.add(o, p, by, a.problem.cost_of(o, p) if p not in a.by_customer[o] else a.costs[o][p])


def find_cycle(a: Assignment, seeds) -> list[tuple[int, int]] | None:
    """Matches of one cycle in the match graph that is reached from customers in seeds, in order, or None."""
    visited: set = set()
    for seed in seeds:
        root = ("o", seed)
        if root in visited or not a.by_customer[seed]:
            continue
        parent = {root: None}
        stack = [(root, iter(a.by_customer[seed]))]
        visited.add(root)
        while stack:
            node, rest = stack[-1]
            for x in rest:
                other = ("p" if node[0] == "o" else "o", x)
                if parent[node] == other:
                    continue
                if other in parent:  # an ancestor, as in any depth-first search of an undirected graph
                    path = [other, node]
                    while path[-1] != other:
                        path.append(parent[path[-1]])
                    ring = path[1:]
                    edges = []
                    for x1, x2 in zip(ring, ring[1:] + ring[:1]):
                        o, p = (x1, x2) if x1[0] == "o" else (x2, x1)
                        edges.append((o[1], p[1]))
                    return edges
                parent[other] = node
                visited.add(other)
                stack.append((other, iter(a.by_customer[x] if other[0] == "o" else a.by_provider[x])))
                break
            else:
                stack.pop()
    return None


class Forest:
    """Matches of an assignment without cycles, each node (customer, or provider after them) with its parent."""

    def __init__(self, a: Assignment):
        self.a, self.n = a, a.problem.n
        self.parent = [-1] * (a.problem.n + a.problem.m)
        self.held: defaultdict[int, set[int]] = defaultdict(set)

    def cut(self, o: int, p: int) -> None:
        self.held[o].discard(p)
        p += self.n
        if self.parent[o] == p:
            self.parent[o] = -1
        else:
            self.parent[p] = -1

    def link(self, o: int, p: int) -> None:
        """Hang the tree of o, turned to have o as its root, below p."""
        self.held[o].add(p)
        node, above, parent = o, p + self.n, self.parent
        while node >= 0:
            parent[node], node, above = above, parent[node], node

    def upward(self, node: int) -> list[int]:
        path = [node]
        while (node := self.parent[node]) >= 0:
            path.append(node)
        return path

    def insert(self, o: int, p: int) -> int:
        """Take in a match; if it closes a cycle, the least amount is shifted around it. Returns the cycles cancelled."""
        left, right = self.upward(o), self.upward(p + self.n)
        if left[-1] != right[-1]:
            self.link(o, p)
            return 0
        while len(left) > 1 and len(right) > 1 and left[-2] == right[-2]:
            left.pop()
            right.pop()
        ring = left + right[-2::-1]
        a, cycle = self.a, [(min(u, v), max(u, v) - self.n) for u, v in zip(ring, ring[1:] + ring[:1])]
        least = min(range(len(cycle)), key=lambda i: a.by_customer[cycle[i][0]][cycle[i][1]])
        by = a.by_customer[cycle[least][0]][cycle[least][1]]
        for i, (c, q) in enumerate(cycle):
            if (i - least) % 2:
                a.add(c, q, by, a.costs[c][q])
            else:
                a.take(c, q, by)
                if q in self.held[c] and q not in a.by_customer[c]:
                    self.cut(c, q)
        if p in a.by_customer[o]:
            self.link(o, p)
        return 1

    def follow(self, customers) -> int:
        """Take over what changed at these customers; returns the cycles cancelled."""
        a, customers = self.a, list(customers)
        for o in customers:
            for p in [p for p in self.held[o] if p not in a.by_customer[o]]:
                self.cut(o, p)
        # a cycle may end a match that is still to come
        return sum(self.insert(o, p) for o in customers for p in list(a.by_customer[o]) if p in a.by_customer[o] and p not in self.held[o])


def cancel_cycles(a: Assignment, seeds=None) -> int:
    """Shift the least amount around each cycle until none is left; no match is added, all sums stay.

    seeds are the customers whose matches changed since the last call (default: any).
    """
    if a.forest is None:
        a.forest, seeds = Forest(a), None
    return a.forest.follow(range(a.problem.n) if seeds is None else sorted(seeds))


def swap(a: Assignment, search: Searcher, o: int, p: int, limit, acyclic: bool = True) -> bool:
    """Break the match of o and p and serve o over chains of hops shorter than limit.

    Returns False if something was left and went back to p: then no full assignment is shorter than limit.
    """
    problem = a.problem
    amount = a.by_customer[o][p]
    a.take(o, p, amount)
    problem.count("r_extreme")
    chains = 0
    touched = {o}
    while a.lack[o]:
        began = time.perf_counter()
        chain, reached = search.chain(o, limit)
        found = time.perf_counter()
        problem.count("search_seconds", found - began)
        if chain is None:
            problem.witness = reached
            break
        apply_chain(a, chain, chain_amount(a, chain))
        problem.count("apply_seconds", time.perf_counter() - found)
        touched.update(c for c, _ in chain)
        chains += 1
    problem.count("chains", chains)
    problem.counters["t_max"] = max(problem.counters.get("t_max", 0), chains)
    left = a.lack[o]
    if left:
        a.add(o, p, left, limit)
    if acyclic:
        _cancelled(a, touched)
    return not left


def _cancelled(a: Assignment, seeds=None) -> None:
    began = time.perf_counter()
    a.problem.count("cycles", cancel_cycles(a, seeds))
    a.problem.count("cycle_seconds", time.perf_counter() - began)


def serve_all(a: Assignment, search: Searcher, limit) -> bool:
    """Serve all that customers lack over chains of hops shorter than limit; False if that can't be done.

    Each round searches from all customers that lack at once, level by level, then walks the levels depth first and applies
    every chain to capacity that is left. A round without any is the proof, by its cut.
    """
    while any(a.lack):
        layers = _layers(a, search, limit)
        if not sum(_walk(a, o, *layers) for o, lack in enumerate(a.lack) if lack):
            return False
    return True


def _layers(a: Assignment, search: Searcher, limit) -> tuple[list, list]:
    """(hops of each customer to providers of its level, customers of the next level of each provider) that lead to capacity left."""
    problem = a.problem
    seen, unseen, free = [False] * problem.n, np.ones(problem.m, bool), a.free > 0
    level, found = [o for o, lack in enumerate(a.lack) if lack], []
    for o in level:
        seen[o] = True
    while level:
        hops, lo = [], 0
        while lo < len(level):
            part = np.array(level[lo : lo + 256 * SLICE])
            at, near = search.reach_many(part, limit, unseen)
            hops.append((part, at, near))
            unseen[near] = False  # the next slice need not look them up
            lo += 256 * SLICE
        down: dict[int, list[int]] = {}
        for p in np.unique(np.concatenate([near for *_, near in hops])).tolist():
            down[p] = [o for o in a.by_provider[p] if not seen[o]]
            for o in down[p]:
                seen[o] = True
        level = [o for below in down.values() for o in below]
        found.append((hops, down))
    out: list[list[int]] = [[] for _ in range(problem.n)]
    below: list[list[int]] = [[] for _ in range(problem.m)]
    useful = free.copy()
    for hops, down in reversed(found):
        for p, others in down.items():
            below[p] = [o for o in others if out[o]]
            useful[p] = free[p] or bool(below[p])
        for part, at, near in hops:
            keep = useful[near]
            for c, p in zip(part[at[keep]].tolist(), near[keep].tolist()):
                out[c].append(p)
    return out, below


def _walk(a: Assignment, root: int, out: list[list[int]], below: list[list[int]]) -> int:
    """Serve root over chains along the levels; ends that lead nowhere any more are taken out. Returns what was moved."""
    moved, path = 0, []  # path: (customer, provider, next customer)
    c = root
    while a.lack[root]:
        if not out[c]:
            if not path:
                break
            c, p, other = path.pop()
            below[p].pop()
            continue
        p = out[c][-1]
        if a.free[p] > 0:
            by = min([a.lack[root], int(a.free[p]), *(a.by_customer[o][q] for _, q, o in path)])
            apply_chain(a, [pair for before, q, o in path for pair in ((before, q), (o, q))] + [(c, p)], by)
            a.problem.count("chains")
            moved, c = moved + by, root
            path.clear()
            continue
        while below[p] and p not in a.by_customer[below[p][-1]]:
            below[p].pop()
        if below[p]:
            path.append((c, p, below[p][-1]))
            c = below[p][-1]
        else:
            out[c].pop()
    return moved


def exchange_many(a: Assignment, search: Searcher, each: bool = False) -> None:
    """Lower the longest match by breaking all matches from a target up at once; few above the optimum are left.

    Waves leave none, where the pairs within a target can be stored. Elsewhere a target that fails is a lower bound. Targets rise through the costs in use until one holds; then what lies between
    is halved. Every target goes on from what the last failed one could serve, and in the end a is the best full assignment.
    """

    def holds(target) -> bool:
        began = time.perf_counter()
        longer = [(o, p, w) for o, p, w, c in a.matches() if c >= target]
        a.problem.count("r_extreme", len(longer))
        for o, p, w in longer:
            a.take(o, p, w)
        done = serve_all(a, search, target)
        a.problem.count("targets")
        a.problem.count("search_seconds", time.perf_counter() - began)
        if done and each:
            _cancelled(a)
        return done

    full, short = a.matches(), None
    best = waves.shortened(a.problem, full)
    if best is not None:
        a.restart(best)
        return
    bound = waves.nearest_bound(a.problem, full)
    if sum(c > bound for *_, c in full) <= 4 * FEW:  # in a dense range the next chain is near
        return
    costs = sorted(c for *_, c in full)
    low, top, above = costs[0], costs[-1], len(costs) // 10
    while True:
        if above > FEW:
            target, above = costs[-above], above // 2
        else:
            target, above = low + (top - low) / 2 if isinstance(top, float) else low + (top - low) // 2, 0
        if not low < target < top:
            if above:
                continue
            break
        if sum(c >= target for *_, c in full) <= FEW:
            break
        if holds(target):
            full, top, above = a.matches(), a.longest()[0], 0
            if short is not None:
                a.restart(short)
        else:
            low, short = target, a.matches()
    a.restart(full)


def chain_exchange(problem: Problem | PointProblem, init: str = "fair", neighbours: str = "range", acyclic: bool | str = True, start: Assignment | None = None) -> Assignment:
    """Lower the longest match until its customer can't be served by shorter hops; the result is optimal.

    Cycles of the match graph are cancelled as soon as there are more matches than a graph without cycles can
    have, and at the end: looking for them after each exchange, as acyclic="each" does, costs several times the
    exchange itself. problem.witness then holds the customers of a last, failed search: what lies strictly within
    the optimum of them has too little capacity for their demand.
    """
    a = start or start_of(problem, init)
    search = Searcher(a, neighbours)
    problem.witness = []
    singly, before = True, problem.counters.get("chains", 0)
    while (top := a.longest()) is not None:
        if not swap(a, search, top[1], top[2], top[0], acyclic=acyclic == "each"):
            break
        if singly and 0 < SINGLY <= problem.counters["chains"] - before:
            singly = False
            exchange_many(a, search, acyclic == "each")
        if acyclic and a.size > problem.n + problem.m - 1:
            _cancelled(a)
    if acyclic:
        _cancelled(a)
    return a


def certified(a: Assignment) -> tuple[bool, list[int]]:
    """(optimal, witness): is the longest match of the full assignment a as short as can be?

    Its customers are re-served by shorter hops until one can't be: what it reached is the witness. If all
    matches of that length give way, a shorter assignment was found. a is changed.
    """
    top = a.longest()
    if top is None:
        return True, []
    search = Searcher(a)
    while (now := a.longest()) is not None and now[0] == top[0]:
        if not swap(a, search, now[1], now[2], now[0], acyclic=False):
            return True, a.problem.witness
    return False, []


def hall_witness(problem: Problem | PointProblem, customers, limit) -> tuple[int, int]:
    """(demand of customers, capacity of all providers strictly within limit of them)."""
    customers = np.array(list(customers), np.int64)
    if not len(customers):
        return 0, 0
    _, near, _ = problem.reach(customers, limit, True)
    return int(problem.need[customers].sum()), int(problem.room[np.unique(near)].sum())
