"""Six maximum-flow algorithms on one graph type; all give the same value and a minimum cut.

Textbook methods from the public literature: level graphs with blocking flows, two search trees with orphan
adoption, the same trees kept as breadth-first trees by distance labels, push-relabel with the highest label
first, push-relabel in first-in-first-out order, and pseudoflows on a normalised forest.
"""

from __future__ import annotations

from collections import deque

from minimax_match.kernels.problem import Problem


class Graph:
    """Arcs in pairs: arc e and its reverse e ^ 1; cap holds residual capacities."""

    def __init__(self, nodes: int):
        self.out: list[list[int]] = [[] for _ in range(nodes)]
        self.head: list[int] = []
        self.cap: list[int] = []
        self.source, self.sink = nodes - 2, nodes - 1

    def add(self, a: int, b: int, cap: int) -> int:
        e = len(self.head)
        self.head += [b, a]
        self.cap += [cap, 0]
        self.out[a].append(e)
        self.out[b].append(e + 1)
        return e

    def push(self, e: int, by: int) -> None:
        self.cap[e] -= by
        self.cap[e ^ 1] += by

    def reached(self) -> list[bool]:
        """Nodes that the source reaches in the residual graph: the source side of a minimum cut."""
        seen = [False] * len(self.out)
        seen[self.source] = True
        todo = [self.source]
        while todo:
            v = todo.pop()
            for e in self.out[v]:
                if self.cap[e] and not seen[self.head[e]]:
                    seen[self.head[e]] = True
                    todo.append(self.head[e])
        return seen


def network(problem: Problem, limit) -> tuple[Graph, list[tuple[int, int, int]]]:
    """Flow graph of all pairs that cost at most limit: source - providers - customers - sink."""
    n, m = problem.n, problem.m
    g = Graph(n + m + 2)
    need, room = problem.need.tolist(), problem.room.tolist()
    for p in range(m):
        g.add(g.source, n + p, room[p])
    arcs = []
    count = problem.within(limit).tolist()
    start, provider = problem.start.tolist(), problem.provider
    for o in range(n):
        for p in provider[start[o] : start[o] + count[o]].tolist():
            arcs.append((o, p, g.add(n + p, o, min(room[p], need[o]))))
        g.add(o, g.sink, need[o])
    return g, arcs


def level_blocking(g: Graph) -> int:
    total = 0
    head, cap, out = g.head, g.cap, g.out
    while True:
        level = [-1] * len(out)
        level[g.source] = 0
        queue = deque([g.source])
        while queue and level[g.sink] < 0:
            v = queue.popleft()
            for e in out[v]:
                if cap[e] and level[head[e]] < 0:
                    level[head[e]] = level[v] + 1
                    queue.append(head[e])
        if level[g.sink] < 0:
            return total
        at = [0] * len(out)
        path: list[int] = []
        v = g.source
        while True:
            if v == g.sink:
                by = min(cap[e] for e in path)
                total += by
                for e in path:
                    g.push(e, by)
                cut = next(i for i, e in enumerate(path) if not cap[e])
                v = head[path[cut] ^ 1]
                del path[cut:]
                continue
            while at[v] < len(out[v]):
                e = out[v][at[v]]
                if cap[e] and level[head[e]] == level[v] + 1:
                    break
                at[v] += 1
            else:
                level[v] = -1
                if not path:
                    break
                v = head[path.pop() ^ 1]
                at[v] += 1
                continue
            path.append(e)
            v = head[e]


def _trees(g: Graph, labelled: bool) -> int:
    """Two search trees from both terminals. labelled: keep them breadth-first by distance labels."""
    head, cap, out = g.head, g.cap, g.out
    size = len(out)
    side = [0] * size  # 1 source tree, 2 sink tree
    parent = [-1] * size  # arc from the node towards its parent
    dist = [0] * size
    side[g.source], side[g.sink] = 1, 2
    active = deque([g.source, g.sink])
    waiting = [False] * size
    waiting[g.source] = waiting[g.sink] = True
    total = 0

    def open_to(v: int, e: int) -> bool:
        """Can flow pass between v and the other end of e in the direction of v's tree?"""
        return cap[e] > 0 if side[v] == 1 else cap[e ^ 1] > 0

    def rooted(v: int) -> bool:
        while v not in (g.source, g.sink):
            if parent[v] < 0:
                return False
            v = head[parent[v]]
        return True

    def wake(v: int) -> None:
        if not waiting[v]:
            waiting[v] = True
            active.append(v)

    def augment(e: int) -> list[int]:
        """Push along the path through e, an arc from the source tree to the sink tree; return the new orphans."""
        nonlocal total
        path, v = [e], head[e ^ 1]
        while v != g.source:
            path.append(parent[v] ^ 1)
            v = head[parent[v]]
        v = head[e]
        while v != g.sink:
            path.append(parent[v])
            v = head[parent[v]]
        by = min(cap[a] for a in path)
        total += by
        orphans = []
        for a in path:
            g.push(a, by)
            if not cap[a]:
                x, y = head[a ^ 1], head[a]
                if side[x] == side[y] == 1:
                    parent[y] = -1
                    orphans.append(y)
                elif side[x] == side[y] == 2:
                    parent[x] = -1
                    orphans.append(x)
        return orphans

    def adopt(orphans: list[int]) -> None:
        todo = deque(orphans)
        while todo:
            v = todo.popleft()
            if parent[v] >= 0 or not side[v]:
                continue
            best, best_dist = -1, size + 1
            for e in out[v]:
                u = head[e]
                if side[u] != side[v] or not (cap[e ^ 1] if side[v] == 1 else cap[e]) or not rooted(u):
                    continue
                if not labelled:
                    best, best_dist = e, dist[u]
                    break
                if dist[u] < best_dist:
                    best, best_dist = e, dist[u]
            if best >= 0 and (not labelled or best_dist < size):
                parent[v] = best
                if labelled and best_dist + 1 != dist[v]:
                    dist[v] = best_dist + 1
                    for e in out[v]:  # children hang too deep now and look again
                        u = head[e]
                        if side[u] == side[v] and parent[u] == e ^ 1:
                            parent[u] = -1
                            todo.append(u)
                    wake(v)
                continue
            for e in out[v]:
                u = head[e]
                if side[u] == side[v]:
                    if (cap[e ^ 1] if side[v] == 1 else cap[e]) and u != v:
                        wake(u)
                    if parent[u] == e ^ 1:
                        parent[u] = -1
                        todo.append(u)
            side[v], dist[v] = 0, 0

    while active:
        v = active[0]
        if not side[v] or (v not in (g.source, g.sink) and parent[v] < 0):
            active.popleft()
            waiting[v] = False
            continue
        met = -1
        for e in out[v]:
            if not open_to(v, e):
                continue
            u = head[e]
            if not side[u]:
                side[u], parent[u], dist[u] = side[v], e ^ 1, dist[v] + 1
                wake(u)
            elif side[u] != side[v]:
                met = e if side[v] == 1 else e ^ 1
                break
            elif labelled and dist[u] > dist[v] + 1 and u not in (g.source, g.sink):
                parent[u], dist[u] = e ^ 1, dist[v] + 1
        if met >= 0:
            adopt(augment(met))
        else:
            active.popleft()
            waiting[v] = False
    return total


def two_tree(g: Graph) -> int:
    return _trees(g, labelled=False)


def incremental_two_tree(g: Graph) -> int:
    return _trees(g, labelled=True)


class _Preflow:
    def __init__(self, g: Graph):
        self.g = g
        size = len(g.out)
        self.excess, self.height, self.at = [0] * size, [0] * size, [0] * size
        self.relabel_all()
        self.height[g.source] = size
        for e in g.out[g.source]:
            by = g.cap[e]
            if by:
                g.push(e, by)
                self.excess[g.head[e]] += by
        self.per_height = [0] * (2 * size + 1)
        for h in self.height:
            self.per_height[h] += 1
        self.work = 0

    def relabel_all(self) -> None:
        """Exact distances to the sink, or to the source beyond the number of nodes."""
        g, size = self.g, len(self.g.out)
        far = [2 * size] * size
        for root, base in ((g.sink, 0), (g.source, size)):
            if far[root] < 2 * size and root != g.source:
                continue
            far[root] = base
            queue = deque([root])
            while queue:
                v = queue.popleft()
                for e in g.out[v]:
                    u = g.head[e]
                    if g.cap[e ^ 1] and far[u] == 2 * size and u != g.source:
                        far[u] = far[v] + 1
                        queue.append(u)
        self.height = [min(h, 2 * size) for h in far]
        self.height[g.source] = size
        self.at = [0] * size
        self.per_height = [0] * (2 * size + 1)
        for h in self.height:
            self.per_height[h] += 1
        self.work = 0

    def discharge(self, v: int, wake) -> None:
        g, height, excess = self.g, self.height, self.excess
        size = len(g.out)
        while excess[v]:
            if self.at[v] == len(g.out[v]):
                old = height[v]
                lowest = min((height[g.head[e]] for e in g.out[v] if g.cap[e]), default=2 * size - 1)
                self.per_height[old] -= 1
                height[v] = min(lowest + 1, 2 * size)
                self.per_height[height[v]] += 1
                self.at[v] = 0
                self.work += len(g.out[v])
                if not self.per_height[old] and old < size:  # a gap: what lies above can't reach the sink
                    for u in range(size):
                        if old < height[u] < size and u != g.source:
                            self.per_height[height[u]] -= 1
                            height[u] = size + 1
                            self.per_height[size + 1] += 1
                            self.at[u] = 0
                if height[v] >= 2 * size:
                    return
                continue
            e = g.out[v][self.at[v]]
            u = g.head[e]
            if g.cap[e] and height[v] == height[u] + 1:
                by = min(excess[v], g.cap[e])
                g.push(e, by)
                excess[v] -= by
                excess[u] += by
                if u not in (g.source, g.sink):
                    wake(u)
            else:
                self.at[v] += 1


def fifo_label(g: Graph) -> int:
    flow = _Preflow(g)
    queue = deque(v for v in range(len(g.out)) if flow.excess[v] and v not in (g.source, g.sink))
    queued = set(queue)

    def wake(u: int) -> None:
        if u not in queued:
            queued.add(u)
            queue.append(u)

    while queue:
        v = queue.popleft()
        queued.discard(v)
        flow.discharge(v, wake)
        if flow.work > 12 * len(g.head):
            flow.relabel_all()
    return flow.excess[g.sink]


def highest_label(g: Graph) -> int:
    flow = _Preflow(g)
    buckets: dict[int, list[int]] = {}
    top = 0

    def wake(u: int) -> None:
        nonlocal top
        h = flow.height[u]
        buckets.setdefault(h, []).append(u)
        top = max(top, h)

    for v in range(len(g.out)):
        if flow.excess[v] and v not in (g.source, g.sink):
            wake(v)
    while top >= 0:
        bucket = buckets.get(top)
        if not bucket:
            top -= 1
            continue
        v = bucket.pop()
        if not flow.excess[v]:
            continue
        if flow.height[v] != top:  # moved by a gap or a global relabelling meanwhile
            wake(v)
            continue
        flow.discharge(v, wake)
        if flow.work > 12 * len(g.head):
            flow.relabel_all()
    return flow.excess[g.sink]


def pseudoflow(g: Graph) -> int:
    """Forest of trees with excess or deficit roots; strong trees merge into weak ones, highest label first."""
    size, head, cap, out = len(g.out), g.head, g.cap, g.out
    s, t = g.source, g.sink
    excess = [0] * size
    for e in out[s]:
        by = cap[e]
        if by:
            g.push(e, by)
            excess[head[e]] += by
    for e in out[t]:
        by = cap[e ^ 1]
        if by:
            g.push(e ^ 1, by)
            excess[head[e]] -= by
    parent = [-1] * size  # arc towards the parent
    children: list[set[int]] = [set() for _ in range(size)]
    label = [1 if excess[v] > 0 else 0 for v in range(size)]
    buckets: dict[int, list[int]] = {}
    for v in range(size):
        if excess[v] > 0:
            buckets.setdefault(1, []).append(v)
    top = 1

    def drop(v: int) -> None:
        """v becomes the root of its own tree."""
        children[head[parent[v]]].discard(v)
        parent[v] = -1

    while top > 0:
        bucket = buckets.get(top)
        if not bucket:
            top -= 1
            continue
        root = bucket.pop()
        if parent[root] >= 0 or excess[root] <= 0 or label[root] != top or top >= size:
            continue
        # members of the tree with the root's label, and one with an arc to a label one lower
        found, todo, members = -1, [root], []
        while todo and found < 0:
            v = todo.pop()
            members.append(v)
            for e in out[v]:
                u = head[e]
                if cap[e] and u != s and u != t and label[u] == top - 1:
                    found = e
                    break
            todo += [c for c in children[v] if label[c] == top]
        if found < 0:
            for v in members:
                label[v] = top + 1
            if top + 1 < size:
                buckets.setdefault(top + 1, []).append(root)
                top += 1
            continue
        # hang the tree up at the node found, under the other end
        v, arc = head[found ^ 1], found
        while True:
            above = parent[v]
            if above >= 0:
                children[head[above]].discard(v)
            parent[v] = arc
            children[head[arc]].add(v)
            if above < 0:
                break
            v, arc = head[above], above ^ 1
        # send the excess of the old root up, cutting arcs that fill up
        v = root
        while parent[v] >= 0 and excess[v] > 0:
            e = parent[v]
            by = min(excess[v], cap[e])
            u = head[e]
            g.push(e, by)
            excess[v] -= by
            excess[u] += by
            if excess[v] > 0:
                drop(v)
                label_root = label[v]
                buckets.setdefault(label_root, []).append(v)
                top = max(top, label_root)
            v = u
        while parent[v] >= 0 and excess[v] > 0:
            v = head[parent[v]]
        if parent[v] < 0 and excess[v] > 0:
            label[v] = max(label[v], 1)
            buckets.setdefault(label[v], []).append(v)
            top = max(top, label[v])
    # back to a flow: what is left over returns to the source, what is missing is taken from the sink
    _settle(g, excess)
    return sum(cap[e] for e in out[t])


def _settle(g: Graph, excess: list[int]) -> None:
    """Turn a pseudoflow into a flow by undoing flow towards excess nodes and out of deficit nodes."""
    for v in range(len(g.out)):
        while excess[v] and v not in (g.source, g.sink):
            up = excess[v] > 0
            goal = g.source if up else g.sink
            came = {v: -1}
            queue = deque([v])
            while queue and goal not in came:
                x = queue.popleft()
                for e in g.out[x]:
                    y = g.head[e]
                    # excess goes back along residual arcs to the source; a deficit is fed from the sink's side
                    if y not in came and (g.cap[e] if up else g.cap[e ^ 1]):
                        came[y] = e
                        queue.append(y)
            path, x = [], goal
            while came[x] >= 0:
                path.append(came[x])
                x = g.head[came[x] ^ 1]
            by = min([abs(excess[v])] + [g.cap[e] if up else g.cap[e ^ 1] for e in path])
            for e in path:
                g.push(e if up else e ^ 1, by)
            excess[v] -= by if up else -by


ALGORITHMS = {
    f.__name__: f for f in (level_blocking, two_tree, incremental_two_tree, highest_label, fifo_label, pseudoflow)
}


def max_flow(problem: Problem, limit, algo: str = "incremental_two_tree") -> tuple[int, list[tuple[int, int, int]], Graph]:
    """(value, positive flows (customer, provider, amount), residual graph) over pairs that cost at most limit."""
    g, arcs = network(problem, limit)
    value = ALGORITHMS[algo](g)
    problem.count("checks")
    return value, [(o, p, g.cap[e ^ 1]) for o, p, e in arcs if g.cap[e ^ 1]], g
