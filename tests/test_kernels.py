import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_match.kernels import exchange as ex
from minimax_match.kernels import sums, unit
from minimax_match.kernels.flows import ALGORITHMS, max_flow
from minimax_match.kernels.problem import completed, from_edges, from_points
from minimax_match.kernels.threshold import threshold

TOY = [[5, 3, 8], [10, 7, 4], [9, 6, 2]]


def toy():
    o, p = np.divmod(np.arange(9), 3)
    return from_edges([1] * 3, [1] * 3, o, p, np.array(TOY).ravel())


@st.composite
def instances(draw, n=8, m=5, slack=True):
    rng = np.random.default_rng(draw(st.integers(0, 10**6)))
    n, m = draw(st.integers(1, n)), draw(st.integers(1, m))
    need, room = rng.integers(1, 6, n), rng.integers(1, 9, m)
    room[0] += max(0, need.sum() - room.sum()) + (rng.integers(0, 3) if slack else 0)
    return need, room, rng.integers(0, 30, (n, 2)), rng.integers(0, 30, (m, 2))


def test_toy_steps():
    a = ex.fair_init(toy())
    assert a.matches() == [(0, 1, 1, 3), (1, 0, 1, 10), (2, 2, 1, 2)]
    search = ex.Searcher(a)
    a.take(1, 0, 1)
    chain, _ = search.chain(1, 10)
    assert ex.check_chain(a, chain, 10) and ex.chain_amount(a, chain) == 1
    a.add(1, 0, 1, 10)
    problem = toy()
    a = ex.chain_exchange(problem)
    assert a.longest()[0] == 6 and problem.counters["r_extreme"] == 3 and problem.counters["chains"] == 2
    need, room = ex.hall_witness(problem, problem.witness, 6)
    assert need > room
    assert sums.total(sums.shortest_paths(toy())) == 14 and sums.shortest_paths(toy()).longest()[0] == 7
    assert unit.brute_force(TOY) == 6 == threshold(toy(), "two_tree", "scan")[0]


@settings(max_examples=120, deadline=None)
@given(instances(), st.integers(0, 900))
def test_six_flows_agree(inst, limit):
    problem, values = from_points(*inst), set()
    for algo in ALGORITHMS:
        value, flows, g = max_flow(problem, limit, algo)
        served, used = np.zeros(problem.n, int), np.zeros(problem.m, int)
        for o, p, w in flows:
            assert w > 0 and problem.cost_of(o, p) <= limit
            served[o] += w
            used[p] += w
        assert (served <= problem.need).all() and (used <= problem.room).all() and served.sum() == value
        assert not g.reached()[g.sink]
        values.add(value)
    assert len(values) == 1


@settings(max_examples=120, deadline=None)
@given(instances())
def test_all_solvers_find_the_optimum(inst):
    best = threshold(from_points(*inst), "level_blocking", "scan")[0]
    for variant in ("bisect", "bracket", "cutjump"):
        assert threshold(from_points(*inst), "fifo_label", variant)[0] == best
    for init in ("fair", "order"):
        for neighbours in ("range", "list"):
            problem = from_points(*inst)
            a = ex.chain_exchange(problem, init, neighbours)
            assert a.longest()[0] == best and not any(a.lack) and (a.free >= 0).all()
            assert len(a.matches()) <= problem.n + problem.m - 1 and ex.find_cycle(a, range(problem.n)) is None
            need, room = ex.hall_witness(problem, problem.witness, best)
            assert need > room
    for greedy in (ex.fair_init, ex.order_init):
        a = greedy(from_points(*inst))
        assert ex.find_cycle(a, range(a.problem.n)) is None and a.longest()[0] >= best


@settings(max_examples=60, deadline=None)
@given(instances())
def test_every_exchange_keeps_the_assignment_full(inst):
    problem = from_points(*inst)
    a = ex.fair_init(problem)
    search, seen = ex.Searcher(a), set()
    while True:
        cost, o, p = a.longest()
        assert (o, p) not in seen  # a match is fetched at most once
        seen.add((o, p))
        more = ex.swap(a, search, o, p, cost)
        assert not any(a.lack) and a.longest()[0] <= cost
        if not more:
            break


def test_cycles_are_cancelled():
    problem = from_points([4, 4], [4, 4], np.array([[0, 0], [1, 0]]), np.array([[0, 1], [1, 1]]))
    a = ex.Assignment(problem)
    for o in (0, 1):
        for p in (0, 1):
            a.add(o, p, 2, problem.cost_of(o, p))
    assert ex.find_cycle(a, [0]) and ex.cancel_cycles(a) == 1
    assert ex.find_cycle(a, [0]) is None and not any(a.lack) and not a.free.any() and len(a.matches()) == 2


@settings(max_examples=60, deadline=None)
@given(instances(4, 3))
def test_sum_optimal(inst):
    from itertools import permutations

    problem = from_points(*inst)
    units = [o for o in range(problem.n) for _ in range(problem.need[o])]
    slots = [p for p in range(problem.m) for _ in range(min(problem.room[p], len(units)))]
    if len(units) > 5 or len(slots) > 7:
        return
    best = min(sum(problem.cost_of(o, p) for o, p in zip(units, s)) for s in set(permutations(slots, len(units))))
    assert sums.total(sums.shortest_paths(problem)) == best == sums.total(sums.auction(from_points(*inst)))


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 6), st.integers(0, 10**6))
def test_unit_methods_agree(n, seed):
    rng = np.random.default_rng(seed)
    x, y = rng.integers(0, 20, (n, 2)), rng.integers(0, 20, (n, 2))
    d = ((x[:, None] - y[None]) ** 2).sum(2).tolist()
    ones = np.ones(n, int)
    assert unit.brute_force(d) == unit.threshold_unit(from_points(ones, ones, x, y))[0] == unit.planar_unit(x, y) == ex.chain_exchange(from_points(ones, ones, x, y)).longest()[0]


def test_sparse_instances():
    problem = from_edges([1, 1], [1, 1], [0, 0, 1], [0, 1, 0], [1, 5, 2])  # greedy runs into a dead end
    with pytest.raises(ex.Infeasible):
        ex.fair_init(problem)
    whole, top = completed(problem)
    assert top == 6 and ex.chain_exchange(whole).longest()[0] == 5 == threshold(problem)[0]
    hopeless = from_edges([1, 1], [1, 1], [0, 1], [0, 0], [1, 1])
    with pytest.raises(ex.Infeasible):
        threshold(hopeless)
    whole, top = completed(hopeless)
    assert ex.chain_exchange(whole).longest()[0] == top


def test_grid_edges_equal_all_pairs():
    rng = np.random.default_rng(4)
    x, y, ones = rng.integers(0, 10**5, (30000, 2)), rng.integers(0, 10**5, (100, 2)), np.ones(30000, int)
    near, whole = from_points(ones, ones[:100], x, y, 10**8), from_points(ones[:50], ones[:100], x[:50], y)
    cut = whole.restricted(10**8)
    assert near.start[:51].tolist() == cut.start.tolist() and (near.provider[: cut.start[-1]] == cut.provider).all()


def test_missing_pairs_are_not_stored():
    n = 20_000
    problem = from_edges(np.ones(n, int), np.full(n, 2), np.arange(n), np.arange(n), np.arange(n) + 1)
    whole, top = completed(problem)  # all pairs would take 6 GB
    assert whole.nbytes == problem.nbytes and top == n + 1 == whole.cost_of(0, 1)
    assert ex.chain_exchange(whole).longest() == (n, n - 1, n - 1)


@settings(max_examples=60, deadline=None)
@given(instances(), st.integers(0, 10**6))
def test_sparse_instances_have_the_optimum_of_flows(inst, seed):
    whole = from_points(*inst)
    keep = np.random.default_rng(seed).random(len(whole.cost)) < 0.6
    owner = np.repeat(np.arange(whole.n), np.diff(whole.start))
    problem = from_edges(whole.need, whole.room, owner[keep], whole.provider[keep], whole.cost[keep])
    try:
        best = threshold(problem)[0]
    except ex.Infeasible:
        best = None
    for init in ("fair", "order"):
        for neighbours in ("range", "list"):
            filled, top = completed(problem)
            found = ex.chain_exchange(filled, init, neighbours).longest()[0]
            assert found == (top if best is None else best)


def test_cancelling_follows_only_what_changed():
    rng = np.random.default_rng(3)
    need = rng.integers(1, 9, 300)
    problem = from_points(need, np.full(20, -(-need.sum() // 20)), rng.integers(0, 10**6, (300, 2)), rng.integers(0, 10**6, (20, 2)))
    a, walked = ex.order_init(problem), []
    search, follow = ex.Searcher(a), ex.Forest.follow
    ex.Forest.follow = lambda forest, customers: follow(forest, walked.append(len(customers := list(customers))) or customers)
    try:
        while ex.swap(a, search, *a.longest()[1:], a.longest()[0]):
            assert ex.find_cycle(a, range(300)) is None
    finally:
        ex.Forest.follow = follow
    assert walked[0] == 300 and len(walked) > 50 and np.mean(walked[1:]) < 30


def test_lists_are_walked_up_to_the_limit_only():
    rng = np.random.default_rng(5)
    problem = from_points(np.ones(200, int), np.full(50, 4), rng.integers(0, 10**6, (200, 2)), rng.integers(0, 10**6, (50, 2)))
    ex.chain_exchange(problem, "fair", "list")
    assert 0 < problem.counters["list_rows"] < problem.counters["list_calls"] * 50


def test_many_long_matches_are_exchanged_at_once():
    rng = np.random.default_rng(8)
    need = rng.integers(1, 9, 1200)
    inst = need, np.full(60, -(-need.sum() // 60)), rng.integers(0, 10**6, (1200, 2)), rng.integers(0, 10**6, (60, 2))
    best, one, whole = threshold(from_points(*inst))[0], ex.SINGLY, {}
    for init, neighbours in (("order", "range"), ("fair", "list")):
        for singly in (one, -1):
            ex.SINGLY, problem = singly, from_points(*inst)
            try:
                a = ex.chain_exchange(problem, init, neighbours)
            finally:
                ex.SINGLY = one
            assert a.longest()[0] == best and not any(a.lack) and (a.free >= 0).all() and ex.find_cycle(a, range(1200)) is None
            need_of, room_of = ex.hall_witness(problem, problem.witness, best)
            assert need_of > room_of
            whole[singly] = problem.counters["range_calls" if neighbours == "range" else "list_calls"]
        assert problem.counters["r_extreme"] > 500 and 4 * whole[one] < whole[-1]
