import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_match.kernels import exchange as ex
from minimax_match.kernels import sums
from minimax_match.kernels.points import PointProblem
from minimax_match.kernels.problem import from_points
from minimax_match.operators.local import run_kernel


def instance(seed, n=None, m=None, dim=None, span=None, slack=None):
    rng = np.random.default_rng(seed)
    n, m, dim = n or int(rng.integers(1, 40)), m or int(rng.integers(1, 30)), dim or int(rng.integers(1, 4))
    span = span or int(rng.choice([3, 30, 10**6]))
    x, y = rng.integers(-span, span, (n, dim)), rng.integers(-span, 2 * span, (m, dim))
    need, room = rng.integers(1, 9, n), rng.integers(0, 5, m)
    room[-1] += max(0, need.sum() - room.sum()) + (int(rng.integers(0, 3)) if slack is None else slack)
    return need, room, x, y


@settings(max_examples=120, deadline=None)
@given(st.integers(0, 10**6))
def test_the_index_changes_no_result(seed):
    data = instance(seed)
    stored, points = from_points(*data), PointProblem(*data)
    rng = np.random.default_rng(seed)
    for _ in range(4):
        some, limit = rng.integers(0, stored.n, 5), int(rng.choice(stored.cost))
        wanted = None if rng.random() < 0.3 else rng.random(stored.m) < 0.6
        strict = bool(rng.random() < 0.5)
        a, b = (sorted(zip(*(v.tolist() for v in p.reach(some, limit, strict, wanted)))) for p in (stored, points))
        assert a == b
    for init in ("fair", "order"):
        assert ex.start_of(stored, init).matches() == ex.start_of(points, init).matches()
        for acyclic in (True, "each"):
            a, b = (ex.chain_exchange(p, init, acyclic=acyclic) for p in (stored, points))
            assert a.longest()[0] == b.longest()[0] and b.size <= stored.n + stored.m - 1
        need, room = ex.hall_witness(points, points.witness, b.longest()[0])
        assert need > room
    listed = ex.chain_exchange(from_points(*data), "fair", "list")
    assert listed.longest()[0] == a.longest()[0]
    assert ex.chain_exchange(points, "sum").longest()[0] == a.longest()[0]


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6))
def test_certificates_and_satisfiable_customers(seed):
    data = instance(seed)
    best = ex.chain_exchange(PointProblem(*data))
    d = best.longest()[0]
    optimal, witness = ex.certified(best)
    assert optimal and (lambda need, room: need > room)(*ex.hall_witness(best.problem, witness, d))
    start = ex.fair_init(PointProblem(*data))
    top = start.longest()[0]
    limit = int(np.random.default_rng(seed).choice(from_points(*data).cost))
    search = ex.Searcher(start)
    assert ex.satisfiable(start, limit) == [search.chain(o, limit)[0] is not None for o in range(start.problem.n)]
    for o in range(start.problem.n):
        near = {p for p in range(start.problem.m) if start.problem.cost_of(o, p) < limit}
        free = {p for p in near if start.free[p] > 0}
        assert set(ex.available_within(start, o, limit)) == free and set(ex.occupied_within(start, o, limit)) == near - free
    assert ex.certified(start)[0] == (top == d)


def test_chains_are_joined_where_they_meet():
    assert ex.concatenated([(1, 1), (2, 1)], [(2, 5)]) == [(1, 1), (2, 1), (2, 5)] and ex.concatenated([], [(2, 5)]) == [(2, 5)]
    with pytest.raises(ValueError):
        ex.concatenated([(1, 1), (2, 1)], [(3, 5)])


@pytest.mark.parametrize("seed", range(12))
def test_fewest_is_between_its_bound_and_the_plain_exchange(seed):
    data = instance(seed, n=6, m=4, dim=2, span=20, slack=0)
    plain, _ = run_kernel(PointProblem(*data), "exchange", {})
    few, stats = run_kernel(PointProblem(*data), "two_step", {"secondary": "fewest"})
    assert max(c for *_, c in few) == max(c for *_, c in plain)
    assert stats["fewest_bound"] <= len(few) <= len(plain)
    total, _ = run_kernel(PointProblem(*data), "two_step", {"secondary": "sum_md"})
    spend = lambda rows: sum(w * np.sqrt(float(c)) for _, _, w, c in rows)
    assert spend(total) <= spend(plain) + 0.01 * data[0].sum()
    assert sums.shortest_paths(from_points(*data)).size


def test_an_unknown_start_is_refused():
    with pytest.raises(ValueError):
        run_kernel(PointProblem(*instance(1)), "exchange", {"init": "nearest"})
    with pytest.raises(ValueError):
        run_kernel(PointProblem(*instance(1)), "exchange", {"neighbours": "tree"})


def test_the_fair_start_holds_few_pairs_at_once(monkeypatch):
    # customers far from all providers: a ring that reaches one provider reaches nearly all pairs
    rng = np.random.default_rng(2)
    data = rng.integers(1, 5, 200), np.full(60, 20), rng.integers(0, 1000, (200, 2)), rng.integers(0, 1000, (60, 2)) + 10**6
    whole, most, reach = ex.fair_init(PointProblem(*data)), [0], PointProblem.reach

    def watched(self, *args, **options):
        found = reach(self, *args, **options)
        most[0] = max(most[0], 0 if found is None else len(found[0]))
        return found

    monkeypatch.setattr(PointProblem, "reach", watched)
    monkeypatch.setattr("minimax_match.kernels.points.MOST", 500)
    assert ex.fair_init(PointProblem(*data)).matches() == whole.matches() and 0 < most[0] <= 500


def test_methods_store_no_more_pairs_than_they_can_need():
    from minimax_match.kernels.threshold import threshold

    rng = np.random.default_rng(11)
    need, x, y = rng.integers(1, 9, 3000), rng.integers(0, 10**6, (3000, 2)), rng.integers(0, 10**6, (200, 2))
    room = np.full(200, 2 * need.sum() // 200)
    best, all_pairs = threshold(from_points(need, room, x, y))[0], 3000 * 200
    for method, options in (("threshold", {"flow": "fifo_label"}), ("threshold", {"variant": "bracket"}), ("threshold", {"variant": "cutjump"}), ("exchange", {"neighbours": "list"})):
        matches, stats = run_kernel(PointProblem(need, room, x, y), method, options)
        assert max(c for *_, c in matches) == best and stats["bytes"] < 16 * all_pairs
        assert sum(w for _, _, w, _ in matches) == need.sum()


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6))
def test_least_total_of_points_equals_that_of_stored_pairs(seed):
    rng = np.random.default_rng(seed)
    n, m = rng.integers(1, 40), rng.integers(1, 12)
    need, x, y = rng.integers(1, 9, n), rng.integers(0, 300, (n, 2)), rng.integers(0, 300, (m, 2))
    room = np.full(m, -(-need.sum() // m) + rng.integers(0, 2))
    total = lambda matches: sum(w * round(c**0.5 * 1000) for _, _, w, c in matches)
    found = run_kernel(PointProblem(need, room, x, y), "sum", {})[0]
    assert total(found) == total(run_kernel(from_points(need, room, x, y), "sum", {})[0]) and sum(w for _, _, w, _ in found) == need.sum()


def test_lists_are_stored_up_to_a_bound_that_holds_and_never_as_python_lists():
    rng = np.random.default_rng(5)
    need, x, y = rng.integers(1, 9, 3000), rng.integers(0, 10**6, (3000, 2)), rng.integers(0, 10**6, (200, 2))
    room = rng.multinomial(need.sum(), np.full(200, 1 / 200))  # no slack: the longest match of a start is nearly the widest pair
    for init in ("fair", "order"):
        best, _ = run_kernel(PointProblem(need, room, x, y), "exchange", {"init": init})
        listed, stats = run_kernel(PointProblem(need, room, x, y), "exchange", {"init": init, "neighbours": "list"})
        assert max(c for *_, c in listed) == max(c for *_, c in best) and sum(w for _, _, w, _ in listed) == need.sum()
        assert stats["bytes"] < 16 * 3000 * 200 / 2 and "list_calls" in stats  # was above all pairs
    assert not hasattr(ex.Searcher(ex.fair_init(PointProblem(need, room, x, y).restricted(None)), "list"), "lists")


@pytest.mark.parametrize("turn, most", [(1, 1 << 22), (7, 1 << 22), (256, 1 << 22), (64, 40)])
def test_the_order_start_looks_up_many_at_once(turn, most, monkeypatch):
    rng = np.random.default_rng(turn)
    for wide in (5, 10**6):
        need, x, y = rng.integers(1, 9, 500), rng.integers(0, wide, (500, 2)), rng.integers(0, wide, (60, 2))
        data = need, rng.multinomial(need.sum(), np.full(60, 1 / 60)), x, y
        monkeypatch.setattr("minimax_match.kernels.points.TURN", turn)
        monkeypatch.setattr("minimax_match.kernels.points.MOST", most)
        calls, reach = [0], PointProblem.reach
        monkeypatch.setattr(PointProblem, "reach", lambda self, *v, **k: calls.__setitem__(0, calls[0] + 1) or reach(self, *v, **k))
        assert ex.order_init(PointProblem(*data)).matches() == ex.order_init(from_points(*data)).matches()
        assert turn != 256 or calls[0] < 500  # was at least one for each customer
        monkeypatch.undo()
