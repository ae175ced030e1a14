"""Waves: many matches served at once, against bisection with a flow test."""

import numpy as np
import pytest

from minimax_match.kernels import exchange as ex
from minimax_match.kernels import waves
from minimax_match.kernels.points import PointProblem
from minimax_match.kernels.problem import completed, from_edges
from minimax_match.kernels.threshold import threshold


def tight(seed: int, n: int, m: int, wide: int):
    rng = np.random.default_rng(seed)
    need = rng.integers(1, 9, n)
    return PointProblem(need, rng.multinomial(need.sum(), np.full(m, 1 / m)), rng.integers(0, wide, (n, 2)), rng.integers(0, wide, (m, 2)))


@pytest.mark.parametrize("seed", range(30))
def test_waves_reach_the_optimum_from_any_start(seed):
    problem = tight(seed, 1 + seed * 7, 1 + seed, (5, 60, 10**6)[seed % 3])
    best, _ = threshold(problem.restricted(None), variant="cutjump")
    for init in ("fair", "order"):
        a = ex.start_of(problem, init)
        a.restart(waves.shortened(problem, a.matches()))
        assert a.longest()[0] == best and not any(a.lack) and (a.free >= 0).all()


def test_waves_of_a_relation_with_missing_pairs():
    rng = np.random.default_rng(2)
    o, p = np.nonzero(rng.random((60, 12)) < 0.5)
    sparse = from_edges(rng.integers(1, 5, 60), np.full(12, 20), o, p, rng.random(len(o)))
    whole, absent = completed(sparse)
    found = waves.shortened(whole, ex.fair_init(whole).matches())
    assert max(c for *_, c in found) == threshold(sparse)[0] < absent


def test_nothing_is_left_to_single_exchanges():
    problem = tight(3, 2000, 120, 10**6)
    a = ex.start_of(problem, "fair")
    ex.exchange_many(a, ex.Searcher(a))
    assert ex.certified(a)[0] and problem.counters["waves"] > 0


def test_a_match_of_many_chains_counts_as_many():
    """Few stores, many documents: 64 whole matches would take thousands of chains before the rest is broken at once."""
    rng = np.random.default_rng(4)
    need = np.r_[np.full(30, 200), np.ones(3000, int)]
    room = np.full(6, -(-need.sum() // 6))
    problem = PointProblem(need, room, rng.integers(0, 10**4, (3030, 2)), rng.integers(0, 10**4, (6, 2)))
    a = ex.chain_exchange(problem, "order")
    assert problem.counters["waves"] > 0 and problem.counters["chains"] < 1000
    assert a.longest()[0] == threshold(problem.restricted(None), variant="cutjump")[0]


def test_too_many_pairs_are_not_stored(monkeypatch):
    monkeypatch.setattr(waves, "STORED", 100)
    problem = tight(5, 400, 40, 10**6)
    assert waves.Pairs.within(problem, 10**12) is None
    assert ex.chain_exchange(problem, "fair").longest()[0] == threshold(problem.restricted(None), variant="cutjump")[0]


def test_nearest_bound_looks_few_customers_up():
    rng = np.random.default_rng(6)
    problem = PointProblem(np.ones(3000, int), np.full(300, 20), rng.integers(0, 10**6, (3000, 2)), rng.integers(0, 10**6, (300, 2)))
    found = waves.nearest_bound(problem, ex.start_of(problem, "fair").matches())
    assert found == problem.table().min(axis=1).max() and problem.counters["range_calls"] < 600


def test_in_a_dense_range_few_long_matches_go_one_by_one(monkeypatch):
    """Far clusters, where nearly all pairs are within the optimum: no search over all of them is made."""
    monkeypatch.setattr(waves, "STORED", 1000)
    rng = np.random.default_rng(7)
    x = np.r_[rng.integers(0, 1000, (400, 2)), rng.integers(50_000, 51_000, (400, 2))]
    problem = PointProblem(np.full(800, 50), np.full(200, 400), x, rng.integers(0, 1000, (200, 2)))
    best, _ = threshold(problem.restricted(None), variant="cutjump")
    a = ex.start_of(problem, "fair")
    monkeypatch.setattr(ex, "FEW", len(a.matches()))
    ex.exchange_many(a, ex.Searcher(a))
    assert not problem.counters.get("targets") and ex.chain_exchange(problem, start=a).longest()[0] == best
