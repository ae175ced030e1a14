"""Least totals by paths over providers only, against searches over customers and providers."""

import time

import numpy as np
import pytest

from minimax_match.kernels import sums
from minimax_match.kernels.exchange import Infeasible
from minimax_match.kernels.points import PointProblem
from minimax_match.kernels.problem import from_edges
from minimax_match.operators import local
from minimax_match.sources import workloads as wl


def tight(seed: int, n: int, m: int, wide: int, slack: int = 0):
    rng = np.random.default_rng(seed)
    need = rng.integers(1, 9, n)
    return PointProblem(need, rng.multinomial(need.sum(), np.full(m, 1 / m)) + slack, rng.integers(0, wide, (n, 2)), rng.integers(0, wide, (m, 2)))


def spent(a) -> int:
    return sum(w * int(sums.thousandths(np.array([c]))[0]) for _, _, w, c in a.matches())


@pytest.mark.parametrize("table", (0, sums.TABLE))
@pytest.mark.parametrize("seed", range(12))
def test_paths_over_providers_reach_the_least_total(seed, table, monkeypatch):
    monkeypatch.setattr(sums, "TABLE", table)
    problem = tight(seed, 1 + seed * 9, 1 + seed, (4, 60, 10**6)[seed % 3], seed % 2)
    stored = problem.restricted(None)
    best = sums.shortest_paths(stored, sums.thousandths(stored.cost))
    for a in (sums.few_providers(problem), sums.few_providers(stored, sums.thousandths(stored.cost))):
        assert spent(a) == spent(best) and not any(a.lack) and (a.free >= 0).all()
        assert a.size == len(a.matches()) and all(c == problem.cost_of(o, p) for o, p, _, c in a.matches())


@pytest.mark.parametrize("seed", range(20))
def test_missing_pairs_stay_missing(seed):
    rng = np.random.default_rng(seed)
    o, p = np.nonzero(rng.random((30, 7)) < 0.4)
    need = rng.integers(1, 5, 30)
    sparse = from_edges(need, rng.multinomial(need.sum(), np.full(7, 1 / 7)) + seed // 2, o, p, rng.integers(0, 50, len(o)))
    price, answers = sparse.cost.astype(np.int64), []
    for solver in (sums.few_providers, sums.shortest_paths):
        try:
            answers.append(sums.total(solver(sparse, price)))
        except Infeasible as e:
            reached = np.unique(np.concatenate([sparse.provider[sparse.row(c)] for c in e.witness]))
            assert need[e.witness].sum() > sparse.room[reached].sum()
            answers.append(None)
    assert answers[0] == answers[1]


def test_prices_that_are_too_large_are_left_to_the_general_search():
    problem = tight(1, 20, 4, 1000).restricted(None)
    assert sums.few_providers(problem, np.full(len(problem.cost), 1 << 58)) is None
    assert sums.few_providers(problem, problem.cost.astype(object)) is None


def test_the_sum_start_of_a_nation_takes_seconds():
    problem, began = tight(2, 3600, 240, 10**6), time.perf_counter()
    local.run_kernel(problem, "exchange", {"init": "sum"})  # took minutes
    assert time.perf_counter() - began < 60


def test_groups_of_small_tables_go_to_several_tasks(spark, sf):
    raw = local.solve_groups(wl.by_nation(spark, sf), "exchange")
    raw.collect()
    assert "repartition" in raw._jdf.queryExecution().toString().lower()
    assert raw.rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism  # was one task for all nations
