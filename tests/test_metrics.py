"""Relations that tasks make from points, against the stored relation of all pairs."""

from dataclasses import replace

import numpy as np
import pytest

from minimax_match import queries
from minimax_match.functions import geometry as geo
from minimax_match.kernels.points import DRIVING, L1, LINF, SQUARED, PointProblem
from minimax_match.kernels.problem import from_edges
from minimax_match.kernels.threshold import bounded, threshold
from minimax_match.operators import local, quality
from minimax_match.queries import _with_costs
from minimax_match.sources import workloads as wl


@pytest.mark.parametrize("metric", [SQUARED, L1, LINF])
@pytest.mark.parametrize("dim", [1, 2, 3])
def test_reach_and_bound_of_a_metric(metric, dim):
    rng = np.random.default_rng(dim)
    for wide in (4, 300, 10**6):
        x, y = rng.integers(0, wide, (90, dim)), rng.integers(0, wide, (40, dim))
        need = rng.integers(1, 6, 90)
        problem = PointProblem(need, np.full(40, -(-need.sum() // 40)), x, y, metric=metric)
        whole = metric.cost(np.repeat(x, 40, axis=0), np.tile(y, (90, 1))).reshape(90, 40)
        assert problem.widest() >= whole.max() and (problem.table() == whole).all()
        for limit in np.quantile(whole, [0, 0.02, 0.3, 1]).astype(int).tolist():
            at, p, cost = problem.reach(np.arange(90), limit)
            assert len(at) == (whole <= limit).sum() and (whole[at, p] == cost).all()
        o, p = np.divmod(np.arange(whole.size), 40)
        stored = from_edges(problem.need, problem.room, o, p, whole.ravel())
        best, _ = threshold(stored)
        assert threshold(bounded(problem))[0] == best


@pytest.mark.parametrize("name, cost, method", [("squared", geo.dist2, "exchange"), ("l1", geo.l1, "exchange"), ("linf", geo.linf, "threshold")])
def test_made_relations_give_what_the_stored_ones_give(spark, sf, name, cost, method):
    inst = wl.by_nation(spark, sf)
    answers = []
    for given in (replace(inst, metric=name), _with_costs(inst, cost)):
        raw = local.solve_groups(given, method)
        plan = raw._jdf.queryExecution().toString()
        answers.append(({tuple(r) for r in quality.mmd(local.split(raw)[0]).collect()}, "p_w" in plan))
    assert answers[0] == (answers[1][0], False) and answers[1][1]  # no row of the relation is shuffled


def test_few_flow_tests_are_left_by_the_bound():
    rng = np.random.default_rng(9)
    need = rng.integers(1, 9, 500)
    inst = need, rng.multinomial(need.sum(), np.full(40, 1 / 40)), rng.integers(0, 10**6, (500, 2)), rng.integers(0, 10**6, (40, 2))
    best, stored = threshold(PointProblem(*inst, metric=LINF).restricted(None), variant="cutjump")[0], bounded(PointProblem(*inst, metric=LINF))
    assert stored.proven < best <= stored.cost.max() and threshold(stored)[0] == best
    assert (np.unique(stored.cost) > stored.proven).sum() < 200


@pytest.mark.parametrize("wide", (4, 300, 10**6))
def test_reach_and_bound_of_driving_costs(wide):
    rng = np.random.default_rng(wide)
    x, y = rng.integers(0, wide, (90, 2)), rng.integers(0, wide, (40, 2))
    problem = PointProblem(np.ones(90, int), np.full(40, 3), x, y, metric=DRIVING)
    whole = DRIVING.cost(np.repeat(x, 40, axis=0), np.tile(y, (90, 1))).reshape(90, 40)
    assert problem.widest() >= whole.max()
    for limit in np.quantile(whole, [0, 0.02, 0.3, 1]).astype(int).tolist():
        at, p, cost = problem.reach(np.arange(90), limit)
        assert len(at) == (whole <= limit).sum() and (whole[at, p] == cost).all()


def test_driving_costs_are_made_in_the_tasks(spark, sf):
    inst = wl.by_nation(spark, sf)
    answers = []
    for given in (replace(inst, metric="driving"), _with_costs(inst, wl.driving_proxy)):
        raw = local.solve_groups(given, "exchange", init="order", neighbours="list")
        answers.append({tuple(r) for r in quality.mmd(local.split(raw)[0]).collect()})
    plan = queries.QUERIES["noneuclid_driving"](spark, sf)._jdf.queryExecution().toString()
    assert answers[0] == answers[1] and "p_w" not in plan  # rows of the relation were joined and shuffled
