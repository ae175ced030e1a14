"""Arrays of matches for groups of very many points, against tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from minimax_match import queries as q
from minimax_match import solver
from minimax_match.kernels import bulk, waves
from minimax_match.kernels import exchange as ex
from minimax_match.kernels.points import PointProblem
from minimax_match.model import Instance, merged
from minimax_match.operators import frames, local
from minimax_match.sources import workloads as wl


def some(seed: int, n: int, m: int, wide: int, slack: int = 0):
    rng = np.random.default_rng(seed)
    need = rng.integers(1, 9, n)
    return PointProblem(need, rng.multinomial(need.sum(), np.full(m, 1 / m)) + slack, rng.integers(0, wide, (n, 2)), rng.integers(0, wide, (m, 2)))


def by_place(a) -> list[tuple]:
    return sorted((o, p, int(w), int(c)) for o, p, w, c in a.matches())


@pytest.mark.parametrize("seed", range(12))
def test_rings_serve_what_the_fair_start_does(seed, monkeypatch):
    monkeypatch.setattr(bulk, "SINGLY", 7)
    monkeypatch.setattr(bulk, "ROWS", 50)
    problem = some(seed, 1 + seed * 40, 1 + seed * 5, (5, 60, 10**6)[seed % 3], seed % 2)
    found, short = bulk.fair_start(problem)
    assert not len(short) and by_place(bulk.Held(problem, found)) == by_place(ex.fair_init(problem))


@pytest.mark.parametrize("stored", (0, waves.STORED))
@pytest.mark.parametrize("seed", range(9))
def test_the_exchange_of_arrays_ends_where_that_of_tables_does(seed, stored, monkeypatch):
    monkeypatch.setattr(waves, "STORED", stored)
    problem = some(seed, 300, 40, (5, 60, 10**6)[seed % 3])
    best = ex.chain_exchange(some(seed, 300, 40, (5, 60, 10**6)[seed % 3])).longest()[0]
    a = bulk.exchange(problem)
    o, p, w, cost = a.arrays()
    assert a.longest()[0] == cost.max() == best and (problem.costs(o, p) == cost).all()
    assert (np.bincount(o, w, problem.n) == problem.need).all() and (np.bincount(p, w, problem.m) <= problem.room).all()
    assert ex.find_cycle(a, range(problem.n)) is None and len(o) == a.size < problem.n + problem.m
    assert not problem.witness or np.greater(*ex.hall_witness(problem, problem.witness, best))


def test_only_what_changes_gets_tables():
    problem = some(1, 3000, 900, 10**6, slack=20)
    a = bulk.exchange(problem, acyclic=False)
    assert 0 < len(a.by_customer.made) < 600 and problem.counters["chains"] + problem.counters.get("waves", 0) > 0


def test_large_groups_come_back_as_rows(monkeypatch):
    monkeypatch.setattr(bulk, "LARGE", 1)
    make = lambda: PointProblem([2, 3], [4, 4], [[0, 0], [9, 9]], [[1, 1], [8, 8]])
    rows = local._solved(5, np.array([10, 20]), np.array([7, 8]), make, "exchange", {})
    assert rows[["grp", "o_id", "p_id", "w", "exact"]].iloc[:2].values.tolist() == [[5, 10, 7, 2, 2], [5, 20, 8, 3, 2]]
    assert rows["stats"].isna().tolist() == [True, True, False] and rows["o_id"].isna().tolist() == [False, False, True]


def test_orders_at_one_place_are_one(spark, sf, monkeypatch):
    """Places repeat after a million keys, so however many orders there are, a task gets a bounded number of customers."""
    inst = wl.against_parts(spark, sf, "orders")
    twice = inst.customers.union(inst.customers.withColumn("o_id", F.col("o_id") + 1_000_003))
    one = merged(Instance(twice, inst.providers.withColumn("w", F.col("w") * 2)))
    assert one.customers.count() == inst.customers.count() and one.customers.agg(F.sum("w")).first() == twice.agg(F.sum("w")).first()
    seen = []
    monkeypatch.setattr(wl, "against_parts", lambda *_: Instance(twice, inst.providers.withColumn("w", F.col("w") * 2)))
    monkeypatch.setattr(q, "mmd_of", lambda inst, *a, **b: seen.append(inst))
    q.QUERIES["cardinality_orders_fair"](spark, sf)
    assert seen[0].customers.count() == inst.customers.count()
    monkeypatch.undo()
    assert q.mmd_of(one, "exchange").collect() == q.QUERIES["cardinality_orders_fair"](spark, sf).collect()


def test_small_groups_are_exchanged_in_tasks_and_large_ones_on_frames(spark, sf, monkeypatch):
    inst = wl.by_nation(spark, sf, twice_k=4)
    best = {r.grp: r.mmd for r in q.mmd_of(inst, "exchange").collect()}
    whole, seen = frames.bulk_exchange, []
    monkeypatch.setattr(frames, "bulk_exchange", lambda part, init: seen.append({r.grp for r in part.customers.select("grp").distinct().collect()}) or whole(part, init))
    assert {r.grp: r.mmd for r in q.QUERIES["bulk_exchange_by_nation"](spark, sf).collect()} == best and not seen
    sizes = {r.grp: r["count"] for r in inst.customers.select("grp").unionByName(inst.providers.select("grp")).groupBy("grp").count().collect()}
    most = max(sizes.values())
    monkeypatch.setattr(solver, "LOCAL_POINTS", most - 1)
    found = solver.bulk_exchange(inst)
    assert {r.grp: r.mmd for r in q.quality.mmd(found).collect()} == best and seen == [{g for g, n in sizes.items() if n == most}]


def test_a_group_without_providers_has_no_assignment():
    none = np.zeros((0, 2), int)
    with pytest.raises(ex.Infeasible):
        bulk.exchange(PointProblem([1], [], [[0, 0]], none))
    assert bulk.exchange(PointProblem([], [3], none, [[0, 0]])).longest() is None


def test_documents_at_one_place_are_placed_as_one(spark, sf):
    inst = wl.document_placement(spark, sf)
    found = [tuple(r) for r in q.QUERIES["document_placement"](spark, sf).collect()]
    assert found == [tuple(r) for r in q.mmd_of(inst, "exchange").collect()]
    plan = q.QUERIES["document_placement"](spark, sf)._jdf.queryExecution().toString()
    assert "min(o_id" in plan or "min('o_id" in plan  # every document was a customer of its own
