"""Cosine costs by blocks against all pairs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from minimax_match import queries as q
from minimax_match.model import Instance
from minimax_match.operators import local, vectors
from minimax_match.sources import workloads as wl


def all_pairs(o, p):
    dot = F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)
    pairs = o.select("o_id", F.col("e").alias("a")).crossJoin(p.select("p_id", F.col("e").alias("b")))
    return pairs.select(F.lit(0).cast("bigint").alias("grp"), "o_id", "p_id", F.round((1 - dot) * 1_000_000).cast("bigint").alias("cost"))


@pytest.fixture
def sides(spark, monkeypatch):
    monkeypatch.setattr(vectors, "BLOCK", 40)
    rng = np.random.default_rng(3)
    rows = rng.normal(size=(110, 8))
    rows[60:70] = rows[0]  # copies
    v = vectors.unit_vectors(spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(rows)], "vec_id bigint, embedding array<float>"), "vec_id", "embedding")
    v = v.localCheckpoint()
    return v.where("vec_id % 11 <> 0").withColumnRenamed("vec_id", "o_id"), v.where("vec_id % 11 = 0").withColumnRenamed("vec_id", "p_id")


def test_blocks_make_every_pair_within_a_limit_once(sides):
    every = all_pairs(*sides).collect()
    assert sorted(vectors.pairs_within(*sides, vectors.WIDEST).collect()) == sorted(every)
    assert sorted(vectors.pairs_within(*sides, 600_000).collect()) == sorted(r for r in every if r.cost <= 600_000)
    near = {r.o_id: r.near for r in vectors.nearest(*sides).collect()}
    assert near == {o: min(r.cost for r in every if r.o_id == o) for o in {r.o_id for r in every}}


@pytest.mark.parametrize("capacity", (10, 30))
def test_the_limit_rises_until_a_full_assignment_fits(spark, sides, capacity):
    one = lambda side, key, w: side.select(key, F.lit(w).cast("bigint").alias("w"), F.lit(0).cast("bigint").alias("grp"))
    inst = Instance(one(sides[0], "o_id", 1), one(sides[1], "p_id", capacity))
    found = vectors.exchange(inst, *sides)
    want = local.split(local.solve_groups(Instance(inst.customers, inst.providers, all_pairs(*sides)), "exchange"))[0]
    assert q.quality.mmd(found).collect() == q.quality.mmd(want).collect() and found.agg(F.sum("w")).first()[0] == 100


def test_without_enough_capacity_there_is_none(sides):
    one = lambda side, key: side.select(key, F.lit(1).cast("bigint").alias("w"), F.lit(0).cast("bigint").alias("grp"))
    assert vectors.exchange(Instance(one(sides[0], "o_id"), one(sides[1], "p_id")), *sides).isEmpty()


def test_the_query_keeps_few_pairs(spark, sf, monkeypatch):
    kept, solve = [], local.solve_groups
    monkeypatch.setattr(local, "solve_groups", lambda inst, *a, **b: kept.append(inst.costs.count()) or solve(inst, *a, **b))
    found = q.QUERIES["cosine_profiles"](spark, sf).collect()
    inst = wl.profiles(spark, sf)
    assert len(found) == 1 and 0 < kept[-1] < inst.customers.count() * inst.providers.count() // 2
