"""Instances of whole vectors: cosine costs by blocks of both sides, and only the pairs that an optimum can need are kept."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.model import Instance
from minimax_match.operators import local
from minimax_match.plans.tables import materialise

#: Vectors of a side in a block, about; products of so many rows of it are held at once.
BLOCK, ROWS = 8192, 512
#: Costs are millionths, so that no pair of unit vectors costs more.
SCALE = 1_000_000
WIDEST = 2 * SCALE
#: The first limit is above the nearest-provider bound by this share of what is left up to WIDEST; the step doubles each time.
STEP = 1 / 128
#: What a product by matrices may differ from one in the order of the axes.
SLACK = 1e-9


def unit_vectors(vectors: DataFrame, key: str, embedding: str) -> DataFrame:
    """(key, e): vectors of length one."""
    v = vectors.select(key, F.transform(embedding, lambda x: x.cast("double")).alias("e"))
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda acc, x: acc + x * x))
    return v.withColumn("e", F.transform("e", lambda x: x / norm))


def costs_of(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """1 - a * b of each row in whole millionths, halves away from zero; products are summed in the order of the axes."""
    dot = np.zeros(len(a))
    for k in range(a.shape[1]):
        dot += a[:, k] * b[:, k]
    cost = (1 - dot) * SCALE
    whole = np.floor(cost)
    return (whole + (cost - whole >= 0.5)).astype(np.int64)


def products(left: pd.DataFrame, right: pd.DataFrame) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(first row, vectors from it, vectors of right, products of both) by slices of left."""
    if len(left) and len(right):
        a, b = np.stack(left["e"].to_numpy()), np.stack(right["e"].to_numpy())
        for lo in range(0, len(a), ROWS):
            yield lo, a[lo : lo + ROWS], b, a[lo : lo + ROWS] @ b.T


def by_blocks(o: DataFrame, p: DataFrame, run, schema: str) -> DataFrame:
    """run(block of o, block of p) over all pairs of blocks; o and p are (id, e)."""
    many = [max(1, -(-side.count() // BLOCK)) for side in (o, p)]
    block = lambda key, k: F.pmod(F.xxhash64(key), F.lit(k))
    every = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    left = o.where("e IS NOT NULL").select("o_id", "e", block("o_id", many[0]).cast("int").alias("i"), every(many[1]).alias("j"))
    right = p.where("e IS NOT NULL").select("p_id", "e", every(many[0]).alias("i"), block("p_id", many[1]).cast("int").alias("j"))
    return left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(run, schema)


def nearest(o: DataFrame, p: DataFrame) -> DataFrame:
    """(o_id, near): the cost of each customer's nearest provider, but for SLACK."""

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        best = [np.rint((1 - dot.max(axis=1)) * SCALE) for *_, dot in products(left, right)]
        return pd.DataFrame({"o_id": left["o_id"] if best else [], "near": np.concatenate(best).astype(np.int64) if best else []})

    return by_blocks(o, p, run, "o_id bigint, near bigint").groupBy("o_id").agg(F.min("near").alias("near"))


def pairs_within(o: DataFrame, p: DataFrame, limit: int) -> DataFrame:
    """(grp, o_id, p_id, cost) of all pairs that cost at most limit."""
    least = 1 - (limit + 0.5) / SCALE - SLACK

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        ids_o, ids_p, parts = left["o_id"].to_numpy(), right["p_id"].to_numpy(), []
        for lo, a, b, dot in products(left, right):
            i, j = np.nonzero(dot >= least)
            for at in range(0, len(i), 1 << 17):
                x, y = i[at : at + (1 << 17)], j[at : at + (1 << 17)]
                cost = costs_of(a[x], b[y])
                keep = cost <= limit
                parts.append((ids_o[lo + x[keep]], ids_p[y[keep]], cost[keep]))
        found = [np.concatenate(v) for v in zip(*parts)] if parts else [[], [], []]
        return pd.DataFrame({"grp": 0, "o_id": found[0], "p_id": found[1], "cost": found[2]})

    return by_blocks(o, p, run, "grp bigint, o_id bigint, p_id bigint, cost bigint")


def exchange(inst: Instance, o: DataFrame, p: DataFrame) -> DataFrame:
    """Optimal assignment of an instance of one group by the cosine costs of vectors o (o_id, e) and p (p_id, e).

    Pairs are made up to a limit; if they hold no full assignment, the limit rises, at last to all pairs. Longer pairs than those of some
    full assignment are in no optimum.
    """
    o, p = materialise(o, "vectors"), materialise(p, "vectors")
    bound = nearest(o, p).agg(F.max("near").alias("b")).first().b
    limit, step = WIDEST if bound is None else bound, STEP
    while True:
        limit = min(WIDEST, int(limit + max(1, (WIDEST - limit) * step)))
        costs = materialise(pairs_within(o, p, limit), "vectors-pairs")
        raw = materialise(local.solve_groups(replace(inst, costs=costs), "exchange"), "vectors-solved")
        found, stats = local.split(raw)
        if limit == WIDEST or stats.where(F.get_json_object("stats", "$.infeasible").isNotNull()).isEmpty():
            return found
        step *= 2
