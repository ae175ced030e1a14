"""Portable synthetic geometry and distances as column expressions; every value is an exact integer."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 1_000_003
#: Fixed multipliers (a, b, c) by dimension 1..5 for customer and provider coordinates, and for weights.
CUSTOMER_MIX = ((387911, 700001, 17), (611953, 104729, 29), (15485, 863, 71), (32452, 843, 113), (49979, 687, 197))
PROVIDER_MIX = ((982451, 653, 31), (573259, 391, 57), (735632, 797, 91), (217645, 199, 131), (413158, 511, 173))
DEMAND_MIX = (271828, 182845, 904523)
CAPACITY_MIX = (314159, 265358, 979323)


def mix(key: Column, a: int, b: int, c: int) -> Column:
    """A quadratic hash of an integer key into 0..PRIME-1; intermediates stay below 2**63."""
    k = F.pmod(key.cast("bigint"), F.lit(PRIME).cast("bigint"))
    return ((k * k) % PRIME * F.lit(a).cast("bigint") + k * F.lit(b).cast("bigint") + F.lit(c).cast("bigint")) % PRIME


def customer_point(key: Column, dim: int = 2) -> Column:
    return F.array(*[mix(key, *m) for m in CUSTOMER_MIX[:dim]])


def provider_point(key: Column, dim: int = 2) -> Column:
    return F.array(*[mix(key, *m) for m in PROVIDER_MIX[:dim]])


def clustered(point: Column, centre: Column, spread: int, dim: int = 2) -> Column:
    """point folded to within spread of the centre that a cluster key gives."""
    centres = [mix(centre, *m) for m in PROVIDER_MIX[:dim]]
    return F.array(*[centres[i] + point[i] % F.lit(2 * spread).cast("bigint") - F.lit(spread).cast("bigint") for i in range(dim)])


def demand(key: Column) -> Column:
    """Weights 1..9."""
    return F.lit(1).cast("bigint") + mix(key, *DEMAND_MIX) % 9


def base_capacity(key: Column) -> Column:
    """Weights 80..119, to be scaled to a ratio of the total demand."""
    return F.lit(80).cast("bigint") + mix(key, *CAPACITY_MIX) % 40


def embedding_point(embedding: Column, dim: int) -> Column:
    return F.array(*[F.floor(F.element_at(embedding, i + 1).cast("double") * 1000).cast("bigint") for i in range(dim)])


def dist2(x: Column, y: Column, dim: int) -> Column:
    """Squared Euclidean distance, unrolled so that it stays inside generated code."""
    total = None
    for i in range(dim):
        diff = x[i] - y[i]
        total = diff * diff if total is None else total + diff * diff
    return total


def l1(x: Column, y: Column, dim: int) -> Column:
    return sum((F.abs(x[i] - y[i]) for i in range(1, dim)), F.abs(x[0] - y[0]))


def linf(x: Column, y: Column, dim: int) -> Column:
    sides = [F.abs(x[i] - y[i]) for i in range(dim)]
    return F.greatest(*sides) if dim > 1 else sides[0]


def distance(d2: Column) -> Column:
    return F.sqrt(d2.cast("double"))
