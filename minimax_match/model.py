"""Instances: customers with demands, providers with capacities, validated and oriented.

customers: o_id, x (array of 1 to 5 integers), w, grp. providers: p_id, x, w, grp. A group is an instance of its
own; one-group instances carry grp 0. A cost relation (grp, o_id, p_id, cost) may replace the points; a missing
pair is forbidden. A relation of all pairs that follows from the points may be named instead (metric): its rows are made where
they are needed, and those that no optimum needs are never made.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class InvalidInstance(ValueError):
    pass


@dataclass(frozen=True)
class Instance:
    customers: DataFrame
    providers: DataFrame
    costs: DataFrame | None = None
    dim: int = 2
    swapped: bool = False
    metric: str | None = None


def _checked(side: DataFrame, key: str, what: str) -> DataFrame:
    kind = side.schema["w"].dataType.simpleString()
    if not (kind in ("tinyint", "smallint", "int", "bigint") or (kind.startswith("decimal") and kind.endswith(",0)"))):
        raise InvalidInstance(f"{what}: weights must be whole numbers, not {kind}")
    if "grp" not in side.columns:
        side = side.withColumn("grp", F.lit(0))
    columns = [F.col(key).cast("bigint").alias(key), F.col("w").cast("bigint").alias("w"), F.col("grp").cast("bigint").alias("grp")]
    if "x" in side.columns:
        columns.insert(1, F.col("x").cast("array<bigint>").alias("x"))
    return side.select(*columns)


def validate(customers: DataFrame, providers: DataFrame, costs: DataFrame | None = None, dim: int = 2) -> Instance:
    """Cast to the contract and reject null or negative weights, null ids or coordinates, and repeated ids.

    Rows of weight zero are dropped. One aggregation a side; only counts reach the driver.
    """
    sides = []
    for side, key, what in ((customers, "o_id", "customers"), (providers, "p_id", "providers")):
        side = _checked(side, key, what)
        broken = F.col(key).isNull() | F.col("w").isNull() | (F.col("w") < 0) | F.col("grp").isNull()
        if "x" in side.columns:
            broken = broken | F.col("x").isNull() | (F.size("x") < dim) | F.exists("x", lambda v: v.isNull())
        elif costs is None:
            raise InvalidInstance(f"{what}: no points and no costs")
        bad = side.agg(F.count(F.when(broken, 1)).alias("bad")).first().bad
        if bad:
            raise InvalidInstance(f"{what}: {bad} rows with null or negative values")
        if not side.groupBy("grp", key).count().where("count > 1").isEmpty():
            raise InvalidInstance(f"{what}: repeated ids")
        sides.append(side.where("w > 0"))
    if costs is not None:
        if "grp" not in costs.columns:
            costs = costs.withColumn("grp", F.lit(0))
        costs = costs.select(F.col("grp").cast("bigint"), F.col("o_id").cast("bigint"), F.col("p_id").cast("bigint"), "cost").where("cost IS NOT NULL")
    return Instance(*sides, costs, dim)


def merged(inst: Instance) -> Instance:
    """Points of a side that coincide as one, by the least id, with the sum of their weights.

    Demands may be split, so every assignment of the merged points is one of the points themselves with the same costs, and back.
    """

    def side(rows: DataFrame, key: str) -> DataFrame:
        axes = [F.col("x")[i].alias(f"x{i}") for i in range(inst.dim)]
        flat = rows.select("grp", key, "w", *axes).groupBy("grp", *[f"x{i}" for i in range(inst.dim)]).agg(F.min(key).alias(key), F.sum("w").alias("w"))
        return flat.select(key, F.array(*[f"x{i}" for i in range(inst.dim)]).alias("x"), "w", "grp")

    if inst.costs is not None:
        raise InvalidInstance("points are merged, relations aren't")
    return replace(inst, customers=side(inst.customers, "o_id"), providers=side(inst.providers, "p_id"))


def weight_totals(inst: Instance) -> DataFrame:
    """(grp, w_o, w_p): total demand and capacity of each group that has either."""
    o = inst.customers.groupBy("grp").agg(F.sum("w").alias("w_o"))
    p = inst.providers.groupBy("grp").agg(F.sum("w").alias("w_p"))
    return o.join(p, "grp", "full").select("grp", F.coalesce("w_o", F.lit(0)).alias("w_o"), F.coalesce("w_p", F.lit(0)).alias("w_p"))


def orient(inst: Instance) -> Instance:
    """Exchange the roles where total capacity doesn't cover total demand (all groups must agree)."""
    totals = weight_totals(inst).agg(
        F.count(F.when(F.col("w_p") < F.col("w_o"), 1)).alias("short"), F.count(F.when(F.col("w_p") > F.col("w_o"), 1)).alias("long")
    ).first()
    if not totals.short:
        return inst
    if totals.long:
        raise InvalidInstance("some groups lack capacity and others demand: orient them one by one")
    return replace(
        inst,
        customers=inst.providers.withColumnRenamed("p_id", "o_id"),
        providers=inst.customers.withColumnRenamed("o_id", "p_id"),
        costs=None if inst.costs is None else inst.costs.select("grp", F.col("p_id").alias("o_id"), F.col("o_id").alias("p_id"), "cost"),
        swapped=not inst.swapped,
    )


def swap_back(assignment: DataFrame, inst: Instance) -> DataFrame:
    if not inst.swapped:
        return assignment
    return assignment.select(*[F.col({"o_id": "p_id", "p_id": "o_id"}.get(c, c)).alias(c) for c in assignment.columns])
