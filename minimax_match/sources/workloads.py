"""Instances on the given tables: the experiments' data, re-expressed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from minimax_match.functions import geometry as geo
from minimax_match.model import Instance


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def segments(spark: SparkSession, sf_dir: str) -> Instance:
    """Market segments and regions of weight one; a pair costs the cents that customers of the segment have or owe in the region."""
    customer, nation = read(spark, sf_dir, "customer"), read(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    zero, one = (F.lit(k).cast("bigint") for k in (0, 1))
    named = customer.select(F.col("c_mktsegment").alias("name")).where("name IS NOT NULL").distinct()
    named = named.select("name", F.row_number().over(Window.orderBy("name")).cast("bigint").alias("o_id"))  # a few names
    held = customer.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).groupBy(F.col("c_mktsegment").alias("of"), "n_regionkey")
    held = held.agg(F.sum(F.round(F.abs("c_acctbal") * 100).cast("bigint")).alias("cents"))
    region = read(spark, sf_dir, "region").select(F.col("r_regionkey").cast("bigint").alias("p_id"))
    pairs = named.crossJoin(region).join(held, (F.col("name") == F.col("of")) & (F.col("p_id") == F.col("n_regionkey")), "left")
    costs = pairs.select(zero.alias("grp"), "o_id", "p_id", F.coalesce("cents", zero).alias("cost"))
    return Instance(named.select("o_id", one.alias("w"), zero.alias("grp")), region.select("p_id", one.alias("w"), zero.alias("grp")), costs)


def scaled(providers: DataFrame, customers: DataFrame, twice_k: int) -> DataFrame:
    """Capacities for the weight ratio twice_k / 2 in each group, rounded up; groups of both sides only."""
    need = customers.groupBy("grp").agg(F.sum("w").alias("need"))
    base = providers.groupBy(F.col("grp").alias("g")).agg(F.sum("w").alias("base"))
    totals = need.join(base, F.col("grp") == F.col("g")).select("g", "need", "base")
    return providers.join(totals, F.col("grp") == F.col("g")).select(
        "p_id", "x", F.expr(f"(w * need * {int(twice_k)}L + 2L * base - 1L) div (2L * base)").alias("w"), "grp"
    )


def with_group_of(side: DataFrame, other: DataFrame) -> DataFrame:
    return side.join(other.select("grp").distinct(), "grp", "left_semi").select(*side.columns)


def keyed_customers(df: DataFrame, key, dim: int = 2, grp=None) -> DataFrame:
    return df.select(
        key.cast("bigint").alias("o_id"), geo.customer_point(key, dim).alias("x"), geo.demand(key).alias("w"),
        (F.lit(0) if grp is None else grp).cast("bigint").alias("grp"),
    )


def keyed_providers(df: DataFrame, key, dim: int = 2, grp=None) -> DataFrame:
    return df.select(
        key.cast("bigint").alias("p_id"), geo.provider_point(key, dim).alias("x"), geo.base_capacity(key).alias("w"),
        (F.lit(0) if grp is None else grp).cast("bigint").alias("grp"),
    )


def default(spark, sf_dir, *, twice_k: int = 4, dim: int = 2, customers: str = "c_custkey >= 0", suppliers: str = "s_suppkey >= 0") -> Instance:
    """Customers and suppliers; the conditions choose by key."""
    o = keyed_customers(read(spark, sf_dir, "customer").where(customers), F.col("c_custkey"), dim)
    p = keyed_providers(read(spark, sf_dir, "supplier").where(suppliers), F.col("s_suppkey"), dim)
    return Instance(o, scaled(p, o, twice_k), None, dim)


def by_nation(spark, sf_dir, *, twice_k: int = 2, dim: int = 2, unit: bool = False) -> Instance:
    """One instance for each nation that has suppliers."""
    o = keyed_customers(read(spark, sf_dir, "customer"), F.col("c_custkey"), dim, F.col("c_nationkey"))
    p = keyed_providers(read(spark, sf_dir, "supplier"), F.col("s_suppkey"), dim, F.col("s_nationkey"))
    o, p = with_group_of(o, p), with_group_of(p, o)
    return Instance(o, scaled(p, o, twice_k), None, dim)


def parts(spark, sf_dir, *, n: int, ratio: int = 10, twice_k: int = 4, dim: int = 2, source: str = "customer") -> Instance:
    """n customers (or orders) and n / ratio parts: sweeps of cardinality and of the size ratio."""
    key = {"customer": "c_custkey", "orders": "o_orderkey"}[source]
    o = keyed_customers(read(spark, sf_dir, source).where(F.col(key) < n), F.col(key), dim)
    p = keyed_providers(read(spark, sf_dir, "part").where(F.col("p_partkey") < max(1, n // ratio)), F.col("p_partkey"), dim)
    return Instance(o, scaled(p, o, twice_k), None, dim)


def against_parts(spark, sf_dir, table: str, *, twice_k: int = 4) -> Instance:
    """All customers, or all orders, against all parts: two cardinalities."""
    key = {"customer": "c_custkey", "orders": "o_orderkey"}[table]
    o = keyed_customers(read(spark, sf_dir, table), F.col(key))
    return Instance(o, scaled(keyed_providers(read(spark, sf_dir, "part"), F.col("p_partkey")), o, twice_k))


def sites(spark, sf_dir, *, ratio: int, twice_k: int = 4) -> Instance:
    """Customers of each nation and one site for ratio of them, made of all parts: the sweep of the size ratio.

    A site is the parts of a nation that share a number; the least key places it, their capacities add up.
    """
    o = keyed_customers(read(spark, sf_dir, "customer"), F.col("c_custkey"), 2, F.col("c_nationkey"))
    wanted = o.groupBy(F.col("grp").alias("g")).agg(F.greatest(F.lit(1), F.expr(f"count(1) div {int(ratio)}")).alias("m"))
    key = F.col("p_partkey")
    dealt = read(spark, sf_dir, "part").select(F.pmod(key, F.lit(25)).cast("bigint").alias("grp"), key.cast("bigint").alias("key"), geo.base_capacity(key).alias("w"))
    dealt = dealt.join(wanted, F.col("grp") == F.col("g")).groupBy("grp", F.expr("(key div 25) % m").alias("site"))
    p = dealt.agg(F.min("key").alias("p_id"), F.sum("w").alias("w"))
    p = p.select("p_id", geo.provider_point(F.col("p_id"), 2).alias("x"), "w", "grp")
    o = with_group_of(o, p)
    return Instance(o, scaled(p, o, twice_k))


def line_items(spark, sf_dir, *, share: float = 1.0, providers: int | None = None, twice_k: int = 4) -> Instance:
    """The largest demand side: line items against parts."""
    key = F.col("l_orderkey") * 7 + F.col("l_linenumber")
    lines = read(spark, sf_dir, "lineitem").where(F.pmod(F.col("l_orderkey"), F.lit(1000)) < int(1000 * share))
    o = keyed_customers(lines, key)
    part = read(spark, sf_dir, "part")
    p = keyed_providers(part if providers is None else part.where(F.col("p_partkey") < providers), F.col("p_partkey"))
    return Instance(o, scaled(p, o, twice_k))


def regions(spark, sf_dir, *, spread: int = 60_000, unit: bool = False) -> Instance:
    """Five clustered regions: customers around their nations, parts dealt to regions, heavy demands."""
    customers = read(spark, sf_dir, "customer")
    nation = read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_regionkey")
    key = F.col("c_custkey")
    o = customers.join(nation, "c_nationkey").select(
        key.alias("o_id"), geo.clustered(geo.customer_point(key), F.col("c_nationkey"), spread).alias("x"),
        (F.lit(1) if unit else F.lit(400) + geo.mix(key, *geo.DEMAND_MIX) % 301).cast("bigint").alias("w"), F.col("n_regionkey").cast("bigint").alias("grp"),
    )
    part = read(spark, sf_dir, "part")
    key = F.col("p_partkey")
    region = F.pmod(key, F.lit(5))
    p = part.select(
        key.alias("p_id"), geo.clustered(geo.provider_point(key), region * 5 + F.floor(key / 5).cast("bigint") % 5, spread).alias("x"),
        (F.lit(20) if unit else F.lit(5500) + geo.mix(key, *geo.CAPACITY_MIX) % 4501).cast("bigint").alias("w"), region.cast("bigint").alias("grp"),
    )
    return Instance(o, p)


def unit(spark, sf_dir, *, n: int | None = None) -> Instance:
    """Customers and parts of weight one: all, or equally many of both with keys below n."""
    customer, part = read(spark, sf_dir, "customer"), read(spark, sf_dir, "part")
    if n is not None:
        customer, part = customer.where(F.col("c_custkey") < n), part.where(F.col("p_partkey") < n)
    o = keyed_customers(customer, F.col("c_custkey")).withColumn("w", F.lit(1).cast("bigint"))
    p = keyed_providers(part, F.col("p_partkey")).withColumn("w", F.lit(1).cast("bigint"))
    return Instance(o, p)


def profiles(spark, sf_dir, *, dim: int = 2, capacity: int = 12) -> Instance:
    """Profile matching: every eleventh vector is an item that serves others."""
    vectors = read(spark, sf_dir, "embeddings")
    side = vectors.select(F.col("vec_id").cast("bigint").alias("id"), geo.embedding_point(F.col("embedding"), dim).alias("x"))
    o = side.where("id % 11 <> 0").select(F.col("id").alias("o_id"), "x", F.lit(1).cast("bigint").alias("w"), F.lit(0).cast("bigint").alias("grp"))
    p = side.where("id % 11 = 0").select(F.col("id").alias("p_id"), "x", F.lit(capacity).cast("bigint").alias("w"), F.lit(0).cast("bigint").alias("grp"))
    return Instance(o, p, None, dim)


def natural(spark, sf_dir) -> Instance:
    """Demand: orders of a customer; capacity: a quarter of a supplier's line items, plus one."""
    o = keyed_customers(read(spark, sf_dir, "customer"), F.col("c_custkey"))
    orders = read(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    o = o.join(orders, F.col("o_id") == F.col("k")).select("o_id", "x", F.col("n").alias("w"), "grp")
    p = keyed_providers(read(spark, sf_dir, "supplier"), F.col("s_suppkey"))
    lines = read(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    return Instance(o, p.join(lines, F.col("p_id") == F.col("k")).select("p_id", "x", F.expr("n div 4 + 1").alias("w"), "grp"))


def lead_times(spark, sf_dir) -> DataFrame:
    """A sparse cost relation without a metric: least days between order and shipment of a customer and a supplier."""
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate")
    days = F.abs(F.datediff(F.col("l_shipdate"), F.col("o_orderdate"))).cast("bigint")
    return (
        orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("o_id"), F.col("l_suppkey").alias("p_id"))
        .agg(F.min(days).alias("cost")).select(F.lit(0).cast("bigint").alias("grp"), "o_id", "p_id", "cost")
    )


def lead_time(spark, sf_dir, *, suppliers: int | None = None, twice_k: int = 4) -> Instance:
    """Customers with orders and all suppliers (or those with keys below suppliers), by lead time."""
    costs = lead_times(spark, sf_dir)
    costs = costs if suppliers is None else costs.where(F.col("p_id") < suppliers)
    o = keyed_customers(read(spark, sf_dir, "customer"), F.col("c_custkey"))
    o = o.join(costs.select("o_id").distinct(), "o_id", "left_semi").select(*o.columns)
    supplier = read(spark, sf_dir, "supplier")
    p = keyed_providers(supplier if suppliers is None else supplier.where(F.col("s_suppkey") < suppliers), F.col("s_suppkey"))
    return Instance(o, scaled(p, o, twice_k), costs)


def relation(inst: Instance, cost) -> DataFrame:
    """All pairs of each group with cost(x, y, dim); for providers that are few beside customers."""
    p = inst.providers.select(F.col("p_id"), F.col("x").alias("y"), F.col("grp").alias("g"))
    pairs = inst.customers.join(p, F.col("grp") == F.col("g"))
    return pairs.select("grp", "o_id", "p_id", cost(F.col("x"), F.col("y"), inst.dim).alias("cost"))


def driving_proxy(x, y, dim):
    """Street distance with a detour that depends on the direction, so it is no metric."""
    return geo.l1(x, y, dim) * F.when(x[0] <= y[0], 10).otherwise(13) + F.abs(x[0] + y[0]) % 1000


def document_placement(spark, sf_dir) -> Instance:
    """Documents (demand by length) placed in ten stores; cost from length and language."""
    docs = read(spark, sf_dir, "documents")
    length = F.coalesce(F.col("n_chars"), F.lit(0)).cast("bigint")
    language = F.length(F.coalesce("lang", F.lit(""))) + F.ascii(F.coalesce("lang", F.lit("")))
    o = docs.select(
        F.col("doc_id").alias("o_id"), F.array(F.floor(F.log2(length + 1) * 1000).cast("bigint"), (language * 10).cast("bigint")).alias("x"),
        F.expr("coalesce(n_chars, 0) div 1000 + 1").cast("bigint").alias("w"), F.lit(0).cast("bigint").alias("grp"),
    )
    ids = spark.range(10).select(F.col("id").alias("p_id"))
    p = ids.select("p_id", F.array(F.col("p_id") * 1500, F.pmod(F.col("p_id") * 37, F.lit(200)) + 950).alias("x"), (F.lit(100) + F.col("p_id")).alias("w"), F.lit(0).cast("bigint").alias("grp"))
    return Instance(o, scaled(p, o, 3))
