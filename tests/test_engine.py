import duckdb
import pytest
from pyspark.sql import functions as F

from minimax_match import queries as q
from minimax_match import solver, sqlapi
from minimax_match.model import Instance, InvalidInstance, validate
from minimax_match.operators import frames, local, neighbors, network, quality
from minimax_match.operators.planar import planar_unit_match
from minimax_match.plans.tables import materialise
from minimax_match.sources import io as sio
from minimax_match.sources import workloads as wl

CHEAP = [
    "exchange_fair_by_nation", "weight_ratio_3_halves", "dimension_4", "size_ratio_25", "extreme_nearest", "second_choices", "grouping_sets_demand", "nation_ranking", "threshold_incremental_two_tree_by_nation", "fair_by_nation", "order_by_nation", "toy_three_ways", 
    "document_placement", "knn_join", "reverse_nn_counts", "network_edges", "signature_collapse", "orient_roles", "one_dimensional",
    "session_demand", "as_of_capacity", "invariants_by_nation", "secondary_lexi_by_nation",
]


@pytest.mark.parametrize("name", CHEAP)
def test_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events embeddings documents".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    cur = con.execute(q.SQL[name])
    columns = [d[0] for d in cur.description]
    got = q.QUERIES[name](spark, sf)
    assert sorted(got.columns) == sorted(columns)
    assert sorted(map(repr, map(tuple, got.select(*columns).collect()))) == sorted(map(repr, cur.fetchall()))


def frame(spark, rows, key):
    return spark.createDataFrame(rows, f"{key} bigint, x array<bigint>, w bigint")


def test_validation(spark):
    good = frame(spark, [(1, [0, 0], 1), (2, [1, 1], 0)], "o_id")
    assert validate(good, good.withColumnRenamed("o_id", "p_id")).customers.count() == 1
    for bad in ([(1, [0, 0], None)], [(1, [0, 0], -1)], [(1, [0, 0], 1), (1, [2, 2], 1)], [(None, [0, 0], 1)], [(1, None, 1)], [(1, [0], 1)], [(1, [0, None], 1)]):
        with pytest.raises(InvalidInstance):
            validate(frame(spark, bad, "o_id"), good.withColumnRenamed("o_id", "p_id"))
    with pytest.raises(InvalidInstance):
        validate(good.withColumn("w", F.lit(0.5)), good.withColumnRenamed("o_id", "p_id"))


def test_solve_options_and_role_swap(spark):
    o = frame(spark, [(1, [0, 0], 5), (2, [10, 0], 5)], "o_id")
    p = frame(spark, [(7, [1, 0], 3), (8, [9, 0], 4)], "p_id")
    s = solver.solve(o, p)  # less capacity than demand: providers are served by customers
    assert s.instance.swapped and {(r.o_id, r.p_id) for r in s.assignment.collect()} <= {(o, p) for o in (1, 2) for p in (7, 8)}
    assert s.assignment.agg(F.sum("w")).first()[0] == 7
    big = frame(spark, [(7, [1, 0], 6), (8, [9, 0], 6)], "p_id")
    for method in ("exchange", "threshold", "bulk_exchange", "fair", "order", "sum"):
        s = solver.solve(o, big, method=method)
        assert quality.is_full(s.assignment, s.instance)
        assert s.assignment.agg(F.max("cost")).first()[0] == 1
    for secondary in ("sum_md", "fewest", "lexi"):
        assert solver.solve(o, big, secondary=secondary).assignment.agg(F.max("cost")).first()[0] == 1
    costs = spark.createDataFrame([(1, 7, 3), (1, 8, 1), (2, 7, 2), (2, 8, 9)], "o_id bigint, p_id bigint, cost bigint")
    assert solver.solve(o, big, distance=costs).assignment.agg(F.max("cost")).first()[0] == 2


def test_distributed_tier_equals_local(spark, sf):
    inst = wl.default(spark, sf, twice_k=3, customers="c_custkey < 40", suppliers="s_suppkey < 4")
    inst = Instance(inst.customers.cache(), inst.providers.cache())
    best = q.mmd_of(inst, "exchange").first().mmd
    bulk, _ = frames.bulk_exchange(inst)
    assert bulk.agg(F.max("cost")).first()[0] == best and quality.is_full(bulk, inst)
    found, _ = solver.threshold_distributed(inst, "fifo_label")
    assert found.agg(F.max("cost")).first()[0] == best and quality.is_full(found, inst)
    for init, name in ((frames.fair_init, "fair"), (frames.order_init, "order")):
        want = {(r.o_id, r.p_id, r.w) for r in q.solved(inst, name).collect()}
        assert {(r.o_id, r.p_id, r.w) for r in init(inst).collect()} == want
    fails = lambda limit, **options: not network.decide(inst, limit, **options)[0].isEmpty()
    assert not fails(best) and not fails(best, reduce=False) and not fails(best, collapse=False) and fails(best - 1)


def test_signatures_expand(spark, sf):
    inst = wl.default(spark, sf, customers="c_custkey < 60")
    edges = neighbors.range_join(inst, 400_000**2)
    collapsed, members = network.signature_collapse(edges)
    flow = network.max_flow(collapsed.select("grp", F.hash("sig").cast("bigint").alias("o_id"), "p_id", F.lit(0).cast("bigint").alias("cost"), "o_w", "p_w"))
    back = network.expand_signatures(
        flow.join(members.select(F.hash("sig").cast("bigint").alias("h"), "sig").distinct(), F.col("o_id") == F.col("h")).select("grp", "sig", "p_id", "w"), members
    )
    direct = network.max_flow(edges)
    assert back.agg(F.sum("w")).first()[0] == direct.agg(F.sum("w")).first()[0]
    assert quality.capacity_violations(back.withColumn("cost", F.lit(0)), inst.providers).isEmpty()


def test_certificate(spark, sf):
    inst = wl.default(spark, sf, twice_k=2)
    for method, optimal in (("fair", False), ("exchange", True)):
        (row,) = solver.certify(q.solved(inst, method), inst).collect()
        assert row.optimal is optimal and (row.demand > row.capacity if optimal else row.demand is None)


def test_new_provider(spark):
    o = frame(spark, [(1, [0, 0], 1), (2, [100, 0], 1)], "o_id")
    p = frame(spark, [(1, [0, 0], 2)], "p_id")
    found = solver.best_new_provider(o, p, frame(spark, [(1, [100, 0], 1), (2, [50, 0], 1)], "p_id")).collect()
    assert {r.p_id: r.mmd for r in found} == {1: 0, 2: 2500}


def test_sql_surface(spark, sf):
    sqlapi.register(spark, sf)
    inst = wl.by_nation(spark, sf)
    neighbors.all_pairs(inst).createOrReplaceTempView("edges")
    got = {r.grp: r.mmd for r in spark.sql("SELECT grp, max(cost) AS mmd FROM minimax_match(TABLE(edges) PARTITION BY grp) GROUP BY grp").collect()}
    assert got == {r.grp: r.mmd for r in q.mmd_of(inst, "exchange").collect()}


def test_sources_and_sinks(spark, tmp_path):
    o = sio.generated(spark, "customer", 50)
    for fmt in ("parquet", "csv", "json", "orc"):
        sio.write_side(o, f"{tmp_path}/{fmt}", "o_id", fmt)
        assert sorted(map(repr, sio.read_side(spark, f"{tmp_path}/{fmt}", "o_id", fmt).collect())) == sorted(map(repr, o.collect()))
    spark.dataSource.register(sio.SyntheticPoints)
    points = spark.read.format("synthetic_points").option("n", "50").load()
    assert sorted((r.id, r.x0, r.x1, r.w) for r in points.collect()) == sorted((r.o_id, *r.x, r.w) for r in o.collect())
    inst = Instance(o, wl.scaled(sio.generated(spark, "provider", 4), o, 4))
    sio.write_assignment(q.solved(inst, "exchange"), f"{tmp_path}/a")
    assert spark.read.parquet(f"{tmp_path}/a").where("grp = 0").count() >= 50


def test_plans(spark, sf):
    base = wl.default(spark, sf)
    inst = Instance(materialise(base.customers, "plan"), materialise(base.providers, "plan"))
    plan = neighbors.range_join(inst, 10**10)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    scan = q.QUERIES["window_demand"](spark, sf)._jdf.queryExecution().toString()
    assert "ReadSchema: struct<ts:" in scan and "props" not in scan.split("Physical Plan")[1]


def test_stream_equals_batch(spark, sf):
    from minimax_match.streaming.demand import solve_windows

    got = {r.start: r.mmd for r in q.QUERIES["streaming_demand_windows"](spark, sf).collect()}
    days = q.QUERIES["window_demand"](spark, sf).withColumnRenamed("day", "start").withColumn("start", F.col("start").cast("timestamp"))
    providers = wl.keyed_providers(wl.read(spark, sf, "supplier"), F.col("s_suppkey")).drop("grp")
    want = {r.start: r.mmd for r in solve_windows(days, providers).collect()}
    assert got and all(want[k] == v for k, v in got.items()) and len(got) >= len(want) - 3


def test_ledger_keeps_state_between_batches(spark, tmp_path):
    from minimax_match.streaming.ledger import grant_requests

    schema = "p_id bigint, request bigint, w bigint, room bigint"
    parts = [[(1, 1, 3, 5), (2, 2, 9, 4)], [(1, 3, 4, 5), (1, 4, 1, 5)]]
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema(schema).parquet(f"{tmp_path}/in")
    for rows in parts:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        q_ = grant_requests(stream).writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
        q_.awaitTermination()
    got = {(r.request, r.given, r.free) for r in spark.read.parquet(f"{tmp_path}/out").collect()}
    assert got == {(1, 3, 2), (2, 4, 0), (3, 2, 0), (4, 0, 0)}


def test_weighted_median(spark, sf):
    rows = spark.createDataFrame([(0, 5, 1), (0, 1, 1), (0, 9, 3), (1, 2, 4)], "grp bigint, cost bigint, w bigint")
    assert {r.grp: r.stat for r in quality.weighted_order_stat(rows, "cost", "w", 0.5).collect()} == {0: 9, 1: 2}


def test_groups_have_ends_of_their_own(spark):
    o = spark.createDataFrame([(i, [10 * i, 0], 1, 0) for i in range(4)] + [(i, [9000 * i, 7], 2, 1) for i in range(3)], "o_id long, x array<long>, w long, grp long")
    p = spark.createDataFrame([(0, [3, 0], 2, 0), (1, [28, 0], 2, 0), (0, [9000, 7], 4, 1), (1, [18003, 7], 2, 1)], "p_id long, x array<long>, w long, grp long")
    inst = validate(o, p)
    best = {r.grp: r.mmd for r in quality.mmd(local.split(local.solve_groups(inst, "exchange"))[0]).collect()}
    assert best[0] < 1000 < best[1]
    runs = [frames.bulk_exchange(inst), frames.bulk_exchange(inst, "order"), solver.threshold_distributed(inst)]
    for found, _ in runs:
        assert {r.grp: r.mmd for r in quality.mmd(found).collect()} == best and quality.is_full(found, inst)
    for wrong in ({"secondary": "sum_md"}, {"method": "sum"}, {"init": "nearest"}):
        with pytest.raises(InvalidInstance):
            solver.solve(o, p, partition_by="grp", mode="distributed", **wrong)


def dual(spark, sf, tmp_path, inst, dim=2):
    """The optimum by enumeration of provider subsets, in SQL over the rows of a small instance."""
    from minimax_match import oracles as sql

    con = duckdb.connect()
    for name, side, key in (("o", inst.customers, "o_id"), ("p", inst.providers, "p_id")):
        rows = side.select("grp", F.col(key).alias("id"), "w", *[F.col("x")[i].alias(f"x{i}") for i in range(dim)]).toPandas()
        con.register(f"{name}_rows", rows)
    found = con.execute(sql.dual_sql("o AS (SELECT * FROM o_rows), p AS (SELECT * FROM p_rows)", sql.d2_sql(dim))).fetchall()
    return dict(found)


def test_small_instances_equal_the_dual(spark, sf, tmp_path):
    few = {"customers": "c_custkey < 60", "suppliers": "s_suppkey < 6"}
    for k, dim in ((2, 2), (3, 2), (4, 3), (4, 5)):
        inst = wl.default(spark, sf, twice_k=k, dim=dim, **few)
        want = dual(spark, sf, tmp_path, inst, dim)
        for method in ("exchange", "threshold"):
            assert {r.grp: r.mmd for r in q.mmd_of(inst, method).collect()} == want
    unit = wl.unit(spark, sf, n=8)
    want = dual(spark, sf, tmp_path, unit)
    assert {r.grp: r.mmd for r in q.mmd_of(unit, "threshold_unit").collect()} == want
    assert {r.grp: r.mmd for r in planar_unit_match(unit).collect()} == want


def test_unit_methods_agree_on_whole_tables(spark, sf):
    rows = {q.QUERIES[f"unit_{m}"](spark, sf).first().mmd for m in ("exchange", "classical", "planar")}
    assert len(rows) == 1


def test_extreme_matches_and_counts(spark):
    a = spark.createDataFrame([(0, 1, 1, 2, 5), (0, 2, 1, 1, 9), (0, 3, 2, 1, 9), (1, 1, 1, 1, 4)], "grp long, o_id long, p_id long, w long, cost long")
    assert {tuple(r)[:2] for r in quality.extreme_matches(a).collect()} == {(0, 2), (0, 3), (1, 1)}
    sums = {r.grp: (r.sum_md, r.n_matches) for r in quality.sum_md(a, root=False).collect()}
    assert sums == {0: (28.0, 3), 1: (4.0, 1)} and quality.count_full_unit(4) == 24
    flow = spark.createDataFrame([(0, 1, 1, 0, 5), (0, 2, 1, 3, 9)], "grp long, o_id long, p_id long, flow long, cost long")
    assert [tuple(r) for r in network.assignment_from_flow(flow).collect()] == [(0, 2, 1, 3, 9)]


def test_broken_assignments_are_found(spark):
    o = validate(frame(spark, [(1, [0, 0], 2), (2, [10, 0], 2)], "o_id"), frame(spark, [(1, [0, 0], 2), (2, [10, 0], 2)], "p_id"))
    crossed = spark.createDataFrame([(0, 1, 2, 2, 100), (0, 2, 1, 2, 100)], "grp long, o_id long, p_id long, w long, cost long")
    assert {(r.o_id, r.p_id) for r in quality.blocking_pairs(crossed, o).collect()} == {(1, 1), (2, 2)}
    over = spark.createDataFrame([(0, 1, 1, 3, 0)], "grp long, o_id long, p_id long, w long, cost long")
    assert quality.capacity_violations(over, o.providers).count() == 1 and quality.demand_violations(over, o.customers).count() == 2


def test_satisfiable_customers(spark):
    inst = validate(frame(spark, [(1, [0, 0], 1), (2, [2, 0], 1), (3, [90, 0], 1)], "o_id"), frame(spark, [(1, [1, 0], 1), (2, [4, 0], 1), (3, [60, 0], 1)], "p_id"))
    held = spark.createDataFrame([(0, 2, 1, 1, 1), (0, 3, 3, 1, 900)], "grp long, o_id long, p_id long, w long, cost long")
    got = {r.o_id: r.satisfiable for r in local.satisfiable_groups(inst, held, 9).collect()}
    assert got == {1: True, 2: True, 3: False}  # 1 takes the place of 2, which goes on to provider 2
