from minimax_match import queries as q
from minimax_match.sources import workloads as wl


def test_regions_use_every_part(spark, sf):
    assert wl.regions(spark, sf).providers.count() == wl.read(spark, sf, "part").count()


def test_queries_without_sql_read_whole_tables(spark, sf, monkeypatch):
    seen = []
    monkeypatch.setattr(q, "mmd_of", lambda inst, *a, **b: seen.append(inst))
    q.QUERIES["scalability"](spark, sf)
    monkeypatch.setattr(q, "solved", lambda inst, *a, **b: seen.append(inst) or inst.customers)
    monkeypatch.setattr(q.quality, "compare", lambda named: None)
    q.QUERIES["quality_ratios"](spark, sf)
    want = [(wl.read(spark, sf, a).count(), wl.read(spark, sf, b).count()) for a, b in (("lineitem", "part"), ("customer", "supplier"))]
    assert [(i.customers.count(), i.providers.count()) for i in seen[:2]] == want


def test_the_three_ways_read_given_tables(spark, sf):
    files = {f.rsplit("/", 1)[1] for f in q.QUERIES["toy_three_ways"](spark, sf).inputFiles()}
    assert files == {"customer.parquet", "nation.parquet", "region.parquet"}
