import duckdb
import pytest
from pyspark.sql import functions as F

from bucketjoin import workloads, workloads_more  # noqa: F401
from bucketjoin.plans import cost, simulate

TABLES = "region nation customer supplier part orders lineitem events documents labels".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.001/{t}.parquet'")
    return con


def rows(names, data):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(r[i] for i in order) for r in data), key=repr)


@pytest.mark.parametrize("name", sorted(workloads.ORACLES))
def test_equals_sql(spark, duck, name):
    got = workloads.QUERIES[name](spark, "/root/testdata/sf0.001")
    want = duck.execute(workloads.ORACLES[name])
    names = [c[0] for c in want.description]
    assert sorted(names) == sorted(got.columns)
    assert rows(got.columns, [tuple(r) for r in got.collect()]) == rows(names, want.fetchall())


# Page accesses at memory ratios 0.1, 0.5 and 1.2.
@pytest.mark.parametrize("method,want", [("staged", (6000, 1250, 500)), ("partition_first", (1500, 1500, 1500)), ("resident_bucket", (1457, 1090, 500)), ("hashed_loops", (3250, 1000, 500)), ("sort_merge", (2500, 2500, 500))])
def test_page_model(method, want):
    assert tuple(round(cost.pages(method, 250, 250, m)) for m in (25, 125, 300)) == want


def test_costs():
    assert [round(cost.processor_cost(x), 6) for x in (1, 2, 3)] == [1.0, 1.587401, 2.080084]
    assert cost.configs_for(10, "resident") == ((5, 5, 0), True)
    assert cost.configs_for(10, "2:1") == ((4, 4, 2), True)
    assert cost.configs_for(10, "1:1") == ((3, 3, 3), False)


def test_throughput_trends(spark):
    fast = {(r.design, r.pp, r.mips): r for r in workloads.QUERIES["throughput_fast_network"](spark, "/root/testdata/sf0.001").collect()}
    per_cost = lambda r: r.queries_per_minute / r.cost
    best = lambda mips: max(("resident", "1:1", "2:1", "1:2"), key=lambda d: max(per_cost(r) for (x, n, m), r in fast.items() if x == d and m == mips and n > 2))
    assert best(1.0) == "1:1"
    assert best(2.0) == best(3.0) == "resident"
    assert fast["resident", 5, 1.0].cut_cpu == 1.0 and abs(fast["resident", 5, 1.0].disk - 0.2) < 0.03
    assert abs(fast["1:1", 5, 1.0].disk - 0.3) < 0.03
    slow = {r.pp: r for r in workloads.QUERIES["throughput_slow_network"](spark, "/root/testdata/sf0.001").collect() if r.design == "resident" and r.mips == 1.0}
    assert slow[15].queries_per_minute <= slow[10].queries_per_minute * 1.05 < slow[5].queries_per_minute * 2.2


def test_page_curves_are_of_the_given_tables(spark, duck):
    r, s = (-(-duck.execute(f"SELECT count(*) FROM {t}").fetchone()[0] // 40) for t in ("customer", "orders"))
    got = {(x.method, x.mem_ratio): x.pages for x in workloads.QUERIES["page_curves"](spark, "/root/testdata/sf0.001").collect()}
    assert len(got) == 48
    assert all(p == round(cost.pages(m, r, s, max(2, round(x * r)))) for (m, x), p in got.items())
    assert got["partition_first", 0.5] == 3 * (r + s)


def test_page_curves_of_empty_inputs(spark):
    none = spark.createDataFrame([(0, 0)], "r long, s long")
    assert {x.pages for x in cost.measured_curves(none).collect()} == {0}


def test_costs_are_of_the_given_parts(spark, duck):
    got = workloads.QUERIES["table_of_costs"](spark, "/root/testdata/sf0.001").collect()
    assert sum(r.n for r in got) == duck.execute("SELECT count(*) FROM part").fetchone()[0]
    assert all(r.cost == cost.resource_cost(r.pp, r.jp, r.disks) for r in got)


@pytest.mark.parametrize("name,ring,dma", [("throughput_fast_network", 80.0, 20.0), ("throughput_slow_network", 10.0, 4.0)])
def test_throughput_is_of_the_given_table(spark, duck, name, ring, dma):
    n = duck.execute("SELECT count(*) FROM customer").fetchone()[0]
    got = workloads.QUERIES[name](spark, "/root/testdata/sf0.001")
    assert rows(got.columns, got.collect()) == rows(got.columns, cost.sweep(workloads._configs(spark, ring, dma), 2 * n).collect())


def test_throughput_without_rows(spark):
    assert {r.queries_per_minute for r in cost.sweep(workloads._configs(spark, 80.0, 20.0), 0).collect()} == {None}


@pytest.mark.parametrize("name,ring,dma", [("sim_event_driven", 80.0, 20.0), ("sim_event_driven_slow_network", 10.0, 4.0)])
def test_simulation_is_of_the_given_table(spark, duck, name, ring, dma):
    n = duck.execute("SELECT count(*) FROM customer").fetchone()[0]
    got = workloads.QUERIES[name](spark, "/root/testdata/sf0.001")
    assert rows(got.columns, got.collect()) == rows(got.columns, simulate.event_driven(workloads._configs(spark, ring, dma), rows=n).collect())


def test_simulation_without_rows(spark):
    none = workloads._configs(spark, 80.0, 20.0).limit(2).withColumn("rows", F.lit(0))
    assert {r.queries_per_minute for r in simulate.event_driven(none).collect()} == {None}


def test_speedup_is_of_the_given_table(spark):
    p = workloads.QUERIES["speedup_fast_network"](spark, "/root/testdata/sf0.001")
    assert "customer.parquet" in " ".join(p.inputFiles())
    got = p.collect()
    assert len(got) == 72 and all(r.linearity == r.speedup == 1.0 for r in got if r.cost == min(x.cost for x in got if (x.design, x.mips) == (r.design, r.mips)))
