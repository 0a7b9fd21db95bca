"""Further workloads: natural keys, measures, placement, surrounding operators, simulation, streams."""

from __future__ import annotations

import tempfile
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import joins, placement
from .operators import relational as rel
from .plans import cost, metrics, simulate
from .plans.basis import Memory, PartitionBasis, rehash
from .sources.tables import table
from .streaming import stream_join as streams
from .workloads import _EVENTS, _add, _fk, _measured, _w1, _w2

# Name, build table and columns, probe table and columns, keys.
_NATURAL = [
    ("customer_orders", "customer", "c_custkey, c_mktsegment", "orders", "o_orderkey, o_custkey", "c_custkey", "o_custkey"),
    ("part_lineitem", "part", "p_partkey, p_brand", "lineitem", "l_orderkey, l_partkey, l_linenumber", "p_partkey", "l_partkey"),
    ("events_customer", "customer", "c_custkey, c_mktsegment", "events", "event_id, user_id", "c_custkey", "user_id"),
    ("supplier_lineitem", "supplier", "s_suppkey, s_name", "lineitem", "l_orderkey, l_suppkey", "s_suppkey", "l_suppkey"),
    ("nation_customer", "nation", "n_nationkey, n_name", "customer", "c_custkey, c_nationkey", "n_nationkey", "c_nationkey"),
]


def _register_natural() -> None:
    for name, rt, rc, st, sc, rk, sk in _NATURAL:
        for how in ("resident_bucket", "partition_first", "auto"):

            def run(spark, d, rt=rt, rc=rc, st=st, sc=sc, rk=rk, sk=sk, how=how):
                r, s = table(spark, d, rt).select(*rc.split(", ")), table(spark, d, st).select(*sc.split(", "))
                n = r.count()
                return joins.METHODS[how](r, s, joins.JoinSpec((rk,), (sk,)), Memory(max(2, n // 2)), r_rows=n)

            _add(f"join_fk_{name}_{how}", f"SELECT {rc}, {sc} FROM {rt} JOIN {st} ON {rk} = {sk}")(run)


_register_natural()


@_add("join_fk_labels_documents", "SELECT d.doc_id AS doc_id, quality, toxic, length(text) AS n FROM labels l JOIN documents d ON l.doc_id = d.doc_id")
def labels_documents(spark: SparkSession, d: str) -> DataFrame:
    """Wide rows on the probe side: only their length leaves the scan."""
    r = table(spark, d, "labels").select(F.col("doc_id").alias("k"), "quality", "toxic")
    s = table(spark, d, "documents").select("doc_id", F.length("text").cast("long").alias("n"))
    return joins.resident_bucket(r, s, joins.JoinSpec(("k",), ("doc_id",)), Memory(10**6)).select("doc_id", "quality", "toxic", "n")


def _bucket(k: str, n: int) -> str:
    return f"(({k} % 2147483648) * 2654435761) % 4294967296 * {n} // 4294967296"


@_add("staged_pass_counts", f"WITH r AS (SELECT {_bucket('event_id', 4)} AS p, count(*) AS n FROM events WHERE event_id % 10 = 0 GROUP BY 1), s AS (SELECT {_bucket('event_id', 4)} AS p, count(*) AS n FROM events GROUP BY 1) SELECT CAST(s.p AS INTEGER) AS pass_no, CAST(coalesce(r.n, 0) AS BIGINT) AS built, s.n AS probed, CAST(coalesce(sum(coalesce(r.n, 0) + s.n) OVER (ORDER BY s.p ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) AS BIGINT) AS passed_over FROM s LEFT JOIN r ON r.p = s.p")
def pass_counts(spark: SparkSession, d: str) -> DataFrame:
    r, s = _w2(spark, d)
    return metrics.staged_pass_counts(r, s, ["k"], ["event_id"], PartitionBasis.equal(4, "portable"))


@_add("bucket_profile_users", f"WITH b AS (SELECT {_bucket('user_id', 16)} AS b, count(*) AS n FROM events GROUP BY 1), t AS (SELECT count(*) AS n FROM events) SELECT count(*) AS buckets, max(b.n) AS most, CAST(floor(sum(b.n) * 1000 / count(*)) AS BIGINT) AS mean_milli, CAST(sum(CASE WHEN b.n * 16 > t.n THEN 1 ELSE 0 END) AS BIGINT) AS overflowing FROM b, t")
def bucket_profile_users(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").select("user_id")
    return metrics.bucket_profile(e, ["user_id"], PartitionBasis.equal(16, "portable"), Memory(e.count() // 16, 1.0))


@_add("overflow_rehash", "SELECT s_suppkey, l_orderkey, l_linenumber FROM supplier JOIN lineitem ON s_suppkey = l_suppkey")
def overflow_rehash(spark: SparkSession, d: str) -> DataFrame:
    """Identity hashing puts small keys into one range; cutting again with another hash mends it."""
    r, s = table(spark, d, "supplier").select("s_suppkey"), table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey")
    mem = Memory(max(2, r.count() // 2))
    basis, _ = rehash(r, ["s_suppkey"], PartitionBasis.equal(4, "identity"), mem)
    return joins.partition_first(r, s, joins.JoinSpec(("s_suppkey",), ("l_suppkey",)), mem, basis=basis).drop("l_suppkey")


@_add("semijoin_factors", "SELECT 's_by_r' AS side, count(*) AS n_rows, CAST(sum(CASE WHEN event_id % 10 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS n_matched FROM events UNION ALL SELECT 'r_by_s', count(*), count(*) FROM events WHERE event_id % 10 = 0 UNION ALL SELECT 'orders_by_lineitem', count(*), CAST(sum(CASE WHEN o_orderkey IN (SELECT l_orderkey FROM lineitem) THEN 1 ELSE 0 END) AS BIGINT) FROM orders")
def semijoin_factors(spark: SparkSession, d: str) -> DataFrame:
    r, s = _w2(spark, d)
    o, li = _fk(spark, d)
    parts = [("s_by_r", s, r, "event_id", "k"), ("r_by_s", r, s, "k", "event_id"), ("orders_by_lineitem", o, li, "o_orderkey", "l_orderkey")]
    out = [metrics.semijoin_factor(a, b, x, y).select(F.lit(n).alias("side"), "n_rows", "n_matched") for n, a, b, x, y in parts]
    return out[0].unionByName(out[1]).unionByName(out[2])


_NODE = "((((o_orderkey % 2147483648) + 40503) * 2246822519) % 4294967296 * 8) // 4294967296"


@_add("placement_scatter_balance", f"SELECT count(*) AS nodes, max(n) AS most, round(avg(n), 4) AS mean FROM (SELECT {_NODE} AS h, count(*) AS n FROM orders GROUP BY 1)")
def scatter_balance(spark: SparkSession, d: str) -> DataFrame:
    return placement.balance(placement.scatter(table(spark, d, "orders").select("o_orderkey"), 8, ["o_orderkey"], "portable", 1))


@_add("route_range_scatter", f"SELECT count(DISTINCT {_NODE}) AS nodes, count(DISTINCT CASE WHEN o_orderkey BETWEEN 100 AND 150 THEN {_NODE} END) AS owners FROM orders")
def route_range_scatter(spark: SparkSession, d: str) -> DataFrame:
    return placement.nodes_touched(placement.scatter(table(spark, d, "orders").select("o_orderkey"), 8, ["o_orderkey"], "portable", 1), "o_orderkey", 100, 150)


@_add("route_range_cluster", "SELECT CAST(8 AS BIGINT) AS nodes, CAST(1 AS BIGINT) AS owners")
def route_range_cluster(spark: SparkSession, d: str) -> DataFrame:
    """A short range lies on one node of eight where keys are clustered."""
    return placement.nodes_touched(placement.cluster(table(spark, d, "orders").select("o_orderkey"), 8, "o_orderkey"), "o_orderkey", 100, 150)


_add("placement_directory", None)(lambda spark, d: placement.rebalance(placement.directory(placement.cluster(table(spark, d, "orders").select("o_orderkey"), 8, "o_orderkey"), "o_orderkey")))


@_add("join_w2_index_loops", "SELECT r.event_id AS k, r.value AS r_value, s.event_id AS event_id, s.event_type AS event_type FROM events r JOIN events s ON r.event_id = s.event_id WHERE r.event_id % 10 = 0")
def index_loops(spark: SparkSession, d: str) -> DataFrame:
    r, s = _w2(spark, d)
    return joins.index_loops(r, s, _EVENTS)


@_add("join_chain", "SELECT c_custkey, o_orderkey, l_linenumber, p_brand FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN part ON p_partkey = l_partkey")
def join_chain(spark: SparkSession, d: str) -> DataFrame:
    o, c, p = table(spark, d, "orders").select("o_orderkey", "o_custkey"), table(spark, d, "customer").select("c_custkey"), table(spark, d, "part").select("p_partkey", "p_brand")
    li = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    return rel.join_chain(li, [(o, "o_orderkey", "l_orderkey"), (c, "c_custkey", "o_custkey"), (p, "p_partkey", "l_partkey")], Memory(10**5)).select("c_custkey", "o_orderkey", "l_linenumber", "p_brand")


@_add("asof_view_purchase", "SELECT event_id, user_id, asof_event_id FROM (SELECT v.event_id AS event_id, v.user_id AS user_id, p.event_id AS asof_event_id, row_number() OVER (PARTITION BY v.event_id ORDER BY p.ts DESC, p.event_id DESC) AS n FROM events v LEFT JOIN events p ON p.user_id = v.user_id AND p.ts <= v.ts AND p.event_type = 'purchase' WHERE v.event_type = 'view') WHERE n = 1")
def asof_view_purchase(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    return rel.asof_join(e.where("event_type = 'view'").drop("event_type"), e.where("event_type = 'purchase'").drop("event_type"), "ts", "user_id", ["event_id"]).drop("ts")


@_add("range_price_bands", "SELECT p_partkey, n_nationkey AS band FROM part JOIN nation ON p_retailprice >= 900 + n_nationkey * 40 AND p_retailprice < 960 + n_nationkey * 40")
def range_price_bands(spark: SparkSession, d: str) -> DataFrame:
    bands = table(spark, d, "nation").select(F.col("n_nationkey").alias("band"), (F.lit(900) + F.col("n_nationkey") * 40).alias("lo"), (F.lit(960) + F.col("n_nationkey") * 40).alias("hi"))
    return rel.range_join(table(spark, d, "part").select("p_partkey", "p_retailprice"), bands, "p_retailprice", "lo", "hi", 50.0).select("p_partkey", "band")


@_add("overlap_order_spans", "SELECT a.c_custkey AS a_key, b.c_custkey AS b_key FROM customer a JOIN customer b ON a.c_custkey < b.c_custkey + 30 AND b.c_custkey < a.c_custkey + 20 WHERE a.c_mktsegment = 'BUILDING' AND b.c_mktsegment = 'MACHINERY'")
def overlap_order_spans(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer")
    a = c.where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("a_key"), (F.col("c_custkey") + 20).alias("a_end"))
    b = c.where("c_mktsegment = 'MACHINERY'").select(F.col("c_custkey").alias("b_key"), (F.col("c_custkey") + 30).alias("b_end"))
    return rel.overlap_join(a, b, ("a_key", "a_end"), ("b_key", "b_end"), 25.0).select("a_key", "b_key")


@_add("topk_orders_per_customer", "SELECT o_custkey, o_orderkey, n AS rank FROM (SELECT o_custkey, o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS n FROM orders) WHERE n <= 3")
def topk_orders(spark: SparkSession, d: str) -> DataFrame:
    return rel.top_k_per(table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3).select("o_custkey", "o_orderkey", "rank")


@_add("agg_bucketed_flags", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem GROUP BY 1")
def agg_bucketed(spark: SparkSession, d: str) -> DataFrame:
    return rel.aggregate_bucketed(table(spark, d, "lineitem").select("l_returnflag", "l_quantity"), ["l_returnflag"], [F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("q")], PartitionBasis.equal(8))


@_add("agg_grouping_sets", "SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_nationkey, c_mktsegment), (c_mktsegment), ())")
def agg_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    return rel.grouping_sets(table(spark, d, "customer").select("c_nationkey", "c_mktsegment"), [["c_nationkey", "c_mktsegment"], ["c_mktsegment"], []], ["c_nationkey", "c_mktsegment"], [F.count("*").alias("n")])


@_add("agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@_add("window_rolling_orders", "SELECT o_orderkey, count(*) OVER w AS n, CAST(sum(o_orderkey) OVER w AS BIGINT) AS total FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
def window_rolling(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders").select("o_custkey", "o_orderkey")
    o = rel.rolling(o, ["o_custkey"], [F.asc("o_orderkey")], F.count(F.lit(1)), 3, "n")
    return rel.rolling(o, ["o_custkey"], [F.asc("o_orderkey")], F.sum("o_orderkey"), 3, "total").drop("o_custkey")


@_add("window_rank_events", "SELECT event_id, CAST(dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS INTEGER) AS dense_rank FROM events")
def window_rank(spark: SparkSession, d: str) -> DataFrame:
    return rel.rank_within(table(spark, d, "events").select("event_id", "user_id", "event_type"), ["user_id"], [F.asc("event_type")], "dense_rank").select("event_id", "dense_rank")


@_add("setop_keys", "SELECT o_orderkey AS k FROM orders EXCEPT SELECT l_orderkey FROM lineitem")
def setop_keys(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select(F.col("o_orderkey").alias("k")).subtract(table(spark, d, "lineitem").select("l_orderkey"))


@_add("setop_intersect_all", "SELECT o_orderkey AS k FROM orders INTERSECT ALL SELECT l_orderkey FROM lineitem")
def setop_intersect(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select(F.col("o_orderkey").alias("k")).intersectAll(table(spark, d, "lineitem").select("l_orderkey"))


@_add("dedupe_lines", "SELECT l_orderkey, l_linenumber, min(l_partkey) AS l_partkey FROM lineitem GROUP BY 1, 2")
def dedupe_lines(spark: SparkSession, d: str) -> DataFrame:
    return rel.dedupe(table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey"), ["l_orderkey", "l_linenumber"], ["l_partkey"])


@_add("json_props", "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def json_props(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("total"))


_add("sim_event_driven", None)(lambda spark, d: simulate.event_driven(_measured(spark, d, 80.0, 20.0)))
_add("sim_event_driven_slow_network", None)(lambda spark, d: simulate.event_driven(_measured(spark, d, 10.0, 4.0)))
_add("speedup_fast_network", None)(lambda spark, d: simulate.speedup(cost.sweep(_measured(spark, d, 80.0, 20.0), 2 * F.col("rows"))))


@_add("stream_join_customers", "SELECT event_id, c_custkey, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def stream_join_customers(spark: SparkSession, d: str) -> DataFrame:
    """A stream of events, filtered by a bit vector and joined with customers; ended when all is read."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or f"file://{tempfile.mkdtemp()}"
    path = f"{base.rstrip('/')}/stream-{uuid.uuid4().hex}"
    e = table(spark, d, "events")
    src = spark.readStream.schema(e.schema).option("pathGlobFilter", "events.parquet").parquet(d).select("event_id", "user_id")
    out = streams.stream_static_join(src, table(spark, d, "customer").select("c_custkey", "c_mktsegment"), "user_id", "c_custkey").drop("user_id")
    streams.run_available(out, f"{path}/rows", f"{path}/state")
    return spark.read.schema(out.schema).parquet(f"{path}/rows")


@_add("join_w1_parallel_multiphase", "SELECT r.k AS k, r.r_value AS r_value, s.event_id AS event_id, s.event_type AS event_type FROM (SELECT (event_id*7919+13) % (SELECT count(*) FROM events) AS k, value AS r_value FROM events) r JOIN events s ON r.k = s.event_id")
def parallel_multiphase(spark: SparkSession, d: str) -> DataFrame:
    """Joining nodes hold a tenth of the smaller relation: the other buckets wait for later phases."""
    r, s = _w1(spark, d)
    return placement.parallel_partition_first(r, s, _EVENTS, 4, 2, Memory(max(2, r.count() // 20)))


_CASES = {"idle": {}, "half_loaded": {"load": 0.5}, "low_priority": {"low_priority": True}, "small": {}}


@_add(
    "plan_parallelism",
    "WITH n AS (SELECT o_orderpriority, count(o_orderkey) AS n, count(CASE WHEN o_custkey % 100 = 0 THEN o_orderkey END) AS small FROM orders GROUP BY 1) "
    "SELECT o_orderpriority, case_name, CASE WHEN (CASE WHEN case_name = 'small' THEN small ELSE n END) <= 1000 THEN 1 ELSE joiners END AS joiners "
    "FROM n CROSS JOIN (VALUES ('idle', 8), ('half_loaded', 4), ('low_priority', 4), ('small', 8)) AS t(case_name, joiners)",
)
def plan_parallelism(spark: SparkSession, d: str) -> DataFrame:
    """Joining nodes for the orders of each priority, and for a hundredth of the customers' ("small")."""

    def run(frames):
        for frame in frames:
            rows = [(c.o_orderpriority, k, placement.plan_parallelism(int(c.small if k == "small" else c.n), Memory(10_000), 8, **how)[0]) for c in frame.itertuples(index=False) for k, how in _CASES.items()]
            yield pd.DataFrame(rows, columns=["o_orderpriority", "case_name", "joiners"])

    small = F.count(F.when(F.col("o_custkey") % 100 == 0, F.col("o_orderkey")))
    sizes = table(spark, d, "orders").groupBy("o_orderpriority").agg(F.count("o_orderkey").alias("n"), small.alias("small"))
    return sizes.mapInPandas(run, "o_orderpriority string, case_name string, joiners int")
