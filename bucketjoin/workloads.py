"""Experiment workloads on the given tables, with the same queries in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import filters, joins, placement
from .plans import cost
from .plans.basis import Memory, PartitionBasis, bucket_sizes
from .sources.tables import table

__all__ = ["QUERIES", "ORACLES"]

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _add(name: str, sql: str | None):
    def keep(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return keep


def _w1(spark, d):
    e = table(spark, d, "events")
    n = e.count()
    r = e.select(((F.col("event_id") * 7919 + 13) % n).alias("k"), F.col("value").alias("r_value"))
    return r, e.select("event_id", "event_type")


def _w2(spark, d):
    e = table(spark, d, "events")
    return e.where("event_id % 10 = 0").select(F.col("event_id").alias("k"), F.col("value").alias("r_value")), e.select("event_id", "event_type")


_W1 = "SELECT r.k AS k, r.r_value AS r_value, s.event_id AS event_id, s.event_type AS event_type FROM (SELECT (event_id*7919+13) % (SELECT count(*) FROM events) AS k, value AS r_value FROM events) r JOIN events s ON r.k = s.event_id"
_W2 = "SELECT r.event_id AS k, r.value AS r_value, s.event_id AS event_id, s.event_type AS event_type FROM events r JOIN events s ON r.event_id = s.event_id WHERE r.event_id % 10 = 0"
_EVENTS = joins.JoinSpec(("k",), ("event_id",))


def _register_methods() -> None:
    for name, method in joins.METHODS.items():
        for ratio in ((0.3,) if name in ("sort_merge", "sort_merge_materialized", "nested_loops", "engine_default", "auto") else (0.1, 0.5, 1.2)):
            tag = "" if ratio == 0.3 else f"_m{int(ratio * 100)}"

            def w1(spark, d, method=method, ratio=ratio):
                r, s = _w1(spark, d)
                n = r.count()
                return method(r, s, _EVENTS, Memory(max(2, int(ratio * n))), r_rows=n)

            def w2(spark, d, method=method, ratio=ratio):
                r, s = _w2(spark, d)
                n = r.count()
                return method(r, s, _EVENTS, Memory(max(2, int(ratio * n))), r_rows=n)

            if name != "nested_loops":  # all pairs of W1 are only for the smallest tables
                _add(f"join_w1_{name}{tag}", _W1)(w1)
            if name != "nested_loops":
                _add(f"join_w2_{name}{tag}", _W2)(w2)
        if name not in ("nested_loops", "auto"):

            def w3(spark, d, method=method):
                r, s = _w2(spark, d)
                return method(r, s, _EVENTS, Memory(max(2, int(0.3 * r.count()))), bits=32768)

            _add(f"join_w3_{name}_bits", _W2)(w3)

    @_add("join_w2_nested_loops", "SELECT n_nationkey, n_name, r_regionkey, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
    def loops(spark, d):
        r, s = table(spark, d, "region"), table(spark, d, "nation")
        return joins.nested_loops(r, s, joins.JoinSpec(("r_regionkey",), ("n_regionkey",))).select("n_nationkey", "n_name", "r_regionkey", "r_name")


_register_methods()
_FK = joins.JoinSpec(("o_orderkey",), ("l_orderkey",))
_O, _L = "o_orderkey, o_totalprice", "l_orderkey, l_linenumber, l_quantity"


def _fk(spark, d):
    return table(spark, d, "orders").select(*_O.split(", ")), table(spark, d, "lineitem").select(*_L.split(", "))


def _register_types() -> None:
    words = {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN", "left_semi": "SEMI JOIN", "left_anti": "ANTI JOIN"}
    for how, word in words.items():
        cols = _O if how in ("left_semi", "left_anti") else f"{_O}, {_L}"
        for name in ("partition_first", "resident_bucket", "staged", "sort_merge", "hashed_loops"):

            def fk(spark, d, how=how, name=name):
                r, s = _fk(spark, d)
                n = r.count()
                return joins.METHODS[name](r, s, joins.JoinSpec(("o_orderkey",), ("l_orderkey",), how), Memory(max(2, n // 2)), r_rows=n)

            _add(f"join_fk_{how}_{name}", f"SELECT {cols} FROM orders {word} lineitem ON o_orderkey = l_orderkey")(fk)


_register_types()


@_add("join_overflow_duplicates", "SELECT e.event_type AS r_type, e.event_id AS event_id, t.event_type AS s_type FROM events e JOIN (SELECT DISTINCT event_type FROM events) t ON e.event_type = t.event_type")
def overflow_duplicates(spark: SparkSession, d: str) -> DataFrame:
    """Five key values, each beyond the memory: halving ends and block loops take over."""
    e = table(spark, d, "events")
    r = e.select(F.col("event_type").alias("r_type"), "event_id")
    s = e.select(F.col("event_type").alias("s_type")).distinct()
    return joins.overflow_join(r, s, joins.JoinSpec(("r_type",), ("s_type",)), Memory(max(2, r.count() // 20), 1.0), PartitionBasis.equal(4))


@_add("bucket_sizes_orders", "SELECT CAST((((o_orderkey % 2147483648) * 2654435761) % 4294967296 * 8) // 4294967296 AS INTEGER) AS bucket_id, count(*) AS n_rows FROM orders GROUP BY 1")
def bucket_sizes_orders(spark: SparkSession, d: str) -> DataFrame:
    return bucket_sizes(table(spark, d, "orders").select("o_orderkey"), ["o_orderkey"], PartitionBasis.equal(8, "portable"))


def _register_filters() -> None:
    for bits in (1024, 4096, 32768):

        def quality(spark, d, bits=bits):
            r, s = _w2(spark, d)
            return filters.filter_quality(s, r, ["event_id"], ["k"], filters.build(r, ["k"], bits, kind="portable"))

        pos = f"((event_id * 2654435761) % 4294967296 * {bits}) // 4294967296"
        _add(
            f"filter_quality_{bits}",
            f"WITH v AS (SELECT DISTINCT {pos} AS p FROM events WHERE event_id % 10 = 0), q AS (SELECT count(*) AS n FROM events WHERE {pos} IN (SELECT p FROM v)), m AS (SELECT count(*) AS n FROM events WHERE event_id % 10 = 0) "
            f"SELECT CAST({bits} AS BIGINT) AS bits, (SELECT count(*) FROM v) AS set_bits, (SELECT count(*) FROM events) AS n_rows, q.n AS passed, m.n AS matching, q.n - m.n AS phantoms FROM q, m",
        )(quality)


_register_filters()


def _per_bucket(merged: bool):
    def run(spark, d):
        r, s = _w2(spark, d)
        basis = PartitionBasis.equal(4)
        w = filters.build_per_bucket(r, ["k"], basis, 32768)
        if merged:
            bv = filters.merge(w, 32768)
            kept = s.withColumn("_p", filters._position([F.col("event_id")], 32768, "wide", 1)).join(F.broadcast(bv.words.select(F.col("word_no").alias("_w"), "word")), F.shiftright("_p", 6) == F.col("_w")).where("(shiftrightunsigned(word, cast(_p & 63 as int)) & 1) = 1").select(*s.columns)
        else:
            kept = filters.apply_per_bucket(s, ["event_id"], basis, w, 32768)
        return joins.partition_first(r, kept, _EVENTS, Memory(10**6), basis=basis)

    return run


_add("join_w3_bucket_vectors", _W2)(_per_bucket(False))
_add("join_w3_merged_vectors", _W2)(_per_bucket(True))


def _register_parallel() -> None:
    for name, (p, j) in {"ratio_11": (4, 4), "ratio_21": (4, 2), "ratio_12": (2, 4)}.items():

        def run(spark, d, p=p, j=j):
            r, s = _w1(spark, d)
            return placement.parallel_partition_first(r, s, _EVENTS, p, j, Memory(max(2, r.count() // 4)))

        _add(f"parallel_partition_first_{name}", _W1)(run)

    @_add("parallel_resident_bucket", _W1)
    def resident(spark, d):
        r, s = _w1(spark, d)
        return placement.parallel_resident_bucket(r, s, _EVENTS, 4, Memory(max(2, r.count() // 4)))

    for p in (2, 4, 8):

        def crossing(spark, d, p=p):
            o = placement.scatter(table(spark, d, "orders").select("o_orderkey", "o_custkey"), p, ["o_orderkey"], "portable", 1)
            return placement.network(o, ["o_custkey"], p, "portable", 1)

        node = lambda k: f"(((({k} % 2147483648) + 40503) * 2246822519) % 4294967296 * {p}) // 4294967296"
        _add(f"network_rows_{p}", f"SELECT count(*) AS n_rows, CAST(sum(CASE WHEN {node('o_orderkey')} = {node('o_custkey')} THEN 1 ELSE 0 END) AS BIGINT) AS n_local FROM orders")(crossing)


_register_parallel()


_ROLES = ", ".join(repr((d, i, *r)) for i, (d, r) in enumerate(cost._ROLES.items()))


@_add("table_of_costs", f"SELECT design, p * p_size AS pp, k * p_size AS disks, j * p_size AS jp, (p + k + j) * p_size AS cost, count(*) AS n FROM part JOIN (VALUES {_ROLES}) AS t(design, no, p, k, j) ON p_partkey % 4 = no GROUP BY 1, 2, 3, 4, 5")
def table_of_costs(spark: SparkSession, d: str) -> DataFrame:
    """Costs of the configurations that parts ask for: the key picks the design, the size how often its unit is taken."""
    return cost.priced(table(spark, d, "part").select((F.col("p_partkey") % 4).alias("no"), F.col("p_size").alias("size")))


@_add("page_curves", None)
def page_curves(spark: SparkSession, d: str) -> DataFrame:
    """Page accesses of joining ``customer`` with ``orders``, by what the memory holds of ``customer``."""
    r, s = table(spark, d, "customer").agg(F.count("c_custkey").alias("r")), table(spark, d, "orders").agg(F.count("o_custkey").alias("s"))
    return cost.measured_curves(r.crossJoin(F.broadcast(s)))


def _configs(spark: SparkSession, ring: float, dma: float) -> DataFrame:
    speeds = spark.createDataFrame([(1.0,), (2.0,), (3.0,)], "mips double")
    return cost.table_one(spark).drop("cost").join(F.broadcast(speeds)).withColumn("ring_mbit", F.lit(ring)).withColumn("dma_mbit", F.lit(dma))


def _measured(spark: SparkSession, d: str, ring: float, dma: float) -> DataFrame:
    """The configurations for a stream of joins of ``customer`` with itself; ``rows`` are those of one input."""
    return _configs(spark, ring, dma).crossJoin(F.broadcast(table(spark, d, "customer").agg(F.count("c_custkey").alias("rows"))))


_add("throughput_fast_network", None)(lambda spark, d: cost.sweep(_measured(spark, d, 80.0, 20.0), 2 * F.col("rows")))
_add("throughput_slow_network", None)(lambda spark, d: cost.sweep(_measured(spark, d, 10.0, 4.0), 2 * F.col("rows")))
