"""The plan runs the method that is named, for every join type; nulls, duplicates and empty inputs included."""

import pytest

from bucketjoin.operators import joins
from bucketjoin.plans.basis import Memory

TYPES = ("inner", "left", "right", "full", "left_semi", "left_anti")


def inputs(spark, r_rows=None, s_rows=None):
    r = [(k, f"r{i}") for i, k in enumerate([None, None, 0, 1, 1, 2, 5, 8, 13, 21, 34, 55])] if r_rows is None else r_rows
    s = [(k, f"s{i}") for i, k in enumerate([None, 0, 0, 1, 2, 2, 3, 8, 9, 21, 21, 99])] if s_rows is None else s_rows
    return spark.createDataFrame(r, "k int, a string"), spark.createDataFrame(s, "x int, b string")


def rows(df):
    return sorted((tuple(x) for x in df.collect()), key=repr)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("how", TYPES)
@pytest.mark.parametrize("name", ["staged", "partition_first", "resident_bucket", "hashed_loops", "sort_merge"])
@pytest.mark.parametrize("empty", ["", "r", "s"])
def test_rows_equal_the_plain_join(spark, name, how, empty):
    r, s = inputs(spark, [] if empty == "r" else None, [] if empty == "s" else None)
    want = rows(r.join(s, r["k"] == s["x"], how))
    for memory in (3, 100):
        got = joins.METHODS[name](r, s, joins.JoinSpec(("k",), ("x",), how), Memory(memory))
        assert rows(got) == want


@pytest.fixture
def no_broadcast(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


@pytest.mark.parametrize("how", TYPES)
def test_buckets_are_joined_by_hash_tables(spark, no_broadcast, how):
    r, s = inputs(spark)
    for name in ("staged", "partition_first"):
        p = plan(joins.METHODS[name](r, s, joins.JoinSpec(("k",), ("x",), how), Memory(8)))
        assert "ShuffledHashJoin" in p and "SortMergeJoin" not in p


@pytest.mark.parametrize("how", TYPES)
def test_bucket_0_is_resident(spark, no_broadcast, how):
    r, s = inputs(spark)
    p = plan(joins.resident_bucket(r, s, joins.JoinSpec(("k",), ("x",), how), Memory(100)))
    assert "BroadcastHashJoin" in p and "SortMergeJoin" not in p


def test_a_block_beyond_the_memory_is_not_broadcast(spark, no_broadcast):
    r, s = inputs(spark, [(1, "same")] * 60)
    p = plan(joins.hashed_loops(r, s, joins.JoinSpec(("k",), ("x",)), Memory(10)))
    assert "ShuffledHashJoin" in p
