"""Horizontal placement of a relation on nodes, routing, and joins of several nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.basis import Memory, PartitionBasis, min_buckets
from .joins import JoinSpec, partition_first

__all__ = ["scatter", "stripe", "cluster", "directory", "route", "balance", "network", "parallel_partition_first", "parallel_resident_bucket", "plan_parallelism", "nodes_touched", "rebalance"]


def scatter(df: DataFrame, nodes: int, keys: list[str], kind: str = "wide", seed: int = 1) -> DataFrame:
    """``home_node`` by a randomizing function of the keys."""
    return df.withColumn("home_node", PartitionBasis.equal(nodes, kind, seed).bucket([F.col(k) for k in keys]))


def stripe(df: DataFrame, nodes: int) -> DataFrame:
    """``home_node`` without relation to any key."""
    return df.withColumn("home_node", F.pmod(F.xxhash64(*[F.col(c) for c in df.columns]), F.lit(nodes)).cast("int"))


def cluster(df: DataFrame, nodes: int, key: str) -> DataFrame:
    """``home_node`` by ranges of the key; the cut points come from approximate quantiles."""
    cuts = sorted(set(df.approxQuantile(key, [i / nodes for i in range(1, nodes)], 0.001)))
    node = F.lit(0)
    for c in cuts:
        node = node + F.when(F.col(key) >= F.lit(c), 1).otherwise(0)
    return df.withColumn("home_node", node.cast("int"))


def directory(placed: DataFrame, key: str) -> DataFrame:
    """``home_node, lo, hi, n_rows``: the controller's table, one row per node."""
    return placed.groupBy("home_node").agg(F.min(key).alias("lo"), F.max(key).alias("hi"), F.count("*").alias("n_rows"))


def route(entries: DataFrame, lo, hi) -> DataFrame:
    """Nodes whose cluster meets [lo, hi]."""
    return entries.where((F.col("hi") >= F.lit(lo)) & (F.col("lo") <= F.lit(hi))).select("home_node")


def balance(placed: DataFrame) -> DataFrame:
    """``nodes, most, mean``: rows of the fullest node against the mean."""
    n = placed.groupBy("home_node").agg(F.count("*").alias("n"))
    return n.agg(F.count("*").alias("nodes"), F.max("n").alias("most"), F.round(F.avg("n"), 4).alias("mean"))


def network(placed: DataFrame, keys: list[str], nodes: int, kind: str = "wide", seed: int = 0) -> DataFrame:
    """``n_rows, n_local``: rows whose bucket is joined where they are stored; the others cross the network."""
    to = PartitionBasis.equal(nodes, kind, seed).bucket([F.col(k) for k in keys])
    return placed.agg(F.count("*").alias("n_rows"), F.coalesce(F.sum((F.col("home_node") == to).cast("long")), F.lit(0)).alias("n_local"))


def parallel_partition_first(r: DataFrame, s: DataFrame, spec: JoinSpec, cutters: int, joiners: int, mem: Memory, bits: int = 0) -> DataFrame:
    """``cutters`` tasks cut, ``joiners`` buckets are joined at a time; more phases follow where ``r`` exceeds their memory."""
    n = r.count()
    phases = min_buckets(n, Memory(mem.rows * joiners, mem.fudge))
    return partition_first(r.coalesce(cutters), s.coalesce(cutters), spec, mem, bits=bits, basis=PartitionBasis.equal(joiners * phases))


def parallel_resident_bucket(r: DataFrame, s: DataFrame, spec: JoinSpec, nodes: int, mem: Memory, bits: int = 0) -> DataFrame:
    """Every node cuts and joins; buckets and nodes coincide."""
    n = r.count()
    phases = min_buckets(n, Memory(mem.rows * nodes, mem.fudge))
    return partition_first(r, s, spec, mem, bits=bits, basis=PartitionBasis.equal(nodes * phases))


def plan_parallelism(r_rows: int, mem: Memory, nodes: int, load: float = 0.0, low_priority: bool = False, small: int = 1000) -> tuple[int, dict[int, int]]:
    """Joining nodes and the node of each bucket: fewer under load, for low priority or for small inputs; buckets still fit memory."""
    buckets = min_buckets(r_rows, mem)
    free = max(1, int(nodes * (1 - load)))
    use = 1 if r_rows <= small else max(1, free // 2) if low_priority else free
    buckets = max(buckets, use)
    return use, {b: b % use for b in range(buckets)}


def nodes_touched(placed: DataFrame, key: str, lo, hi) -> DataFrame:
    """``nodes, owners``: nodes in all, and those that hold rows with a key in [lo, hi]."""
    hit = F.when(F.col(key).between(F.lit(lo), F.lit(hi)), F.col("home_node"))
    return placed.agg(F.count_distinct("home_node").alias("nodes"), F.count_distinct(hit).alias("owners"))


def rebalance(entries: DataFrame, tolerance: float = 1.25) -> DataFrame:
    """``home_node, n_rows, action``: clusters to split or to merge; ``entries`` has one row per node."""
    mean = entries.agg(F.avg("n_rows").alias("_mean"))
    ratio = F.col("n_rows") / F.col("_mean")
    act = F.when(ratio > tolerance, "split").when(ratio < 1 / (2 * tolerance), "merge").otherwise("keep")
    return entries.join(F.broadcast(mean)).select("home_node", "n_rows", act.alias("action"))
