"""Measures of runs: semijoin factors, bucket profiles, pass counts, pages that barriers wrote."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .basis import Memory, PartitionBasis, bucket_sizes

__all__ = ["timed", "semijoin_factor", "bucket_profile", "staged_pass_counts", "filter_savings", "aggregate_memory", "packets", "sort_passes"]


def timed(df: DataFrame, path: str | None = None) -> float:
    """Seconds to compute all rows and store them (without a path they are only computed)."""
    t = time.perf_counter()
    if path is None:
        df.write.format("noop").mode("overwrite").save()
    else:
        df.write.parquet(path)
    return time.perf_counter() - t


def semijoin_factor(s: DataFrame, r: DataFrame, skey: str, rkey: str) -> DataFrame:
    """``n_rows, n_matched``: rows of ``s`` and those with a partner in ``r``; keys of ``r`` are made distinct before the join."""
    k = r.select(F.col(rkey).alias("_k")).where("_k is not null").distinct().withColumn("_hit", F.lit(1))
    return s.select(skey).join(k, F.col(skey) == F.col("_k"), "left").agg(F.count(F.lit(1)).alias("n_rows"), F.count("_hit").alias("n_matched"))


def bucket_profile(df: DataFrame, keys: list[str], basis: PartitionBasis, mem: Memory) -> DataFrame:
    """``buckets, most, mean_milli, overflowing`` (mean in thousandths of a row)."""
    n = bucket_sizes(df, keys, basis)
    over = F.sum((F.col("n_rows") * mem.fudge > mem.rows).cast("long"))
    return n.agg(F.count(F.lit(1)).alias("buckets"), F.max("n_rows").alias("most"), F.floor(F.sum("n_rows") * 1000 / F.count(F.lit(1))).cast("long").alias("mean_milli"), F.coalesce(over, F.lit(0)).alias("overflowing"))


def staged_pass_counts(r: DataFrame, s: DataFrame, rkeys: list[str], skeys: list[str], basis: PartitionBasis) -> DataFrame:
    """``pass_no, built, probed, passed_over``: rows of each pass of a staged join; the last are written and read again.

    Windows run over one row for each pass.
    """
    sides = bucket_sizes(r, rkeys, basis).withColumn("_r", F.lit(True)).unionByName(bucket_sizes(s, skeys, basis).withColumn("_r", F.lit(False)))
    one = sides.groupBy(F.col("bucket_id").alias("pass_no")).agg(F.sum(F.when(F.col("_r"), F.col("n_rows")).otherwise(0)).alias("built"), F.sum(F.when(F.col("_r"), 0).otherwise(F.col("n_rows"))).alias("probed"))
    later = Window.orderBy("pass_no").rowsBetween(1, Window.unboundedFollowing)
    return one.withColumn("passed_over", F.coalesce(F.sum(F.col("built") + F.col("probed")).over(later), F.lit(0)))


def filter_savings(dropped_rows: int, rows_per_page: int = 40) -> int:
    """Page accesses saved: one write and one read of each page of dropped rows."""
    return 2 * (dropped_rows // rows_per_page)


def aggregate_memory(nodes: int, boards: int, board_mb: int) -> int:
    return nodes * boards * board_mb


def packets(rows: int, row_bytes: int, packet_bytes: int = 2048) -> int:
    return math.ceil(rows * row_bytes / packet_bytes)


def sort_passes(pages: int, memory_pages: int, fan_in: int) -> int:
    """Merge passes of an external sort whose runs are twice the memory long."""
    runs = math.ceil(pages / (2 * memory_pages))
    return 0 if runs <= 1 else math.ceil(math.log(runs, fan_in))
