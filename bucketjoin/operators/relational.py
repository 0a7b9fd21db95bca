"""Operators around the joins: range and as-of joins, grouped and ranked results, set operations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.basis import Memory, PartitionBasis
from .joins import JoinSpec, auto

__all__ = ["asof_join", "range_join", "overlap_join", "top_k_per", "dedupe", "aggregate_bucketed", "grouping_sets", "rolling", "rank_within", "join_chain"]

SALTS = 32


def asof_join(left: DataFrame, right: DataFrame, ts: str, by: str, payload: list[str]) -> DataFrame:
    """All ``left`` rows with ``payload`` of the latest ``right`` row of the same ``by`` at or before ``ts``.

    Of several rows at that time the one with the largest payload counts; without
    one, or with a null key or time, the payload is null.  Work is dealt by key and
    day, so a hot key spreads over its days; what earlier days carry in is one row
    for each key and day.
    """
    names = left.columns
    found = F.struct(F.col(ts).alias("_t"), *[F.col(c).alias(f"_{c}") for c in payload])
    r = right.where(F.col(ts).isNotNull() & F.col(by).isNotNull()).select(F.col(by), F.col(ts), found.alias("_found"), F.to_date(ts).alias("_day"))
    ends = r.groupBy(by, "_day").agg(F.max("_found").alias("_last"))
    days = ends.select(by, "_day").union(left.select(by, F.to_date(ts).alias("_day"))).where(F.col(by).isNotNull()).distinct()
    before = Window.partitionBy(by).orderBy("_day").rowsBetween(Window.unboundedPreceding, -1)
    carry = days.join(ends, [by, "_day"], "left").select(by, "_day", F.last("_last", ignorenulls=True).over(before).alias("_carry"))
    both = left.select(F.col(by), F.col(ts), F.to_date(ts).alias("_day"), F.lit(1).alias("_side"), F.struct(*names).alias("_row")).unionByName(r.withColumn("_side", F.lit(0)), allowMissingColumns=True)
    here = Window.partitionBy(by, "_day").orderBy(ts, "_side", "_found").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("_here", F.last("_found", ignorenulls=True).over(here)).where("_side = 1").select(F.col(by).alias("_by"), F.col("_day").alias("_on"), "_row", "_here")
    out = seen.join(carry, (F.col("_by") == F.col(by)) & (F.col("_on") == F.col("_day")), "left")
    best = F.when(F.col("_on").isNotNull() & F.col("_by").isNotNull(), F.coalesce("_here", "_carry"))
    return out.withColumn("_best", best).select("_row.*", *[F.col("_best")[f"_{c}"].alias(f"asof_{c}") for c in payload])


def _bin(x: Column, width: float) -> Column:
    return F.floor(x / F.lit(width)).cast("long")


def range_join(points: DataFrame, ranges: DataFrame, x: str, lo: str, hi: str, width: float) -> DataFrame:
    """Pairs with ``lo <= x < hi``: ranges are repeated for the bins they meet, and an equi-join on the bin is checked."""
    p = points.withColumn("_bin", _bin(F.col(x), width))
    r = ranges.where(F.col(lo) < F.col(hi)).withColumn("_at", F.explode(F.sequence(_bin(F.col(lo), width), _bin(F.col(hi), width))))
    return p.join(r, (F.col("_bin") == F.col("_at")) & (F.col(x) >= F.col(lo)) & (F.col(x) < F.col(hi))).drop("_bin", "_at")


def overlap_join(a: DataFrame, b: DataFrame, a_span: tuple[str, str], b_span: tuple[str, str], width: float) -> DataFrame:
    """Pairs of half-open intervals that meet; a pair is reported in the bin of the later begin only, so once."""
    (al, ah), (bl, bh) = a_span, b_span
    x = a.where(F.col(al) < F.col(ah)).withColumn("_x", F.explode(F.sequence(_bin(F.col(al), width), _bin(F.col(ah), width))))
    y = b.where(F.col(bl) < F.col(bh)).withColumn("_y", F.explode(F.sequence(_bin(F.col(bl), width), _bin(F.col(bh), width))))
    cond = (F.col("_x") == F.col("_y")) & (F.col(al) < F.col(bh)) & (F.col(bl) < F.col(ah)) & (F.col("_x") == _bin(F.greatest(al, bl), width))
    return x.join(y, cond).drop("_x", "_y")


def top_k_per(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    """First ``k`` rows of each group with their ``rank``; a first cut by salt keeps a hot group out of one task."""
    salt = F.pmod(F.xxhash64(*df.columns), F.lit(SALTS))
    first = df.withColumn("_salt", salt).withColumn("_n", F.row_number().over(Window.partitionBy(*by, "_salt").orderBy(*order))).where(F.col("_n") <= k).drop("_salt", "_n")
    return first.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def dedupe(df: DataFrame, keys: list[str], keep_by: list[str]) -> DataFrame:
    """One row per key: the smallest by ``keep_by``, then by all columns; an aggregate, so it combines before the shuffle."""
    rest = [c for c in df.columns if c not in keys and c not in keep_by]
    low = F.min(F.struct(*keep_by, *rest)).alias("_low")
    return df.groupBy(*keys).agg(low).select(*keys, *[F.col("_low")[c].alias(c) for c in (*keep_by, *rest)]).select(*df.columns)


def aggregate_bucketed(df: DataFrame, by: list[str], aggs: list[Column], basis: PartitionBasis) -> DataFrame:
    """Aggregate bucket by bucket: the exchange is on (bucket, keys), as that of a join on the same basis."""
    return df.groupBy(basis.bucket([F.col(c) for c in by]).alias("_bucket"), *by).agg(*aggs).drop("_bucket")


def grouping_sets(df: DataFrame, sets: list[list[str]], by: list[str], aggs: list[Column]) -> DataFrame:
    """Aggregates of several groupings in one pass."""
    return df.groupingSets([[F.col(c) for c in one] for one in sets], *by).agg(*aggs)


def rolling(df: DataFrame, by: list[str], order: list[Column], agg: Column, rows: int, name: str) -> DataFrame:
    """``agg`` over the current and the ``rows - 1`` rows before it."""
    return df.withColumn(name, agg.over(Window.partitionBy(*by).orderBy(*order).rowsBetween(1 - rows, 0)))


def rank_within(df: DataFrame, by: list[str], order: list[Column], kind: str = "rank") -> DataFrame:
    """``rank``, ``dense_rank``, ``row_number``, ``percent_rank`` or ``cume_dist`` in a column of that name."""
    return df.withColumn(kind, getattr(F, kind)().over(Window.partitionBy(*by).orderBy(*order)))


def join_chain(first: DataFrame, steps: list[tuple[DataFrame, str, str]], mem: Memory) -> DataFrame:
    """Joins one after another; each step's relation is the build side ``(relation, its key, key so far)``."""
    return reduce(lambda s, step: auto(step[0], s, JoinSpec((step[1],), (step[2],)), mem), steps, first)
