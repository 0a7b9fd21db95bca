"""Equi-join methods over one bucket basis.

A key lies in exactly one bucket, so the join of two tables is the union of the
joins of equal buckets for every join type.  Null keys go to bucket 0.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.basis import Memory, PartitionBasis, min_buckets, split_oversized
from . import filters

__all__ = ["JoinSpec", "staged", "partition_first", "resident_bucket", "sort_merge", "sort_merge_materialized", "drop_materialized", "hashed_loops", "nested_loops", "index_loops", "engine_default", "auto", "METHODS"]

_S_KEPT = {"right", "full", "right_anti"}
_RESIDENT = ("inner", "left", "right", "full", "left_semi", "left_anti")
MAX_BLOCKS = 64
_STORED: list[str] = []


@dataclass(frozen=True)
class JoinSpec:
    """Key columns of the smaller input ``r`` and of ``s``, and the join type (``r`` is the left side)."""

    rkeys: tuple[str, ...]
    skeys: tuple[str, ...]
    how: str = "inner"
    null_safe: bool = False


def _join(r: DataFrame, s: DataFrame, spec: JoinSpec, extra=None) -> DataFrame:
    cond = F.lit(True) if extra is None else extra
    for a, b in zip(spec.rkeys, spec.skeys, strict=True):
        cond = cond & (r[a].eqNullSafe(s[b]) if spec.null_safe else r[a] == s[b])
    return r.join(s, cond, spec.how)


def _filtered(r: DataFrame, s: DataFrame, spec: JoinSpec, bits: int) -> DataFrame:
    """``s`` without rows that cannot join, where losing them is allowed."""
    if not bits or spec.how in _S_KEPT or spec.null_safe:
        return s
    return filters.apply(s, list(spec.skeys), filters.build(r, list(spec.rkeys), bits))


def _columns(r: DataFrame, s: DataFrame, spec: JoinSpec) -> list[str]:
    return r.columns if spec.how in ("left_semi", "left_anti") else r.columns + s.columns


def _cut(df: DataFrame, keys: tuple[str, ...], basis: PartitionBasis, name: str) -> DataFrame:
    return df.withColumn(name, basis.bucket([F.col(k) for k in keys]))


def _bucket_join(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """Join of equal buckets with a hash table on ``r``.

    The engine builds on the right side only for semi and anti joins, so there the
    table holds the distinct keys of ``s``, all that these joins ask of it.
    """
    if spec.how in ("left_semi", "left_anti"):
        keys = s.select("_sb", *spec.skeys).distinct()
        return _join(r, keys.hint("shuffle_hash"), spec, r["_rb"] == keys["_sb"])
    return _join(r.hint("shuffle_hash"), s, spec, r["_rb"] == s["_sb"])


def _resident_join(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """Join with ``r`` resident in every task; ``s`` is not exchanged for any join type.

    A copy of ``r`` can't tell which of its rows met nothing anywhere.  Where that is
    asked, the keys met are gathered (no more than ``r`` has) and ``r`` is compared with them.
    """
    here = F.broadcast(r)
    if spec.how in ("inner", "right"):
        return _join(here, s, spec)
    keys = r.select(*spec.rkeys)
    met = _join(s.select(*spec.skeys), F.broadcast(keys), JoinSpec(spec.skeys, spec.rkeys, "left_semi", spec.null_safe)).distinct()
    if spec.how in ("left_semi", "left_anti"):
        return _join(r, met.hint("shuffle_hash"), spec)
    alone = _join(r, met.hint("shuffle_hash"), JoinSpec(spec.rkeys, spec.skeys, "left_anti", spec.null_safe))
    alone = alone.select(*r.columns, *[F.lit(None).cast(f.dataType).alias(f.name) for f in s.schema.fields])
    return _join(here, s, JoinSpec(spec.rkeys, spec.skeys, "inner" if spec.how == "left" else "right", spec.null_safe)).unionAll(alone)


def engine_default(r, s, spec, mem=None, bits: int = 0, **_) -> DataFrame:
    """Whatever the engine chooses by itself: the baseline of all methods."""
    return _join(r, _filtered(r, s, spec, bits), spec)


def partition_first(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory, bits: int = 0, basis: PartitionBasis | None = None, r_rows: int | None = None) -> DataFrame:
    """Cut both inputs completely, then join bucket by bucket with a hash table on ``r``.

    The exchange on (bucket, keys) is the barrier between the phases; adaptive
    execution groups small buckets, so the buckets may be many.
    """
    s = _filtered(r, s, spec, bits)
    basis = basis or PartitionBasis.equal(min_buckets(r.count() if r_rows is None else r_rows, mem))
    rb, sb = _cut(r, spec.rkeys, basis, "_rb"), _cut(s, spec.skeys, basis, "_sb")
    return _bucket_join(rb, sb, spec).select(*_columns(r, s, spec))


def staged(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory, bits: int = 0, r_rows: int | None = None) -> DataFrame:
    """One memory-sized range of hash values per pass; rows of other ranges are passed over and read again."""
    s = _filtered(r, s, spec, bits)
    passes = min_buckets(r.count() if r_rows is None else r_rows, mem)
    if passes > MAX_BLOCKS:
        raise ValueError(f"{passes} passes: staged joins suit inputs of a few times the memory")
    basis = PartitionBasis.equal(passes)
    rb, sb = _cut(r, spec.rkeys, basis, "_rb"), _cut(s, spec.skeys, basis, "_sb")
    done = [_bucket_join(rb.where(F.col("_rb") == i), sb.where(F.col("_sb") == i), spec).select(*_columns(r, s, spec)) for i in range(passes)]
    return reduce(DataFrame.unionAll, done)


def resident_bucket(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory, bits: int = 0, r_rows: int | None = None) -> DataFrame:
    """Bucket 0 stays in memory and joins without a shuffle while the rest is cut.

    Its share leaves one page for each other bucket; its size is bounded by the
    memory, and checked before it is broadcast.
    """
    s = _filtered(r, s, spec, bits)
    n = r.count() if r_rows is None else r_rows
    need = n * mem.fudge
    others = 0 if need <= mem.rows else max(1, -(-int(need - mem.rows) // max(mem.rows - 1, 1)))
    share = 1.0 if not others else max(0.0, (mem.rows - others) / need)
    basis = PartitionBasis.with_resident(share, others)
    rb, sb = _cut(r, spec.rkeys, basis, "_rb"), _cut(s, spec.skeys, basis, "_sb")
    cols = _columns(r, s, spec)
    r0, s0 = rb.where("_rb = 0"), sb.where("_sb = 0")
    if spec.how in _RESIDENT and r0.count() * mem.fudge <= 1.2 * mem.rows:
        head = _resident_join(r0.drop("_rb"), s0.drop("_sb"), spec).select(*cols)
    elif others:  # bucket 0 is beyond the memory: it is cut like the others
        return _bucket_join(rb, sb, spec).select(*cols)
    else:
        return _bucket_join(r0, s0, spec).select(*cols)
    if not others:
        return head
    return head.unionAll(_bucket_join(rb.where("_rb > 0"), sb.where("_sb > 0"), spec).select(*cols))


def sort_merge(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory | None = None, bits: int = 0, **_) -> DataFrame:
    """Sort both inputs by key and merge; the last merge of the sorted runs is part of the join."""
    return _join(r.hint("merge"), _filtered(r, s, spec, bits), spec)


def sort_merge_materialized(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory | None = None, bits: int = 0, buckets: int = 8, **_) -> DataFrame:
    """Write both inputs sorted, in buckets of the keys, and merge the stored tables without another exchange.

    The tables stay in the warehouse until :func:`drop_materialized`.
    """
    spark = r.sparkSession
    stored = []
    for side, keys in ((r, spec.rkeys), (_filtered(r, s, spec, bits), spec.skeys)):
        name = f"sorted_{uuid.uuid4().hex}"
        side.repartition(buckets, *keys).write.bucketBy(buckets, *keys).sortBy(*keys).format("parquet").saveAsTable(name)
        _STORED.append(name)
        stored.append(spark.table(name))
    return _join(stored[0].hint("merge"), stored[1], spec)


def drop_materialized(spark: SparkSession) -> None:
    """Remove the sorted tables of all materialized joins so far."""
    while _STORED:
        spark.sql(f"DROP TABLE IF EXISTS {_STORED.pop()}")


def hashed_loops(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory, bits: int = 0, r_rows: int | None = None) -> DataFrame:
    """Memory-sized blocks of ``r``, each a hash table that all of ``s`` is scanned against.

    With a bit vector the roles are swapped: ``s`` filters ``r``, which saves blocks.
    Blocks are cut by a hash of the whole row, so that duplicates of a key spread.
    """
    if spec.how in ("right", "full"):  # rows of s without a partner are found once, against all keys of r
        inner = hashed_loops(r, s, JoinSpec(spec.rkeys, spec.skeys, "inner" if spec.how == "right" else "left", spec.null_safe), mem, 0, r_rows)
        keys = r.select(*spec.rkeys).distinct()
        alone = _join(s, keys, JoinSpec(spec.skeys, spec.rkeys, "left_anti", spec.null_safe))
        return inner.unionAll(alone.select(*[F.lit(None).cast(f.dataType).alias(f.name) for f in r.schema.fields], *s.columns))
    if spec.how not in ("inner", "left", "left_semi", "left_anti"):
        raise ValueError(f"no block loops for {spec.how}")
    if bits and not spec.null_safe and spec.how in ("inner", "left_semi"):
        r = filters.apply(r, list(spec.rkeys), filters.build(s, list(spec.skeys), bits))
        r_rows = None
    blocks = min_buckets(r.count() if r_rows is None else r_rows, mem)
    if blocks > MAX_BLOCKS:
        raise ValueError(f"{blocks} scans of the larger input: use another method")
    rb = r.withColumn("_block", F.pmod(F.xxhash64(*[F.col(c) for c in r.columns]), F.lit(blocks)))
    if spec.how == "left":  # each row of r is in one block and meets all of s
        return reduce(DataFrame.unionAll, [_join(rb.where(F.col("_block") == i).hint("shuffle_hash"), s, spec).select(*_columns(r, s, spec)) for i in range(blocks)])
    if spec.how in ("left_semi", "left_anti"):
        s = s.select(*spec.skeys).distinct()
        return reduce(DataFrame.unionAll, [_join(rb.where(F.col("_block") == i), s.hint("shuffle_hash"), spec).select(*r.columns) for i in range(blocks)])
    cols = _columns(r, s, spec)
    sizes = {x["_block"]: x["count"] for x in rb.groupBy("_block").count().collect()}  # one row for each of at most MAX_BLOCKS
    # equal rows fall in one block, which can go beyond the memory: only a block counted to fit is sent to every task
    hint = lambda d, i: F.broadcast(d) if sizes.get(i, 0) <= min(1.2 * mem.rows, 5_000_000) else d.hint("shuffle_hash")
    return reduce(DataFrame.unionAll, [_join(hint(rb.where(F.col("_block") == i), i), s, spec).select(*cols) for i in range(blocks)])


def nested_loops(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory | None = None, most_pairs: int = 500_000_000, **_) -> DataFrame:
    """Compare all rows: the conceptual baseline, refused where it would not end."""
    if r.count() * s.count() > most_pairs:
        raise ValueError("too many pairs for plain loops")
    return _join(r.hint("shuffle_replicate_nl"), s, spec)


def index_loops(keys: DataFrame, clustered: DataFrame, spec: JoinSpec, most_keys: int = 10_000) -> DataFrame:
    """Fetch the rows of a key-clustered table for a few keys: an IN list prunes files and row groups."""
    found = [x[0] for x in keys.select(*spec.rkeys).distinct().limit(most_keys + 1).collect()]
    if len(found) > most_keys:
        return _join(keys, clustered, spec)
    return _join(F.broadcast(keys), clustered.where(F.col(spec.skeys[0]).isin(found)), spec)


def overflow_join(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory, basis: PartitionBasis) -> DataFrame:
    """Partition-first with overflow handling: ranges that are too large are halved from the sizes of ``r``
    before ``s`` is cut; buckets that duplicates keep too large are joined by block loops."""
    basis, loops = split_oversized(r, list(spec.rkeys), basis, mem)
    rb, sb = _cut(r, spec.rkeys, basis, "_rb"), _cut(s, spec.skeys, basis, "_sb")
    cols = _columns(r, s, spec)
    fine_r, fine_s = (rb.where(~F.col("_rb").isin(sorted(loops))), sb.where(~F.col("_sb").isin(sorted(loops)))) if loops else (rb, sb)
    out = _bucket_join(fine_r, fine_s, spec).select(*cols)
    if loops:
        hot_r, hot_s = rb.where(F.col("_rb").isin(sorted(loops))).drop("_rb"), sb.where(F.col("_sb").isin(sorted(loops))).drop("_sb")
        out = out.unionAll(hashed_loops(hot_r, hot_s, spec, mem).select(*cols))
    return out


def auto(r: DataFrame, s: DataFrame, spec: JoinSpec, mem: Memory, bits: int = 0, **_) -> DataFrame:
    """The resident bucket where ``r`` is within a wide range of the memory, else a complete cut."""
    n = r.count()
    method = resident_bucket if n * mem.fudge <= 50 * mem.rows else partition_first
    return method(r, s, spec, mem, bits=bits, r_rows=n)


METHODS = {
    "staged": staged, "partition_first": partition_first, "resident_bucket": resident_bucket, "sort_merge": sort_merge, "sort_merge_materialized": sort_merge_materialized,
    "hashed_loops": hashed_loops, "nested_loops": nested_loops, "engine_default": engine_default, "auto": auto,
}
