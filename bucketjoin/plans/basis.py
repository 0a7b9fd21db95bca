"""Partition basis: which range of hash values belongs to which bucket."""

from __future__ import annotations

import bisect
import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import DOMAIN, hash_of

__all__ = ["Memory", "PartitionBasis", "min_buckets", "tune_buckets", "bucket_sizes", "split_oversized", "rehash"]


@dataclass(frozen=True)
class Memory:
    """Rows that fit in memory, and the space a hash table needs per row of data."""

    rows: int
    fudge: float = 1.2

    def fits(self, rows: int) -> bool:
        return rows * self.fudge <= self.rows


@dataclass(frozen=True)
class PartitionBasis:
    """Rising cut points in the hash domain; bucket ``i`` ends before cut ``i`` and the last bucket takes the rest."""

    cuts: tuple[int, ...]
    kind: str = "wide"
    seed: int = 0

    @staticmethod
    def equal(n: int, kind: str = "wide", seed: int = 0) -> PartitionBasis:
        return PartitionBasis(tuple(-(-DOMAIN * i // n) for i in range(1, n)), kind, seed)

    @staticmethod
    def with_resident(share: float, n: int, kind: str = "wide", seed: int = 0) -> PartitionBasis:
        """Bucket 0 takes ``share`` of the domain, ``n`` equal buckets the rest."""
        first = int(share * DOMAIN)
        if n <= 0 or share >= 1:
            return PartitionBasis((), kind, seed)
        return PartitionBasis(tuple(first + (DOMAIN - first) * i // n for i in range(n)), kind, seed)

    @property
    def n(self) -> int:
        return len(self.cuts) + 1

    def hash(self, keys: list[Column]) -> Column:
        return hash_of(keys, self.kind, self.seed)

    def bucket(self, keys: list[Column]) -> Column:
        """Bucket number; a null key goes to bucket 0, where outer joins find it."""
        h = self.hash(keys)
        if not self.cuts:
            out = F.lit(0)
        elif self.cuts == PartitionBasis.equal(self.n).cuts:
            x = h * F.lit(self.n)
            out = F.shiftright(x, 32).cast("int")
        else:
            out = _search(h, list(self.cuts), 0)
        some_null = F.lit(False)
        for k in keys:
            some_null = some_null | k.isNull()
        return F.when(some_null, F.lit(0)).otherwise(out)

    def index(self, h: int) -> int:
        return bisect.bisect_right(self.cuts, h)


def _search(h: Column, cuts: list[int], base: int) -> Column:
    """Binary search over the cut points, as nested conditions."""
    if not cuts:
        return F.lit(base)
    mid = len(cuts) // 2
    return F.when(h < F.lit(cuts[mid]), _search(h, cuts[:mid], base)).otherwise(_search(h, cuts[mid + 1 :], base + mid + 1))


def min_buckets(rows: int, mem: Memory) -> int:
    """Fewest equal buckets whose hash tables fit."""
    return max(1, math.ceil(rows * mem.fudge / mem.rows))


def tune_buckets(sizes: dict[int, int], mem: Memory) -> dict[int, int]:
    """Group small buckets into memory-sized units: largest first, into the first unit with room."""
    room: list[float] = []
    unit: dict[int, int] = {}
    for b, n in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        need = n * mem.fudge
        at = next((i for i, r in enumerate(room) if r >= need), None)
        if at is None:
            at = len(room)
            room.append(float(mem.rows))
        room[at] -= need
        unit[b] = at
    return unit


def bucket_sizes(df: DataFrame, keys: list[str], basis: PartitionBasis) -> DataFrame:
    """``bucket_id, n_rows``: one row per bucket that holds any."""
    return df.groupBy(basis.bucket([F.col(k) for k in keys]).alias("bucket_id")).agg(F.count("*").alias("n_rows"))


def split_oversized(df: DataFrame, keys: list[str], basis: PartitionBasis, mem: Memory, depth: int = 6) -> tuple[PartitionBasis, set[int]]:
    """Halve the ranges of buckets too large for memory until they fit.

    Only sizes reach the driver, one number per bucket.  Returns the final basis
    and the buckets that duplicates keep too large, which need block loops.
    """
    for _ in range(depth):
        sizes = {r.bucket_id: r.n_rows for r in bucket_sizes(df, keys, basis).collect()}
        edges = [0, *basis.cuts, DOMAIN]
        more = {(edges[b] + edges[b + 1]) // 2 for b, n in sizes.items() if not mem.fits(n) and edges[b + 1] - edges[b] > 1}
        more -= set(basis.cuts)
        if not more:
            break
        basis = PartitionBasis(tuple(sorted({*basis.cuts, *more})), basis.kind, basis.seed)
    sizes = {r.bucket_id: r.n_rows for r in bucket_sizes(df, keys, basis).collect()}
    return basis, {b for b, n in sizes.items() if not mem.fits(n)}


def rehash(df: DataFrame, keys: list[str], basis: PartitionBasis, mem: Memory, seeds: tuple[int, ...] = (0, 1, 2)) -> tuple[PartitionBasis, bool]:
    """Cut everything again with another hash and, where none helps, more buckets: the costly remedy. Returns whether all buckets fit."""
    for n in (basis.n, basis.n * 2, basis.n * 4):
        for seed in seeds:
            new = PartitionBasis.equal(n, basis.kind if basis.kind != "identity" else "portable", seed)
            if mem.fits(bucket_sizes(df, keys, new).agg(F.max("n_rows")).first()[0] or 0):
                return new, True
    return new, False
