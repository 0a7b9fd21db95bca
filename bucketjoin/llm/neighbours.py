"""Approximate nearest neighbours by counting collisions of query-centred windows.

Every vector is projected on random lines; a block of vectors keeps each line's
values as a sorted array.  A query opens a window around its own value on each line
and widens all windows by a factor per round (virtual rehashing), counting how often
each vector falls into a window.  Vectors whose count reaches the threshold are
verified by their exact inner product.  Counting is linear in a block's rows, as an
exact scan is, at a fraction of its work; only the verified vectors are independent of it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

__all__ = ["CollisionIndex", "usable", "search", "exact_search"]


class CollisionIndex:
    """Sorted single-line projections of a block of vectors, counted for many queries at once.

    Largest inner product becomes smallest distance by one more component,
    ``sqrt(longest**2 - |x|**2)``, which is 0 for queries.  Lines come in orthonormal
    bases.  A line's sorted array is cut into cells of equal size, and the set of vectors
    before each cell is kept as a bitmap, so that a window is the difference of two
    bitmaps and the collisions of all vectors on all lines are summed 64 at a time.
    """

    def __init__(self, vectors: np.ndarray, longest: float, lines: int = 195, cells: int = 64, threshold: float = 0.5, verify: int | None = 500, start: float = 0.6, widen: float = 1.08, seed: int = 17):
        self.x, self.lines, self.verify, self.start, self.widen = vectors, lines, verify, start, widen
        n, d = vectors.shape
        self.need = max(1, int(np.ceil(threshold * lines)))
        if verify is None or n <= verify:
            return  # every vector is verified
        scale = longest or 1.0
        rest = np.sqrt(np.maximum(scale**2 - (vectors**2).sum(1), 0.0))
        rng = np.random.default_rng(seed)
        bases = [np.linalg.qr(rng.normal(size=(d + 1, d + 1)))[0] for _ in range(-(-lines // (d + 1)))]
        self.a = np.concatenate(bases, axis=1)[:, :lines] * np.sqrt(d + 1)
        p = (vectors @ self.a[:-1] + rest[:, None] * self.a[-1]) / scale
        edge = np.arange(0, n, -(-n // cells))
        #: Smallest value of each cell, line by line.
        self.low = np.ascontiguousarray(np.sort(p, axis=0)[edge].T)
        before = np.zeros((lines, len(edge) + 1, -(-n // 64) * 8), np.uint8)
        for j in range(lines):
            cell = np.searchsorted(self.low[j], p[:, j], side="right")
            before[j, :, : -(-n // 8)] = np.packbits(cell[None, :] <= np.arange(len(edge) + 1)[:, None], axis=1, bitorder="little")
        self.before = before.view(np.uint64)

    def _window(self, j: int, centre: np.ndarray, radius: float) -> np.ndarray:
        """Bitmaps of the vectors in the cells that touch the windows on line ``j``."""
        first = np.maximum(np.searchsorted(self.low[j], centre[:, j] - radius, side="right") - 1, 0)
        last = np.searchsorted(self.low[j], centre[:, j] + radius, side="right")
        return self.before[j, last] ^ self.before[j, np.minimum(first, last)]

    def _colliding(self, centre: np.ndarray, radius: float) -> np.ndarray:
        """Bitmap for each query of the vectors whose collisions reach the threshold; counts are kept as binary digits."""
        digit = [np.zeros((len(centre), self.before.shape[2]), np.uint64) for _ in range(self.lines.bit_length())]

        def add(v: np.ndarray, k: int) -> None:
            for i in range(k, len(digit)):
                carry = digit[i] & v
                digit[i] ^= v
                v = carry

        def three(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            u = a ^ b
            return u ^ c, (a & b) | (u & c)

        whole = self.lines - self.lines % 4
        for j in range(0, whole, 4):
            w = [self._window(i, centre, radius) for i in range(j, j + 4)]
            digit[0], x = three(digit[0], w[0], w[1])
            digit[0], y = three(digit[0], w[2], w[3])
            if len(digit) > 1:
                digit[1], z = three(digit[1], x, y)
                add(z, 2)
        for j in range(whole, self.lines):
            add(self._window(j, centre, radius), 0)
        above, equal = np.zeros_like(digit[0]), ~np.zeros_like(digit[0])
        for k in reversed(range(len(digit))):
            if self.need >> k & 1:
                equal &= digit[k]
            else:
                above |= equal & digit[k]
                equal &= ~digit[k]
        return above | equal

    def candidates(self, q: np.ndarray) -> list[np.ndarray]:
        """For each query the vectors that reach the collision threshold, at the first radius where ``verify`` do."""
        n = len(self.x)
        if self.verify is None or n <= self.verify:
            return [np.arange(n)] * len(q)
        centre = (q / np.sqrt((q**2).sum(1))[:, None]) @ self.a[:-1]
        out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(q)
        open_, radius = np.arange(len(q)), self.start
        while len(open_):
            hit = self._colliding(centre[open_], radius)
            enough = np.bitwise_count(hit).sum(1) >= self.verify
            for i in np.flatnonzero(enough).tolist():
                out[open_[i]] = np.flatnonzero(np.unpackbits(hit[i].view(np.uint8), bitorder="little")[:n])
            open_, radius = open_[~enough], radius * self.widen
        return out

    def nearest(self, q: np.ndarray, own: np.ndarray, ids: np.ndarray, k: int, queries: int = 64):
        """Per query the positions and scores of the best ``k`` candidates other than its own id; ties to the smaller id."""
        for lo in range(0, len(q), queries):
            part = q[lo : lo + queries]
            for i, c in enumerate(self.candidates(part)):
                c = c[ids[c] != own[lo + i]]
                score = (self.x[c] * part[i]).sum(1)
                best = np.lexsort((ids[c], -score))[:k]
                yield c[best], score[best]


def usable(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """``id, v, d`` of vectors that take part: not null, not zero, all components finite; ``d`` is their length."""
    v = F.transform(F.col(vec_col), lambda x: x.cast("double"))
    src = df.select(F.col(id_col).cast("long").alias("id"), v.alias("v")).where(F.col("v").isNotNull() & (F.size("v") > 0) & F.col("id").isNotNull())
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("v", lambda x: x != 0)
    return src.where(F.coalesce(fine, F.lit(False))).withColumn("d", F.size("v"))


_OUT = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])


def _matrix(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    col = t.column("v").combine_chunks()
    col = col.chunk(0) if isinstance(col, pa.ChunkedArray) else col
    return t.column("id").to_numpy(), col.flatten().to_numpy(zero_copy_only=False).reshape(len(t), -1)


def search(base: DataFrame, queries: DataFrame, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", block_rows: int = 16384, query_rows: int = 1024, **index) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` largest inner products found for each query.

    Rows are hashed into blocks; every block of vectors builds its index once per
    block of queries and answers it, so a task holds one block of each, whatever the
    table's size.  The best ``k`` of all blocks are ranked per query.  A query's own
    id is never its neighbour; ids that repeat are candidates each, and a repeated query
    is answered once for each of its rows' neighbours together.  Null, zero and
    non-finite vectors take no part; vectors of different lengths are never compared;
    an empty table gives no rows.  ``verify`` vectors at least are verified per query and
    block, whatever the block's size; ``verify=None`` verifies all, which is exact.
    """
    rows, asked = usable(base, id_col, vec_col), usable(queries, id_col, vec_col)
    stats = rows.agg(F.count("*").alias("n"), F.max(F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))).alias("longest")).first()
    n_q = asked.count()
    blocks, groups = max(1, -(-stats.n // block_rows)), max(1, -(-n_q // query_rows))
    longest = float(stats.longest or 1.0)
    spread = lambda n, seed: F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(n)).cast("int")
    all_of = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = rows.withColumn("b", spread(blocks, 1)).withColumn("g", all_of(groups))
    right = asked.withColumn("g", spread(groups, 2)).withColumn("b", all_of(blocks))

    def answer(a: pa.Table, b: pa.Table) -> pa.Table:
        if not len(a) or not len(b):
            return _OUT.empty_table()
        ids, x = _matrix(a)
        q_ids, q = _matrix(b)
        idx = CollisionIndex(x, longest, **index)
        at, score = zip(*idx.nearest(q, q_ids, ids, k), strict=True)
        own = np.repeat(q_ids, [len(c) for c in at])
        return pa.Table.from_arrays([pa.array(own), pa.array(ids[np.concatenate(at)]), pa.array(np.concatenate(score))], schema=_OUT)

    found = left.groupBy("d", "b", "g").cogroup(right.groupBy("d", "b", "g")).applyInArrow(answer, "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def exact_search(ids: np.ndarray, x: np.ndarray, query_ids: np.ndarray, k: int) -> dict[int, list[int]]:
    """Brute force, to measure recall."""
    out = {}
    for own in query_ids.tolist():
        s = (x * x[np.flatnonzero(ids == own)[0]]).sum(1)
        s[ids == own] = -np.inf
        out[own] = ids[np.lexsort((ids, -s))[:k]].tolist()
    return out
