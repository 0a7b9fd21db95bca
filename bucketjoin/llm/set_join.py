"""Exact Jaccard join of word-shingle sets by partitioning the universe of shingles.

Sets fall in bands of size, [2^k, 2^(k+1)).  Each band hashes the universe into
segments, and a set falls apart into one subset per segment.  A set also takes part
in the band below where its smallest partners can be.  Two sets that reach the
similarity differ in at most H shingles, so they disagree in at most H subsets:

* wide bands index whole subsets.  Every set has to look up only H + 1 of them, if
  all sets choose in one order;
* narrow bands index whole subsets and, as one-deletion neighbourhood, each subset
  with one shingle left out.  Looking up a whole subset answers for one difference,
  looking up its neighbourhood too for two; a set needs H + 1 in sum.

The allocation is by cost: the index is counted first, and each set takes its rarest
subsets.  A subset that no other set has costs nothing, so a set with more than H
of them has no partner and leaves.  Pairs that meet in a chosen subset are candidates.
They pass an exact bound on small bitmaps and are then verified on their words.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blobs import deal, packed, sorted_runs, target, unpacked
from .components import connected_components
from .shared import drop, lean, parts, stage
from .textbytes import chunks, mix, shingles, text_column, words

__all__ = ["near_duplicates", "shingle_sets", "allocate_wide", "allocate_narrow", "word_shingles", "set_bits", "most_shared"]

_U = np.uint64
#: Bands whose sets have fewer than ``2 ** NARROW`` shingles use one-deletion neighbourhoods; fixed with the hash.
NARROW = 6
#: Bytes of text whose entries are exchanged together.
GROUP = 4 << 20
#: A subset that so many sets of one group hold is not sent on to be counted; it counts as most frequent.
LOCAL_HOT = 64
#: Entries of a partition that are sorted and counted at a time.
SLICE = 500_000
#: Rounds in which a group is linked to one of its members, before the pairs left across components.
STARS = 2
_HOT = 255
_LOW40 = _U((1 << 40) - 1)
_ROW = "p int, chunk long, kind byte, a binary, b binary, c binary, d binary, e binary, f binary"
_HEAD, _WIDE, _NARROW_ROW, _COUNTED, _COUNTED_NARROW = range(5)


def shingle_sets(data: np.ndarray, offs: np.ndarray, k: int = 5) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingle hashes, grouped by document; their documents; and the size of each set."""
    _, _, h, doc = words(data, offs)
    s, of = shingles(h, doc, len(offs) - 1, k)
    order = np.lexsort((s, of))
    s, of = s[order], of[order]
    if len(s):
        keep = np.ones(len(s), bool)
        keep[1:] = (s[1:] != s[:-1]) | (of[1:] != of[:-1])
        s, of = s[keep], of[keep]
    return s, of, np.bincount(of, minlength=len(offs) - 1)


def _set_ids(s: np.ndarray, size: np.ndarray) -> np.ndarray:
    """64-bit identity of each set: equal sets, equal ids."""
    begin = np.concatenate(([0], np.cumsum(size)))
    total = np.concatenate(([_U(0)], np.cumsum(mix(s ^ _U(0x5851F42D4C957F2D)))))
    return mix((total[begin[1:]] - total[begin[:-1]]) ^ (size.astype(np.uint64) << _U(40)))


def _band(n: np.ndarray) -> np.ndarray:
    return np.frexp(np.maximum(n, 1).astype(np.float64))[1] - 1


def _differences(n: np.ndarray, band: np.ndarray) -> np.ndarray:
    """Most shingles by which a set of ``n`` can differ from a partner it has to find in ``band``."""
    top = (1 << (band + 1)) - 1
    return (n + np.where(_band(n) == band, 4 * n // 3, top)) // 7


def _segments(band: np.ndarray) -> np.ndarray:
    top = (1 << (band + 1)) - 1
    return np.where(band < NARROW, (top + 4 * top // 3) // 7 + 1, 2 << band)


def _places(n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places to be indexed: set and band, the own band of each set and the one below where partners can be."""
    own = _band(n)
    low = (n > 0) & (own > 0) & (n <= 4 * ((1 << own) - 1) // 3)
    which = np.concatenate((np.flatnonzero(n > 0), np.flatnonzero(low)))
    band = np.concatenate((own[n > 0], own[low] - 1))
    order = np.argsort(which, kind="stable")
    return which[order], band[order]


def _cells(s: np.ndarray, size: np.ndarray, which: np.ndarray, band: np.ndarray):
    """Shingles of each place sorted by subset: hash, place, segment."""
    begin = np.cumsum(size) - size
    n = size[which]
    at = np.repeat(begin[which] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    place = np.repeat(np.arange(len(which)), n)
    x = s[at]
    h = mix(x + (band[place].astype(np.uint64) + _U(1)) * _U(0x9E3779B97F4A7C15))
    seg = ((h >> _U(32)) * _segments(band)[place].astype(np.uint64) >> _U(32)).astype(np.int64)
    order = np.argsort(place << 20 | seg, kind="stable")
    return mix(x[order] ^ _U(0x2545F4914F6CDD1D)), place[order], seg[order]


def _key(content: np.ndarray, band: np.ndarray, seg: np.ndarray) -> np.ndarray:
    return mix(content ^ mix((band.astype(np.uint64) << _U(32)) + seg.astype(np.uint64) + _U(1)))


def _indexed(s: np.ndarray, size: np.ndarray, which: np.ndarray, band: np.ndarray):
    """Index entries of the places: key and place of the wide ones; key, place and tag of the narrow ones; what each place needs.

    The need of a wide place is how many of its subsets it may leave out; of a
    narrow one its number of segments (times 256) and the sum it has to reach.  A tag is
    the segment, plus 64 where a shingle is left out.
    """
    piece, place, seg = _cells(s, size, which, band)
    wide = band >= NARROW
    need = np.where(wide, 0, _segments(band) << 8 | (_differences(size[which], band) + 1))
    head = np.ones(len(place), bool)
    head[1:] = (place[1:] != place[:-1]) | (seg[1:] != seg[:-1])
    at = np.flatnonzero(head)
    content = np.add.reduceat(piece, at) if len(at) else np.zeros(0, np.uint64)
    of = place[at]
    whole = _key(content, band[of], seg[at])
    filled = np.bincount(of, minlength=len(which))
    need = np.where(wide, np.maximum(filled - _differences(size[which], band) - 1, 0), need)
    w = wide[of]
    cell = np.cumsum(head) - 1
    t = ~wide[place]
    left = _key((content[cell] - piece)[t], band[place[t]], seg[t])
    # narrow subsets count where they are empty, too
    narrow = np.flatnonzero(~wide)
    m = _segments(band)[narrow]
    all_place = np.repeat(narrow, m)
    all_seg = np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
    full = np.unique(of[~w] << 8 | seg[at][~w])
    empty = ~np.isin(all_place << 8 | all_seg, full)
    e_place, e_seg = all_place[empty], all_seg[empty]
    none = _key(np.zeros(len(e_place), np.uint64), band[e_place], e_seg)
    key = np.concatenate((whole[~w], none, left))
    owner = np.concatenate((of[~w], e_place, place[t]))
    tag = np.concatenate((seg[at][~w], e_seg, seg[t] | 64)).astype(np.uint8)
    return (whole[w], of[w]), (key, owner, tag), need


def _hot_keys(key: np.ndarray) -> np.ndarray:
    k = np.sort(key)
    at = np.flatnonzero(k[LOCAL_HOT - 1 :] == k[: len(k) - LOCAL_HOT + 1]) if len(k) >= LOCAL_HOT else np.zeros(0, np.int64)
    return np.unique(k[at])


def _batch(p, chunk, kind, cols) -> pa.RecordBatch:
    n = len(p)
    cols = [*cols, *[pa.nulls(n, pa.binary())] * (6 - len(cols))]
    return pa.RecordBatch.from_arrays(
        [pa.array(p, pa.int32()), pa.array(np.broadcast_to(np.asarray(chunk, np.int64), n)), pa.array(np.full(n, kind, np.int8)), *cols],
        names=["p", "chunk", "kind", "a", "b", "c", "d", "e", "f"],
    )


def _one(values: np.ndarray) -> pa.Array:
    return packed(values, np.array([0, len(values)]))


def _entries(partitions: int):
    """Texts to packed index entries, dealt by key, and a head for each group with its sets."""

    def of_group(ids: pa.Array, data: np.ndarray, offs: np.ndarray, chunk: int) -> Iterator[pa.RecordBatch]:
        sets, sizes = [], []
        for _, _, d, o in chunks(data, offs):
            s, _, n = shingle_sets(d, o)
            sets.append(s)
            sizes.append(n)
        s, size = np.concatenate(sets), np.concatenate(sizes).astype(np.int64)
        sid = _set_ids(s, size)
        null = np.asarray(ids.is_null())
        # equal sets of a group are indexed once, rows without an id not at all
        _, first = np.unique(sid + null.astype(np.uint64), return_index=True)
        mine = np.zeros(len(size), bool)
        mine[first] = True
        which, band = _places(np.where(mine & ~null, size, 0))
        slot_need = np.zeros(len(which), np.int64)
        home = chunk % partitions
        lo = 0
        cost = np.cumsum(size[which])
        while lo < len(which):  # places in runs whose arrays stay small
            hi = max(lo + 1, int(np.searchsorted(cost, cost[lo] + 200_000)))
            wide, narrow, slot_need[lo:hi] = _indexed(s, size, which[lo:hi], band[lo:hi])
            parts_.append((wide[0], (wide[1] + lo).astype(np.uint16), narrow[0], (narrow[1] + lo).astype(np.uint16), narrow[2]))
            lo = hi
        info = np.where(band < NARROW, 1 << 31, 0) | slot_need
        head = [ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64), size, sid, null.astype(np.uint8), which.astype(np.uint32), info.astype(np.uint32)]
        yield _batch([home], chunk, _HEAD, [_one(x) for x in head])
        wk, wo, nk, no, nt = (np.concatenate([x[i] for x in parts_]) if parts_ else np.zeros(0, t) for i, t in enumerate((np.uint64, np.uint16, np.uint64, np.uint16, np.uint8)))
        parts_.clear()
        for kind, key, cols in ((_WIDE, wk, [wo]), (_NARROW_ROW, nk, [no, nt])):
            if not len(key):
                continue
            hot = _hot_keys(key)
            if len(hot):
                is_hot = hot[np.minimum(np.searchsorted(hot, key), len(hot) - 1)] == key
                tp = target(hot, partitions)
                marks = [np.full(len(hot), 0xFFFF, np.uint16), np.zeros(len(hot), np.uint8)][: len(cols)]
                sent = [_named(key[is_hot], partitions), cols[0][is_hot], np.full(int(is_hot.sum()), _HOT, np.uint8), *(c[is_hot] for c in cols[1:])]
                yield _batch([home], chunk, _COUNTED if kind == _WIDE else _COUNTED_NARROW, [_one(x) for x in sent])
                key, cols = np.concatenate((key[~is_hot], hot)), [np.concatenate((c[~is_hot], m)) for c, m in zip(cols, marks, strict=True)]
                tp = np.concatenate((target(key[: len(key) - len(hot)], partitions), tp))
            else:
                tp = target(key, partitions)
            p, packs = deal(tp, [(key & _U(0xFFFFFFFF)).astype(np.uint32), (key >> _U(32)).astype(np.uint8), *cols])
            yield _batch(p, chunk, kind, packs)

    parts_: list = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = TaskContext.get()
        seq = (ctx.partitionId() if ctx else 0) << 32
        for b in batches:
            data, offs = text_column(b, "text")
            lo = 0
            for g_lo, g_hi, d, o in chunks(data, offs, GROUP):
                for lo in range(g_lo, g_hi, 30_000):  # two places for each set at most, numbered in 16 bits
                    hi = min(lo + 30_000, g_hi)
                    a, e = o[lo - g_lo], o[hi - g_lo]
                    yield from of_group(b.column(0).slice(lo, hi - lo), d[a:e], o[lo - g_lo : hi - g_lo + 1] - a, seq)
                    seq += 1

    return run


def _named(key: np.ndarray, partitions: int) -> np.ndarray:
    """Key as it is known after the exchange: partition and the 40 bits that were sent."""
    return target(key, partitions).astype(np.uint64) << _U(40) | (key & _LOW40)


def _count(partitions: int):
    """Counts the sets of each key and sends repeated entries back to their group with the count's logarithm."""

    def counted(k: int, chunk: np.ndarray, key: np.ndarray, cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        order, bounds = sorted_runs(key)
        if not len(order):
            return
        size = np.diff(bounds)
        marked = np.maximum.reduceat(cols[0][order] == 0xFFFF, bounds[:-1])
        level = np.where(marked, _HOT, np.minimum(np.floor(4 * np.log2(size)), _HOT - 1)).astype(np.uint8)
        keep = np.repeat((size > 1) | marked, size)
        at, f = order[keep], np.repeat(level, size)[keep]
        real = cols[0][at] != 0xFFFF
        at, f = at[real], f[real]
        if not len(at):
            return
        c, code = np.unique(chunk[at], return_inverse=True)
        _, packs = deal(code, [key[at], cols[0][at], f, *(x[at] for x in cols[1:])])
        yield _batch((c % partitions).astype(np.int32), c, _COUNTED if k == _WIDE else _COUNTED_NARROW, packs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: dict[int, list] = {_WIDE: [], _NARROW_ROW: []}
        for b in batches:
            kind = b.column(2).to_numpy()
            passed = (kind == _HEAD) | (kind >= _COUNTED)
            if passed.any():
                yield b.filter(pa.array(passed))
            for k, rows in got.items():
                part = b.filter(pa.array(kind == k))
                if part.num_rows:
                    low, n = unpacked(part.column(3), np.uint32)
                    high, _ = unpacked(part.column(4), np.uint8)
                    cols = [unpacked(part.column(5), np.uint16)[0], *([unpacked(part.column(6), np.uint8)[0]] if k == _NARROW_ROW else [])]
                    p = part.column(0).to_numpy()
                    key = np.repeat(p.astype(np.uint64) << _U(40), n) | high.astype(np.uint64) << _U(32) | low
                    rows.append((np.repeat(part.column(1).to_numpy(), n), key, *cols))
        for k, rows in got.items():
            if not rows:
                continue
            every = [np.concatenate(c) for c in zip(*rows, strict=True)]
            rows.clear()
            slices = -(-len(every[1]) // SLICE)
            for i in range(slices):  # whole keys, a share at a time, so that what sorting takes stays small
                mine = np.flatnonzero((every[1] & _LOW40) % _U(slices) == i)
                chunk, key, *cols = (c[mine] for c in every)
                yield from counted(k, chunk, key, cols)

    return run


def allocate_wide(place: np.ndarray, key: np.ndarray, level: np.ndarray, may_skip: np.ndarray, most: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Chosen entries, and how many subsets of their place come before each in the order.

    Subsets that do not repeat come first, then the rarest; a place may leave out
    ``may_skip`` of all its subsets and chooses ``most + 1``.
    """
    repeated = np.bincount(place, minlength=len(may_skip))
    keep = np.flatnonzero(repeated[place] > may_skip[place])
    order = keep[np.lexsort((key[keep], level[keep], place[keep]))]
    begin = np.searchsorted(place[order], np.arange(len(may_skip)))
    rank = np.arange(len(order)) - begin[place[order]]
    chosen = (repeated - may_skip)[place[order]]
    use = rank < chosen
    before = np.maximum(most[place[order]] + 1 - chosen + rank, 0)
    return order[use], before[use]


def allocate_narrow(place: np.ndarray, tag: np.ndarray, level: np.ndarray, segments: np.ndarray, need: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entries of places that can have a partner, and whether each is chosen.

    A subset looked up whole counts one, with its neighbourhood two; what does not
    repeat is free.  The increments of all subsets are taken from the cheapest on.
    """
    cost = np.exp2(level / 4.0)
    cell = place << 6 | (tag & 63)
    cells, code = np.unique(cell, return_inverse=True)
    whole = np.bincount(code, np.where(tag < 64, cost, 0.0), len(cells))
    both = np.bincount(code, cost, len(cells))
    of = cells >> 6
    least = need - 2 * (segments - np.bincount(of, minlength=len(need)))
    first = np.minimum(whole, both / 2)
    inc_cost = np.concatenate((first, both - first))
    inc_cell = np.tile(np.arange(len(cells)), 2)
    order = np.lexsort((inc_cell, inc_cost, of[inc_cell]))
    owner = of[inc_cell[order]]
    rank = np.arange(len(order)) - np.searchsorted(owner, np.arange(len(need)))[owner]
    taken = np.bincount(inc_cell[order[rank < least[owner]]], minlength=len(cells))
    chosen = (taken[code] == 2) | ((taken[code] == 1) & (tag < 64))
    alive = (least > 0)[place]
    return np.flatnonzero(alive), chosen[alive]


def _allocate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per group: a row for each of its sets, and one with the packed entries of each place that can have a partner."""
    heads: dict[int, list[np.ndarray]] = {}
    got: dict[int, dict[int, list]] = {_COUNTED: {}, _COUNTED_NARROW: {}}
    for b in batches:
        kind, chunk = b.column(2).to_numpy(), b.column(1).to_numpy()
        for i in np.flatnonzero(kind == _HEAD).tolist():
            types = (np.int64, np.int64, np.uint64, np.uint8, np.uint32, np.uint32)
            heads[int(chunk[i])] = [unpacked(b.column(3 + j).slice(i, 1), t)[0] for j, t in enumerate(types)]
        for k, rows in got.items():
            for i in np.flatnonzero(kind == k).tolist():
                types = (np.uint64, np.uint16, np.uint8, np.uint8)[: 3 + (k == _COUNTED_NARROW)]
                rows.setdefault(int(chunk[i]), []).append([unpacked(b.column(3 + j).slice(i, 1), t)[0] for j, t in enumerate(types)])
    for chunk, (doc, size, sid, null, which, info) in heads.items():
        yield _set_rows(doc, null > 0, size, sid)
        n, which = size[which], which.astype(np.int64)
        low = np.append(False, which[1:] == which[:-1]) if len(which) else np.zeros(0, bool)  # a set's second place is the band below
        most = _differences(n, _band(n) - low)
        for k, rows in got.items():
            if chunk not in rows:
                continue
            key, place, level, *tag = (np.concatenate(c) for c in zip(*rows.pop(chunk), strict=True))
            place = place.astype(np.int64)
            if k == _COUNTED:
                pick, before = allocate_wide(place, key, level, np.where(info >> 31, 0, info).astype(np.int64), most[: len(which)])
                chosen = np.ones(len(pick), bool)
            else:
                need = (info & 0x7FFFFFFF).astype(np.int64)
                pick, chosen = allocate_narrow(place, tag[0], level, need >> 8, need & 255)
                before = np.zeros(len(pick), np.int64)
            if len(pick):
                p, packs = deal(place[pick], [key[pick], chosen.astype(np.uint8), np.minimum(before, 0xFFFF).astype(np.uint16)])
                yield _set_rows(doc[which[p]], None, size[which[p]], sid[which[p]], packs)


def _set_rows(doc, gone, size, sid, packs=None) -> pa.RecordBatch:
    """Rows of sets, or of places with their packed entries."""
    none = [pa.nulls(len(doc), pa.binary())] * 3
    return pa.RecordBatch.from_arrays([pa.array(doc, mask=gone), pa.array(size), pa.array(sid.view(np.int64)), *(packs or none)], names=["doc_id", "n", "sid", "keys", "chosen", "before"])


def set_bits(s: np.ndarray, size: np.ndarray) -> list[bytes]:
    """Bitmap of each set with 8 to 16 bits for each shingle (a power of two of them)."""
    out, begin = [], np.cumsum(size) - size
    for b, n in zip(begin.tolist(), size.tolist(), strict=True):
        width = max(64, 1 << (8 * n - 1).bit_length())
        m = np.zeros(width, np.uint8)
        m[(s[b : b + n] & _U(width - 1)).astype(np.int64)] = 1
        out.append(np.packbits(m, bitorder="little").tobytes())
    return out


def most_shared(a: bytes, b: bytes, n_a: int, n_b: int) -> int:
    """Bound on the shingles two sets share: common bits, and those of either set that fell on a bit already set."""
    x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
    while len(x) > len(y):
        x = x[: len(x) // 2] | x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] | y[len(y) // 2 :]
    bits = lambda v: int(np.bitwise_count(v).sum())
    return bits(x & y) + min(n_a - bits(x), n_b - bits(y))


def word_shingles(text: str | None, k: int = 5) -> set:
    """The set of word sequences a text stands for."""
    w = (text or "").encode().lower().split()
    return {tuple(w)} if 0 < len(w) < k else set(zip(*(w[i:] for i in range(k)), strict=False))


def _described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts that have the set they were chosen for, with the set's bitmap."""
    for b in batches:
        data, offs = text_column(b, "text")
        want = b.column(b.schema.get_field_index("sid")).to_numpy(zero_copy_only=False).view(np.uint64)
        for lo, hi, d, o in chunks(data, offs):
            s, _, size = shingle_sets(d, o)
            ok = pa.array(_set_ids(s, size) == want[lo:hi])
            part = b.slice(lo, hi - lo).select(["sid", "doc_id", "text"])
            cols = [*part.columns, pa.array(size.astype(np.int64)), pa.array(set_bits(s, size), pa.binary())]
            yield pa.RecordBatch.from_arrays([c.filter(ok) for c in cols], names=["sid", "doc_id", "text", "n", "bits"])


def _verified(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """Pairs ``a, b`` of set ids whose sets reach the similarity: sizes, then the bound on bitmaps, then the words."""
    side = lambda name, cols: reps.select(F.col("sid").alias(name), *(F.col(c).alias(f"{c}_{name}") for c in cols))
    p = pairs.join(side("a", ["n", "bits"]), "a").join(side("b", ["n", "bits"]), "b")
    p = p.where(100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b"))

    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = zip(*(b.column(c).to_pylist() for c in ("bits_a", "bits_b", "n_a", "n_b")), strict=True)
            ok = pa.array([(100 + percent) * most_shared(x, y, m, n) >= percent * (m + n) for x, y, m, n in rows], pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)).filter(ok) for c in ("a", "b")], names=["a", "b"])

    p = p.mapInArrow(lean(bound), "a long, b long")
    p = p.join(side("a", ["text"]), "a").join(side("b", ["text"]), "b")

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple = (None, set())
        for batch in batches:
            for lo in range(0, batch.num_rows, 1024):
                b = batch.slice(lo, 1024)
                a_id, ok = b.column(b.schema.get_field_index("a")).to_pylist(), []
                t_a, t_b = b.column(b.schema.get_field_index("text_a")), b.column(b.schema.get_field_index("text_b"))
                for i, a in enumerate(a_id):
                    if a != last[0]:
                        last = (a, word_shingles(t_a[i].as_py()))
                    y = word_shingles(t_b[i].as_py())
                    same = len(last[1] & y)
                    ok.append(100 * same >= percent * (len(last[1]) + len(y) - same))
                keep = pa.array(ok, pa.bool_())
                yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)).filter(keep) for c in ("a", "b")], names=["a", "b"])

    return p.mapInArrow(lean(exact), "a long, b long")


_ENTRY = {"key": np.uint64, "sid": np.int64, "c": np.int64, "chosen": np.uint8, "before": np.uint16, "n": np.int32}
_DEALT = "p int, " + ", ".join(f"{name} binary" for name in _ENTRY)


def _packed_entries(b: pa.RecordBatch) -> list[np.ndarray]:
    """Key, set, component, choice, order and set size of all entries of packed places."""
    col = lambda name: b.column(b.schema.get_field_index(name))
    key, count = unpacked(col("keys"), np.uint64)
    sid, c, n = (np.repeat(col(x).to_numpy(zero_copy_only=False), count) for x in ("sid", "c", "n"))
    return [key, sid, c, unpacked(col("chosen"), np.uint8)[0], unpacked(col("before"), np.uint16)[0], np.minimum(n, 2**31 - 1).astype(np.int32)]


def _dealt(entries: list[np.ndarray], partitions: int) -> pa.RecordBatch:
    p, packs = deal(target(mix(entries[0]), partitions), entries)
    return pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), *packs], names=["p", *_ENTRY])


def _received(batches: Iterator[pa.RecordBatch]):
    """All entries of a partition, sorted by key and component, each once; None if there are none."""
    got = [[unpacked(b.column(1 + i), t)[0] for i, t in enumerate(_ENTRY.values())] for b in batches]
    if not got:
        return None
    entries = [np.concatenate(x) for x in zip(*got, strict=True)]
    key, sid, c, chosen, before, _ = entries
    order = np.lexsort((before, 1 - chosen, sid, c, key))
    entries = [x[order] for x in entries]
    key, sid = entries[:2]
    first = np.ones(len(key), bool)
    first[1:] = (key[1:] != key[:-1]) | (sid[1:] != sid[:-1])
    return [x[first] for x in entries]


def _to_centres(key, sid, c, seed: int):
    """Each entry's centre: its key's set of smallest hash; the order and the centre of each ordered entry."""
    order = np.lexsort((mix(sid.view(np.uint64) + _U(seed)), key))
    head = np.ones(len(key), bool)
    head[1:] = key[order][1:] != key[order][:-1]
    centre = order[np.maximum.accumulate(np.where(head, np.arange(len(key)), 0))]
    return order, centre, head


def _pairs(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    pairs = np.unique(np.stack((np.minimum(a, b), np.maximum(a, b))), axis=1) if len(a) else np.zeros((2, 0), np.int64)
    return pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], names=["a", "b"])


def _stars(members: DataFrame, seed: int, partitions: int) -> DataFrame:
    """Pairs of one member of each key's group, picked by hash, with the members of other components.

    A task links its own members of a key to one of them first and sends on only that one.
    """

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            entries = _packed_entries(b)
            key, sid, c = entries[:3]
            order, centre, head = _to_centres(key, sid, c, seed)
            far = c[order] != c[centre]
            up = order[head]
            out = _dealt([x[up] for x in entries], partitions)
            yield pa.RecordBatch.from_arrays([*out.columns, *[pa.nulls(len(out), pa.int64())] * 2], names=[*out.schema.names, "a", "b"])
            met = _pairs(sid[order[far]], sid[centre[far]])
            yield pa.RecordBatch.from_arrays(
                [pa.array(met.column(0).to_numpy() % partitions, pa.int32()), *[pa.nulls(len(met), pa.binary())] * len(_ENTRY), *met.columns], names=[*out.schema.names, "a", "b"]
            )

    def between(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = []
        for b in batches:
            links = pa.array(np.asarray(b.column(1).is_null()))
            yield b.filter(links).select(["a", "b"])
            rest.append(b.filter(pa.array(~np.asarray(links))))
        got = _received(rest)
        if got is not None:
            key, sid, c = got[:3]
            order, centre, _ = _to_centres(key, sid, c, seed)
            far = c[order] != c[centre]
            yield _pairs(sid[order[far]], sid[centre[far]])

    sent = members.mapInArrow(lean(own), f"{_DEALT}, a long, b long").repartitionById(partitions, F.col("p"))
    return sent.mapInArrow(lean(between), "a long, b long").distinct()


def _meetings(entries: list[np.ndarray], most: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Positions of entries that share a key, are of different components and can be similar, ``most`` at a time.

    One of the two has to have chosen the subset.  Where two sets meet in the first
    subset they share, all subsets before it in either's order differ.  A pair with more of
    them than it may have differing shingles has met in an earlier subset or is none.
    """
    key, _, c, chosen, before, size = entries
    new_key, new_run = np.ones(len(key), bool), np.ones(len(key), bool)
    new_key[1:] = key[1:] != key[:-1]
    new_run[1:] = new_key[1:] | (c[1:] != c[:-1])
    ends = lambda head: np.append(np.flatnonzero(head)[1:], len(key))[np.cumsum(head) - 1]
    begin, count = ends(new_run), ends(new_key) - ends(new_run)  # partners: the rest of the group behind the own component
    total = np.cumsum(count)
    lo = 0
    while lo < len(key):
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + most, side="right")))
        n = count[lo:hi]
        x = np.repeat(np.arange(lo, hi), n)
        y = np.repeat(begin[lo:hi] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        small, large = np.minimum(size[x], size[y]).astype(np.int64), np.maximum(size[x], size[y])
        use = ((chosen[x] | chosen[y]) > 0) & (4 * small >= 3 * large) & (7 * np.maximum(before[x], before[y]).astype(np.int64) <= small + large)
        yield x[use], y[use]
        lo = hi


_WITH_BITS = f"{_DEALT}, own binary, width binary, bits binary"


def _bits_of(sid: np.ndarray, bits: list[bytes]) -> list[pa.Array]:
    """One packed value each: set ids, widths in bytes, bitmaps one after another."""
    return [_one(sid), _one(np.array([len(x) for x in bits], np.uint32)), pa.array([b"".join(bits)], pa.binary())]


def _known_bits(batches: list[pa.RecordBatch]) -> dict[int, bytes]:
    found: dict[int, bytes] = {}
    for b in batches:
        col = lambda name: b.column(b.schema.get_field_index(name))  # noqa: E731, B023
        for i in np.flatnonzero(np.asarray(col("own").is_valid())).tolist():
            sid, width = unpacked(col("own").slice(i, 1), np.int64)[0], unpacked(col("width").slice(i, 1), np.uint32)[0]
            raw, end = col("bits")[i].as_py(), np.cumsum(width).tolist()
            found.update((s, raw[e - w : e]) for s, w, e in zip(sid.tolist(), width.tolist(), end, strict=True))
    return found


def _similar(bits: list[bytes], size: np.ndarray, x: np.ndarray, y: np.ndarray, percent: int, step: int = 1 << 16) -> np.ndarray:
    """Whether the bitmaps of the sets ``x`` and ``y`` leave the similarity possible; see :func:`most_shared`."""
    width = np.array([len(b) // 8 for b in bits])
    rank = np.zeros(len(bits), np.int64)
    tables = {}
    for w in np.unique(width).tolist():
        at = np.flatnonzero(width == w)
        rank[at] = np.arange(len(at))
        tables[w] = np.frombuffer(b"".join(bits[i] for i in at.tolist()), np.uint64).reshape(len(at), w)
    out = np.zeros(len(x), bool)
    pair = width[x] << 32 | width[y]
    for code in np.unique(pair).tolist():
        every = np.flatnonzero(pair == code)
        wide = step * 16 // max(code >> 32, code & 0xFFFFFFFF, 1) + 1
        for lo in range(0, len(every), wide):
            at = every[lo : lo + wide]
            a, b = tables[code >> 32][rank[x[at]]], tables[code & 0xFFFFFFFF][rank[y[at]]]
            while a.shape[1] > b.shape[1]:
                a = a[:, : a.shape[1] // 2] | a[:, a.shape[1] // 2 :]
            while b.shape[1] > a.shape[1]:
                b = b[:, : b.shape[1] // 2] | b[:, b.shape[1] // 2 :]
            n_a, n_b = size[x[at]].astype(np.int64), size[y[at]].astype(np.int64)
            count = lambda v: np.bitwise_count(v).sum(1).astype(np.int64)
            shared = count(a & b) + np.minimum(n_a - count(a), n_b - count(b))
            out[at] = (100 + percent) * shared >= percent * (n_a + n_b)
    return out


def _across(members: DataFrame, reps: DataFrame, percent: int, partitions: int) -> DataFrame:
    """Pairs that share a subset one of them chose, are not in one component, and are not told apart by their bitmaps.

    Entries without such a partner leave after a first exchange by key.  The others
    fetch the bitmap of their set in an exchange by set and are compared in a second one
    by key, so that a large group leaves its task with the pairs that may be similar only;
    a pair found under several subsets is merged where its hash says.
    """

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield _dealt(_packed_entries(b), partitions)

    def by_set(p: np.ndarray, packs: list[pa.Array], bits: list[pa.Array] | None) -> pa.RecordBatch:
        n = len(p)
        cols = [*(packs or [pa.nulls(n, pa.binary())] * len(_ENTRY)), *(bits or [pa.nulls(n, pa.binary())] * 3)]
        return pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), *cols], names=["p", *_ENTRY, "own", "width", "bits"])

    def partnered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        entries = _received(batches)
        if entries is None:
            return
        used = np.zeros(len(entries[0]), bool)
        for x, y in _meetings(entries):
            used[x] = used[y] = True
        entries = [e[used] for e in entries]
        if used.any():
            yield by_set(*deal(target(mix(entries[1].view(np.uint64)), partitions), entries), None)

    def bitmaps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sid, bits = b.column(0).to_numpy(), b.column(1).to_pylist()
            p = target(mix(sid.view(np.uint64)), partitions)
            for q in np.unique(p).tolist():
                at = np.flatnonzero(p == q)
                yield by_set(np.array([q]), None, _bits_of(sid[at], [bits[i] for i in at.tolist()]))

    def attach(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = list(batches)
        bits = _known_bits(rows)
        entries = _received([b.filter(b.column(b.schema.get_field_index("key")).is_valid()) for b in rows])
        if entries is None or not len(entries[0]):
            return
        p = target(mix(entries[0]), partitions)
        for q in np.unique(p).tolist():
            part = [e[p == q] for e in entries]
            sid = np.array([s for s in np.unique(part[1]).tolist() if s in bits], np.int64)
            _, packs = deal(np.zeros(len(part[0]), np.int64), part)
            yield by_set(np.array([q]), packs, _bits_of(sid, [bits[s] for s in sid.tolist()]))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = list(batches)
        bits, entries = _known_bits(rows), _received(rows)
        if entries is None:
            return
        known = np.isin(entries[1], np.fromiter(bits, np.int64, len(bits)))
        entries = [e[known] for e in entries]
        names, first, code = np.unique(entries[1], return_index=True, return_inverse=True)
        table, size = [bits[s] for s in names.tolist()], entries[5][first]
        seen = np.zeros(0, np.uint64)
        for x, y in _meetings(entries):
            x, y = code[x], code[y]
            pair = np.unique(np.minimum(x, y).astype(np.uint64) << _U(32) | np.maximum(x, y).astype(np.uint64))
            pair = np.setdiff1d(pair, seen, assume_unique=True)
            if len(pair):
                x, y = (pair >> _U(32)).astype(np.int64), (pair & _U(0xFFFFFFFF)).astype(np.int64)
                ok = _similar(table, size, x, y, percent)
                seen = np.union1d(seen, pair) if len(seen) < 1 << 22 else pair
                a, b = names[x[ok]], names[y[ok]]
                low, high = np.minimum(a, b), np.maximum(a, b)
                p, packs = deal(target(mix(low.view(np.uint64) ^ mix(high.view(np.uint64))), partitions), [low, high])
                yield pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), *packs], names=["p", "a", "b"])

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [[unpacked(b.column(i), np.int64)[0] for i in (1, 2)] for b in batches]
        if got:
            yield _pairs(*(np.concatenate(x) for x in zip(*got, strict=True)))

    open_ = members.mapInArrow(lean(send), _DEALT).repartitionById(partitions, F.col("p")).mapInArrow(lean(partnered), _WITH_BITS)
    both = open_.unionByName(reps.select("sid", "bits").mapInArrow(lean(bitmaps), _WITH_BITS))
    met = both.repartitionById(partitions, F.col("p")).mapInArrow(lean(attach), _WITH_BITS)
    met = met.repartitionById(partitions, F.col("p")).mapInArrow(lean(meet), "p int, a binary, b binary")
    return met.repartitionById(partitions, F.col("p")).mapInArrow(lean(once), "a long, b long")


def near_duplicates(docs: DataFrame, percent: int = 75, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_shingles, component_id`` of every row.

    Rows link when their sets of 5-word shingles have a Jaccard similarity of at
    least ``percent``; ``component_id`` is the smallest id reachable by links.  Equal
    sets form one class, of which one text is compared.  Texts without words (null,
    empty, white space) have an empty set and stay alone; rows of one id and different
    texts each have their own links; a row with a null id is kept, links with nothing and
    has a null component; an empty table gives no rows.  Only similarities of
    0.75 and more are supported.

    A group of classes that meet in a chosen subset is not expanded into its pairs:
    one member, another in each of ``STARS`` rounds, is compared with those of other
    components; only the pairs that are then still across components are compared one by one.
    """
    if not 75 <= percent <= 100:
        raise ValueError("percent has to be from 75 to 100")
    spark = docs.sparkSession
    partitions = parts(spark)
    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    made: list[str] = []

    def kept(df: DataFrame, label: str) -> DataFrame:
        out, path = stage(df, label)
        made.append(path)
        return out

    rows = src.mapInArrow(lean(_entries(partitions)), _ROW).repartitionById(partitions, F.col("p")).mapInArrow(lean(_count(partitions)), _ROW)
    rows = rows.repartitionById(partitions, F.col("p")).mapInArrow(lean(_allocate), "doc_id long, n long, sid long, keys binary, chosen binary, before binary")
    found = kept(rows, "found")
    sets = found.where("keys is null").select("doc_id", "n", "sid")
    members = found.where("keys is not null").select("sid", "n", "keys", "chosen", "before")
    chosen = sets.where("n > 0 and doc_id is not null").join(members.select("sid").distinct(), "sid", "left_semi")
    chosen = chosen.groupBy("sid").agg(F.min("doc_id").alias("doc_id"))
    reps = src.join(chosen, "doc_id").select("sid", "doc_id", "text").mapInArrow(lean(_described), "sid long, doc_id long, text string, n long, bits binary")
    reps = kept(reps.dropDuplicates(["sid"]), "classes")

    comp: DataFrame | None = None
    for seed in (*range(STARS), None):
        named = members.withColumn("c", F.col("sid")) if comp is None else (
            members.join(comp.select(F.col("id").alias("sid"), "component"), "sid", "left").select("sid", "n", "keys", "chosen", "before", F.coalesce("component", "sid").alias("c"))
        )
        met = _across(named, reps, percent, partitions) if seed is None else _stars(named, seed, partitions)
        new = kept(_verified(met, reps, percent), "links")
        if not new.isEmpty():
            known = new if comp is None else new.unionByName(comp.where("id <> component").select(F.col("component").alias("a"), F.col("id").alias("b")))
            comp, path = connected_components(known)
            made.append(path)

    known = sets.where("n > 0 and doc_id is not null")
    classes = known.groupBy("sid").agg(F.min("doc_id").alias("least"))
    if comp is not None:
        classes = classes.join(comp.select(F.col("id").alias("sid"), "component"), "sid", "left").withColumn("component", F.coalesce("component", "sid"))
        least = classes.groupBy("component").agg(F.min("least").alias("component_id"))
        classes = classes.join(least, "component").select("sid", "component_id")
    else:
        classes = classes.withColumnRenamed("least", "component_id")
    # an empty set or a null id is nobody's copy
    out = sets.join(classes, "sid", "left")
    alone = (F.col("n") == 0) | F.col("doc_id").isNull()
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(alone, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))
