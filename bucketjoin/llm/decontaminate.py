"""Benchmark passages in documents, also where numbers, names or units were changed.

Words are canonicalised: a number, a capitalised word inside a sentence and a unit
become typed placeholders, every other word its lower-cased core without outer
punctuation.  Windows of the resulting templates, and of
the words as they are, are hash-joined with those of the benchmark items; the values
in the slots must be the item's own or map consistently.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import lean
from .textbytes import _BYTE, chunks, mix, positional_hash, substring_hashes, text_column, weights, words

__all__ = ["template", "windows_of", "contaminated", "WINDOW"]

WINDOW = 8
LEAST = 3  # words of a template
RUN = 13  # words that tell an excerpt
_U = np.uint64
_NUM, _NAME, _UNIT = _U(0x1111111111111111), _U(0x2222222222222222), _U(0x3333333333333333)
# Unit words that count as a slot.
UNITS = "mm cm m km in ft yd mi mg g kg lb oz ml l gal s sec min h hr hours hour minutes minute seconds second days day weeks week months month years year meters meter metres metre kilometers kilometer miles mile feet foot inches inch pounds pound grams gram kilograms litres liters dollars dollar cents cent euros euro usd eur % $ € degrees percent".split()

_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
_ALNUM = np.zeros(256, bool)
_ALNUM[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_STOP = np.zeros(256, bool)
_STOP[[ord(c) for c in ".!?:;\"'(["]] = True


def _folded(data: np.ndarray) -> np.ndarray:
    """Lower-cased bytes: A-Z and the Latin-1 capitals."""
    out = _FOLD[data]
    lead = np.flatnonzero(data[:-1] == 0xC3)
    nxt = out[lead + 1]
    out[lead + 1] = np.where((nxt >= 0x80) & (nxt <= 0x9E) & (nxt != 0x97), nxt + 32, nxt)
    return out


def _unit_hashes() -> np.ndarray:
    raw = [u.encode() for u in UNITS]
    data = np.frombuffer(b"".join(raw), np.uint8)
    ends = np.cumsum([len(r) for r in raw])
    starts = ends - np.array([len(r) for r in raw])
    return np.unique(substring_hashes(positional_hash(_BYTE[data]), starts, ends))


_UNITS = _unit_hashes()


def template(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Per word: template code, value hash, slot flag, document, and whether it would be a name inside a sentence."""
    starts, ends, _, doc = words(data, offs)
    if not len(starts):
        z = np.zeros(0, np.uint64)
        return z, z, np.zeros(0, bool), doc, np.zeros(0, bool)
    solid = np.flatnonzero(_ALNUM[data])
    if not len(solid):
        solid = np.array([len(data)])
    lo = np.minimum(solid[np.minimum(np.searchsorted(solid, starts), len(solid) - 1)], ends)
    has = (lo >= starts) & (lo < ends) & _ALNUM[data[np.minimum(lo, len(data) - 1)]]
    hi = solid[np.maximum(np.searchsorted(solid, ends) - 1, 0)] + 1
    lo, hi = np.where(has, lo, starts), np.where(has, hi, ends)
    folded = _folded(data)
    value = substring_hashes(positional_hash(_BYTE[folded]), lo, hi)
    first = data[lo]
    number = (first >= 48) & (first <= 57)
    second = data[np.minimum(lo + 1, len(data) - 1)]
    capital = ((first >= 65) & (first <= 90)) | ((first == 0xC3) & (second >= 0x80) & (second <= 0x9E))
    inside = np.zeros(len(starts), bool)  # not at the start of a document, sentence or line
    inside[1:] = (doc[1:] == doc[:-1]) & ~_STOP[data[ends[:-1] - 1]]
    breaks = np.flatnonzero(data == 10)
    if len(breaks):
        inside[1:] &= np.searchsorted(breaks, starts[1:]) == np.searchsorted(breaks, ends[:-1])
    name = capital & inside & ~number
    at = np.minimum(np.searchsorted(_UNITS, value), len(_UNITS) - 1)
    unit = (_UNITS[at] == value) & ~number
    code = np.where(number, _NUM, np.where(unit, _UNIT, np.where(name, _NAME, value)))
    return code, value, number | unit | name, doc, capital & ~number & ~unit


def _hashes(code: np.ndarray, width: int) -> np.ndarray:
    """Sums of the weighted words of every window."""
    n = len(code) - width + 1
    acc, mixed = np.zeros(n, np.uint64), mix(code)
    for j, w in enumerate(weights(width)):
        acc += mixed[j : j + n] * w
    return acc


def windows_of(code: np.ndarray, value: np.ndarray, slot: np.ndarray, doc: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Window hashes, their first words, and whether the hash is of words as they are.

    A window stays in one document.  Those of ``LEAST`` words or more of which at
    least half are literal give the hash of their template; where this has slots,
    and in all others, there is the hash of the words as they are too.
    """
    n = len(code) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, bool)
    count = np.concatenate(([0], np.cumsum(slot)))
    slots = count[width:] - count[:-width]
    within = doc[:n] == doc[width - 1 :][:n]
    templated = within & (2 * slots <= width) & (width >= LEAST)
    plain = within & ((slots > 0) | (width < LEAST))
    first, raw = np.flatnonzero(templated), np.flatnonzero(plain)
    h = np.concatenate((_hashes(code, width)[first], _hashes(value, width)[raw]))
    return mix(h + _U(width)), np.concatenate((first, raw)), np.repeat([False, True], [len(first), len(raw)])


def _rows(key: pa.Array, doc: np.ndarray, h: np.ndarray, first: np.ndarray, raw: np.ndarray, begin: np.ndarray, width: int, value: np.ndarray, slot: np.ndarray) -> pa.RecordBatch:
    """A row per window: key, hash, position in its text, words, and a template's slot values in order."""
    seen = np.concatenate(([0], np.cumsum(slot)))
    which = np.flatnonzero(slot)
    lo, hi = seen[first], seen[first + width]
    lengths = np.where(raw, 0, hi - lo)
    flat = np.repeat(lo - (np.cumsum(lengths) - lengths), lengths) + np.arange(lengths.sum())
    slots = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(lengths))), pa.int32()), pa.array(value[which[flat]].view(np.int64)))
    columns = [key.take(pa.array(doc)), pa.array(h.view(np.int64)), pa.array((first - begin[doc]).astype(np.int32)), pa.array(np.full(len(h), width, np.int32)), pa.array(raw), slots]
    return pa.RecordBatch.from_arrays(columns, names=["key", "h", "pos", "width", "plain", "slots"])


_DDL = "key long, h long, pos int, width int, plain boolean, slots array<long>"


def _windows(df: DataFrame, widths: list[int], keep: np.ndarray | None, item: bool) -> DataFrame:
    """Windows of every text of ``df (key, text)``.

    ``keep`` is a bitmap of hash prefixes; windows outside it are left out before
    the shuffle.  An ``item`` of fewer words than ``WINDOW`` gives one window of its
    own length; its capitalised first word is taken as it is and also as a name,
    which it is in a document where it does not start a sentence.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs):
                code, value, slot, doc, capital = template(d, o)
                count = np.bincount(doc, minlength=hi - lo)
                begin = np.concatenate(([0], np.cumsum(count)))
                forms = [(code, slot)]
                if item and len(doc):
                    start = np.zeros(len(doc), bool)
                    start[begin[:-1][count > 0]] = True
                    start &= capital
                    forms.append((np.where(start, _NAME, code), slot | start))
                for width in widths:
                    for k, (codes, slots) in enumerate(forms):
                        h, first, raw = windows_of(codes, value, slots, doc, width)
                        if k:  # only what differs from the first form
                            h, first, raw = (x[start[first] & ~raw] for x in (h, first, raw))
                        if item and width < WINDOW:
                            own = count[doc[first]] == width if len(first) else np.zeros(0, bool)
                            h, first, raw = h[own], first[own], raw[own]
                        if keep is not None and len(h):
                            hit = (keep[(h >> _U(_SHIFT + 3)).astype(np.int64)] >> ((h >> _U(_SHIFT)) & _U(7)).astype(np.uint8)) & 1 > 0
                            h, first, raw = h[hit], first[hit], raw[hit]
                        if len(h):
                            yield _rows(b.column(0).slice(lo, hi - lo), doc[first], h, first, raw, begin, width, value, slots)

    return df.mapInArrow(lean(run), _DDL)


_BITS = 24
_SHIFT = 64 - _BITS


def _bitmap(bench: DataFrame) -> np.ndarray:
    """Bitmap of the leading ``_BITS`` bits of the benchmark's window hashes: 2 MB, whatever the benchmark's size."""
    at = F.shiftrightunsigned("h", _SHIFT)
    rows = bench.select(at.alias("b")).groupBy(F.shiftright("b", 5).alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(b & 31 as int)))").alias("bits")).toPandas()
    out = np.zeros(1 << (_BITS - 5), np.uint32)
    out[rows.w.to_numpy(np.int64)] = rows.bits.to_numpy(np.int64).astype(np.uint32)
    return np.unpackbits(out.view(np.uint8), bitorder="little").reshape(-1, 8).dot(1 << np.arange(8)).astype(np.uint8)


def counted(row_of: np.ndarray, a: np.ndarray, b: np.ndarray, occ: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which windows count, and which change a value.

    ``row_of, a, b`` are slots: their window, the item's value and the document's;
    ``occ`` is each window's occurrence.  A window that changes no value always
    counts.  Among the windows of an occurrence that change one, each value stands
    for what most of them give it, and the windows that agree with this count.
    """
    n = len(occ)
    changed = np.bincount(row_of, a != b, n) > 0
    own = changed[row_of]
    row_of, a, b = row_of[own], a[own], b[own]
    order = np.lexsort((b, a, row_of))
    row_of, a, b = row_of[order], a[order], b[order]
    new = np.ones(len(a), bool)
    new[1:] = (row_of[1:] != row_of[:-1]) | (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    row_of, a, b = row_of[new], a[new], b[new]
    split = np.zeros(n, bool)  # windows that give one value two
    split[row_of[1:][(row_of[1:] == row_of[:-1]) & (a[1:] == a[:-1])]] = True
    whole = ~split[row_of]
    row_of, a, b = row_of[whole], a[whole], b[whole]
    ok = ~split
    if len(a):
        order = np.lexsort((b, a, occ[row_of]))
        row_of, a, b = row_of[order], a[order], b[order]
        value = np.ones(len(a), bool)
        value[1:] = (occ[row_of[1:]] != occ[row_of[:-1]]) | (a[1:] != a[:-1])
        pair = value.copy()
        pair[1:] |= b[1:] != b[:-1]
        pair_of, value_of = np.cumsum(pair) - 1, np.cumsum(value)[pair] - 1
        size = np.bincount(pair_of)
        best = np.lexsort((np.arange(len(size)), -size, value_of))
        first = np.ones(len(best), bool)
        first[1:] = value_of[best[1:]] != value_of[best[:-1]]
        chosen = np.zeros(len(size), bool)
        chosen[best[first]] = True
        ok[row_of[~chosen[pair_of]]] = False
    return ok, changed


def longest_runs(occ: np.ndarray, begin: np.ndarray, width: np.ndarray, n: int) -> np.ndarray:
    """Most consecutive words that windows ``[begin, begin + width)`` cover in each of ``n`` occurrences."""
    out = np.zeros(n, np.int64)
    if len(occ):
        order = np.lexsort((begin, occ))
        occ, begin, end = occ[order], begin[order], (begin + width)[order]
        # an occurrence is of one item, whose windows have one width: ends ascend as the begins do
        new = np.ones(len(occ), bool)
        new[1:] = (occ[1:] != occ[:-1]) | (begin[1:] > end[:-1])
        first = np.flatnonzero(new)
        last = np.append(first[1:], len(occ)) - 1
        np.maximum.at(out, occ[first], end[last] - begin[first])
    return out


_OCCURRENCE_DDL = "doc_id long, item_id long, at array<int>, changed boolean, run long"


def _occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The windows that count of each occurrence, whether it changes a value, and its longest run of words."""
    for batch in batches:
        w = batch.column(2)
        occ = np.repeat(np.arange(len(w)), pc.list_value_length(w).to_numpy(zero_copy_only=False))
        item_pos, width, item_slots, slots = w.flatten().flatten()
        row_of = np.repeat(np.arange(len(occ)), pc.list_value_length(slots).to_numpy(zero_copy_only=False))
        ok, changed = counted(row_of, item_slots.flatten().to_numpy(), slots.flatten().to_numpy(), occ)
        any_changed = np.bincount(occ, changed, len(w)) > 0
        size = np.bincount(occ[ok], minlength=len(w))
        run = longest_runs(occ[ok], item_pos.to_numpy()[ok].astype(np.int64), width.to_numpy()[ok], len(w))
        at = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(size))), pa.int32()), item_pos.filter(pa.array(ok)))
        out = pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), at, pa.array(any_changed), pa.array(run)], names=["doc_id", "item_id", "at", "changed", "run"])
        yield out.filter(pa.array(size > 0))


def contaminated(docs: DataFrame, benchmark: DataFrame, coverage: float = 0.5, run: int = RUN, broadcast_rows: int = 500_000) -> DataFrame:
    """``doc_id, item_id, matched, windows, coverage, reparameterised, run`` of each leaked item.

    An item counts as leaked if at least ``coverage`` of its windows, or of those
    that have a template, occur in the document, with the item's own slot values or,
    among the windows of an occurrence that change some, with one value for each of
    the item's; the column ``coverage`` is the larger of the two shares.  It also
    counts, whatever the share, if such windows of one occurrence cover ``run``
    consecutive words of it; the column ``run`` is the most they cover.
    ``reparameterised`` tells whether every occurrence changes some value.  Items of
    fewer words than the window match as a whole, those of 1 or 2 words or mostly of
    slots only as they are; items without a word match nothing.  Repeated
    rows of a document or item count once; null ids are kept as an id of their own.
    """
    items = benchmark.select(F.col("item_id").cast("long").alias("key"), F.col("text").alias("text")).where("text is not null").distinct()
    texts = docs.select(F.col("doc_id").cast("long").alias("key"), F.col("text").alias("text"))
    bench = _windows(items, list(range(1, WINDOW + 1)), None, True).persist()
    n = bench.count()
    if not n:
        bench.unpersist()
        return docs.sparkSession.createDataFrame([], "doc_id long, item_id long, matched long, windows long, coverage double, reparameterised boolean, run long")
    widths = sorted(r.width for r in bench.select("width").distinct().collect())
    found = _windows(texts, widths, _bitmap(bench), False).select("key", "h", "pos", "slots")
    right = bench.select(F.col("h"), F.col("key").alias("item_id"), F.col("pos").alias("item_pos"), F.col("width"), F.col("slots").alias("item_slots"))
    total = bench.groupBy("key").agg(F.countDistinct("pos").alias("windows"), F.collect_set(F.when(~F.col("plain"), F.col("pos"))).alias("templated"))
    right = F.broadcast(right) if n <= broadcast_rows else right
    hits = found.withColumnRenamed("key", "doc_id").join(right, "h")
    # one occurrence of a passage keeps the distance between document and item positions
    one = hits.groupBy("doc_id", "item_id", (F.col("pos") - F.col("item_pos")).alias("shift")).agg(F.collect_list(F.struct("item_pos", "width", "item_slots", "slots")).alias("w"))
    one = one.select("doc_id", "item_id", "w").mapInArrow(lean(_occurrences), _OCCURRENCE_DDL)
    grouped = one.groupBy("doc_id", "item_id").agg(
        F.array_distinct(F.flatten(F.collect_set("at"))).alias("at"),
        F.min("changed").alias("reparameterised"),
        F.max("run").alias("run"),
    )
    total = total.withColumnRenamed("key", "owner")
    joined = grouped.join(F.broadcast(total) if n <= broadcast_rows else total, F.col("item_id").eqNullSafe(F.col("owner")))
    of_all = F.size("at") / F.col("windows")
    of_templates = F.when(F.size("templated") > 0, F.size(F.array_intersect("at", "templated")) / F.size("templated"))
    return (
        joined.withColumn("coverage", F.greatest(of_all, of_templates))
        .where((F.col("coverage") >= coverage) | (F.col("run") >= run))
        .select("doc_id", "item_id", F.size("at").cast("long").alias("matched"), "windows", "coverage", "reparameterised", "run")
    )
