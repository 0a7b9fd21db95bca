"""Removal of long byte strings that occur earlier in the corpus.

Every string of ``LENGTH`` bytes is assigned to an anchor, the smallest hash among
its ``K``-byte substrings; runs of strings with one anchor form an anchored piece.
Equal strings have equal anchors, so all occurrences of a string meet in the bin of
their anchor, wherever they are.  A bin's different pieces go through an enhanced
suffix array: a scan of its common-prefix intervals gives the repeats and where they
occur.  A bin too large for one task is split by more of the bytes around its anchor
until each part fits, and each part is scanned in the same way.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .blobs import deal, packed, target, unpacked
from .shared import drop, parts, stage
from .textbytes import _BYTE, chunks, gather_runs, mix, positional_hash, substring_hashes, text_column

__all__ = ["anchored_pieces", "repeat_groups", "repeated_spans", "remove_repeats", "LENGTH", "K"]

LENGTH, K = 100, 32
_U = np.uint64
_POS = 21  # bits of a position inside a segment


def anchored_pieces(data: np.ndarray, lo: np.ndarray, hi: np.ndarray, length: int = LENGTH, k: int = K):
    """Anchored pieces of the texts [lo, hi) of ``data``: text, begin and end byte, anchor byte, anchor hash, content hash."""
    n = len(data)
    if n < length:
        z = np.zeros(0, np.int64)
        return z, z, z, z, z.astype(np.uint64), z.astype(np.uint64)
    prefix = positional_hash(_BYTE[data])
    at = np.arange(n - k + 1)
    h = substring_hashes(prefix, at, at + k)
    m = (h >> _U(_POS)) << _U(_POS) | at.astype(np.uint64)
    w, span = length - k + 1, 1
    while 2 * span <= w:
        m = np.minimum(m[:-span], m[span:])
        span *= 2
    if span < w:
        m = np.minimum(m[: len(m) - (w - span)], m[w - span :])
    anchor = (m & _U((1 << _POS) - 1)).astype(np.int64)
    inside = np.zeros(len(anchor) + 1, np.int8)  # string starts that leave room before the end of their text
    some = hi - lo >= length
    np.add.at(inside, lo[some], 1)
    np.add.at(inside, hi[some] - length + 1, -1)
    ok = np.cumsum(inside[:-1]) > 0
    head = ok.copy()
    head[1:] &= ~ok[:-1] | (anchor[1:] != anchor[:-1])
    head[lo[some]] = True
    starts = np.flatnonzero(head)
    tail = ok.copy()
    tail[:-1] &= ~ok[1:] | head[1:]
    ends = np.flatnonzero(tail) + length
    a = anchor[starts]
    text = np.searchsorted(lo, starts, side="right") - 1
    content = mix(substring_hashes(prefix, starts, ends) + (a - starts).astype(np.uint64))
    return text, starts, ends, a, h[a], content


def suffix_intervals(suffixes: np.ndarray, left: np.ndarray, least: int):
    """Maximal repeats among sorted suffixes: a scan of the common-prefix interval tree.

    ``suffixes`` are equally wide byte rows (zero padded, see ``width`` in
    :func:`repeat_groups`), sorted; ``left`` is the byte before each, or a negative
    number that differs from row to row where a text begins.  Yields
    ``(length, begin, end, children)`` for each interval whose common prefix has at
    least ``least`` bytes and whose left extensions differ, children before
    parents.  Kept apart from the marking so that all occurrences can be listed.
    """
    lcp = common_prefixes(suffixes)
    stack: list[list] = []  # length, begin, left byte shared so far or None
    for i in range(1, len(lcp) + 1):
        depth = int(lcp[i]) if i < len(lcp) else 0
        begin, shared = i - 1, int(left[i - 1])
        while stack and stack[-1][0] > depth:
            length, begin, inner = stack.pop()
            shared = inner if inner == shared else None
            if length >= least and shared is None:
                yield length, begin, i
            if stack and stack[-1][0] > depth:
                stack[-1][2] = stack[-1][2] if stack[-1][2] == shared else None
                shared = stack[-1][2]
        if depth >= least:
            if stack and stack[-1][0] == depth:
                stack[-1][2] = stack[-1][2] if stack[-1][2] == shared else None
            else:
                stack.append([depth, begin, shared])


def common_prefixes(rows: np.ndarray) -> np.ndarray:
    """Length of the common prefix of each sorted row with the row before it (0 for the first)."""
    out = np.zeros(len(rows), np.int64)
    if len(rows) > 1:
        differ = rows[1:] != rows[:-1]
        out[1:] = np.where(differ.any(axis=1), differ.argmax(axis=1), rows.shape[1])
    return out


def repeat_groups(data: np.ndarray, begin: np.ndarray, end: np.ndarray, least: int = LENGTH):
    """Maximal repeats of at least ``least`` bytes in the texts [begin, end): ``(length, positions)`` with all occurrences.

    The suffix array covers the suffixes that hold at least ``least`` bytes of
    their text.  Common prefixes never pass the end of a text.
    """
    starts, remaining, rows, left, order = _suffix_array(data, begin, end, least)
    if not len(starts):
        return
    for length, i, j in suffix_intervals(rows, left, least):
        yield length, np.sort(starts[i:j])


def _suffix_array(data, begin, end, least):
    count = np.maximum(end - begin - least + 1, 0)
    starts = np.repeat(begin, count) + np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
    stop = np.repeat(end, count)
    if not len(starts):
        return starts, stop, np.zeros((0, 0), np.uint16), starts, starts
    size = int((end - begin).max())
    # Only suffixes that share their first bytes with another one can lie in an interval.
    prefix = positional_hash(_BYTE[data])
    head = substring_hashes(prefix, starts, starts + least)
    _, code, n = np.unique(head, return_inverse=True, return_counts=True)
    keep = n[code] > 1
    starts, stop, first = starts[keep], stop[keep], (starts == np.repeat(begin, count))[keep]
    if not len(starts):
        return starts, stop, np.zeros((0, 0), np.uint16), starts, starts
    rows = np.lib.stride_tricks.sliding_window_view(np.append(data, np.zeros(size, np.uint8)), size)[starts].astype(">u2")
    rows += 1
    rows[np.arange(size) >= (stop - starts)[:, None]] = 0
    order = np.argsort(rows.view(f"S{2 * size}").ravel(), kind="stable")
    starts, stop, rows, first = starts[order], stop[order], rows[order].astype(np.uint16), first[order]
    ends = rows == 0  # the end of a text equals nothing, not even another end
    np.copyto(rows, (300 + np.arange(len(rows)) % 60000).astype(np.uint16)[:, None], where=ends)
    left = np.where(first, -1 - np.arange(len(starts)), data[np.maximum(starts - 1, 0)].astype(np.int64))
    return starts, stop, rows, left, order


def later_spans(data: np.ndarray, begin: np.ndarray, end: np.ndarray, place: np.ndarray, least: int = LENGTH):
    """Spans of repeats that also occur at a smaller place: positions in ``data`` and lengths.

    ``place`` is the rank of each byte position's occurrence in corpus order.  An
    interval hands only its earliest suffix on to the enclosing one: the others
    are marked with the longer common prefix already.
    """
    starts, _, rows, left, _ = _suffix_array(data, begin, end, least)
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    rank = place[starts].tolist()
    skip = list(range(len(starts) + 1))  # each row's next row that is still a candidate
    out_at, out_len = [], []

    def nxt(i):
        while skip[i] != i:
            skip[i] = skip[skip[i]]
            i = skip[i]
        return i

    for length, i, j in suffix_intervals(rows, left, least):
        members, k = [], nxt(i)
        while k < j:
            members.append(k)
            k = nxt(k + 1)
        best = min(members, key=rank.__getitem__)
        for m in members:
            if m != best:
                out_at.append(m)
                out_len.append(length)
                skip[m] = m + 1
    return starts[np.array(out_at, np.int64)], np.array(out_len, np.int64)


#: Different pieces of a bin that one task holds; a larger bin is split first.
BIN = 500
#: An anchor with so many different pieces in one group of texts is not sent to a single partition.
LOCAL_HOT = 32
#: Bytes of text whose pieces are exchanged together.
GROUP = 4 << 20
_MASK40, _MASK48 = _U((1 << 40) - 1), _U((1 << 48) - 1)
_ROW = "p int, kind byte, a binary, b binary, c binary, d binary, e binary, f binary, g binary, h binary, i binary"
_SENT, _PASSED = 0, 1
_FOUND = "doc long, th long, s long, e long, a long, k int, hot boolean"


def _segments(part: np.ndarray, o: np.ndarray, size: int = 1 << 20):
    """Cut a chunk so that positions fit; neighbours overlap by one string less a byte."""
    if len(part) < 2 * size:
        yield 0, part, o[:-1], o[1:]
        return
    for base in range(0, max(len(part) - LENGTH + 1, 1), size):
        stop = min(base + size + LENGTH - 1, len(part))
        lo = np.clip(o[:-1], base, stop) - base
        hi = np.clip(o[1:], base, stop) - base
        some = hi > lo
        yield base, part[base:stop], lo[some], hi[some]


def _group_pieces(data: np.ndarray, offs: np.ndarray):
    """Pieces of a group of texts: text, begin in it, length, anchor's place in the piece, anchor hash, content hash."""
    out = []
    for lo, _, part, o in chunks(data, offs):
        for base, seg, s0, s1 in _segments(part, o):
            _, s, e, a, h, c = anchored_pieces(seg, s0, s1)
            if len(s):
                d = np.searchsorted(o, s + base, side="right") - 1
                out.append((d + lo, s + base - o[d], e - s, a - s, h, c))
    return [np.concatenate(x) for x in zip(*out, strict=True)] if out else None


def _places(batches):
    """Texts by groups: order key, tie key, bytes and offsets."""
    for b in batches:
        data, offs = text_column(b, "text")
        doc, th = (b.column(b.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("doc", "th"))
        for lo, hi, d, o in chunks(data, offs, GROUP):
            yield doc[lo:hi], th[lo:hi], d, o


def _found(doc, th, s, e, a=None, k=None, hot=None) -> pa.RecordBatch:
    """Rows of spans that are gone (no anchor), or of pieces whose bytes are wanted."""
    n = len(doc)
    rest = [pa.nulls(n, t) for t in (pa.int64(), pa.int32(), pa.bool_())] if a is None else [pa.array(a.view(np.int64)), pa.array(k.astype(np.int32)), pa.array(hot)]
    return pa.RecordBatch.from_arrays([*(pa.array(x.astype(np.int64)) for x in (doc, th, s, e)), *rest], names=["doc", "th", "s", "e", "a", "k", "hot"])


def _runs(*keys: np.ndarray) -> np.ndarray:
    """True at each row that differs from the one before it."""
    head = np.ones(len(keys[0]), bool)
    head[1:] = False
    for k in keys:
        head[1:] |= k[1:] != k[:-1]
    return head


def _merged(doc, th, s, e):
    """Spans of one text that touch, as one; the rows come sorted by text and begin."""
    if not len(doc):
        return doc, th, s, e
    text = np.cumsum(_runs(doc, th))
    shift = text * (int(e.max()) + 1)
    reach = np.maximum.accumulate(e + shift)
    head = np.ones(len(doc), bool)
    head[1:] = s[1:] + shift[1:] > reach[:-1]
    at = np.flatnonzero(head)
    return doc[at], th[at], s[at], np.maximum.reduceat(e, at)


def _dealt(partitions: int):
    """Pieces of whole texts without their bytes, dealt by anchor; of equal pieces in a group only the earliest."""

    def rows(p, kind, cols) -> pa.RecordBatch:
        n = len(p)
        cols = [*cols, *[pa.nulls(n, pa.binary())] * (9 - len(cols))]
        return pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), pa.array(np.full(n, kind, np.int8)), *cols], names=["p", "kind", *"abcdefghi"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = TaskContext.get()
        home = ctx.partitionId() if ctx else 0
        for doc, th, data, offs in _places(batches):
            got = _group_pieces(data, offs)
            if got is None:
                continue
            home += 1
            t, s, n, k, h, c = got
            h = mix(h)  # an anchor is the smallest of many hashes: its leading bits are not even
            order = np.lexsort((s, th[t], doc[t]))
            order = order[np.argsort(h[order] + c[order] * _U(3), kind="stable")]
            t, s, n, k, h, c = (x[order] for x in (t, s, n, k, h, c))
            d, y = doc[t], th[t]
            head = _runs(h, c)
            first = np.flatnonzero(head)[np.cumsum(head) - 1]
            gone = (d != d[first]) | (y != y[first]) | (s != s[first])
            if gone.any():
                out = np.flatnonzero(gone)
                out = out[np.lexsort((s[out], y[out], d[out]))]
                gd, gy, gs, ge = _merged(d[out], y[out], s[out], s[out] + n[out])
                one = np.array([0, len(gd)])
                yield rows([home % partitions], _PASSED, [packed(x.astype(np.int64), one) for x in (gd, gy, gs, ge)])
            d, y, s, n, k, h, c = (x[head] for x in (d, y, s, n, k, h, c))
            anchors, code, kinds = np.unique(h, return_inverse=True, return_counts=True)
            hot = (kinds >= LOCAL_HOT)[code]
            if hot.any():
                one = np.array([0, int(hot.sum())])
                cols = [x[hot].astype(np.int64) for x in (d, y, s, s + n)] + [_named(h[hot], partitions).view(np.int64), k[hot].astype(np.int64)]
                yield rows([home % partitions], _PASSED, [packed(x, one) for x in cols])
                marks = anchors[kinds >= LOCAL_HOT]
                h = np.concatenate((h[~hot], marks))
                d, y, s, n, k, c = (np.concatenate((x[~hot], np.zeros(len(marks), x.dtype))) for x in (d, y, s, n, k, c))
            order = np.lexsort((s, y, d))
            d, y, s, n, k, h, c = (x[order] for x in (d, y, s, n, k, h, c))
            cols = [h.astype(np.uint32), (h >> _U(32)).astype(np.uint8), c.astype(np.uint32), (c >> _U(32)).astype(np.uint16), d, y, s.astype(np.uint32), n.astype(np.uint8), k.astype(np.uint8)]
            p, packs = deal(target(h, partitions), cols)
            yield rows(p, _SENT, packs)

    return run


def _named(h: np.ndarray, partitions: int) -> np.ndarray:
    """Anchor as it is known after the exchange: partition and the 40 bits that were sent."""
    return target(h, partitions).astype(np.uint64) << _U(40) | (h & _MASK40)


_TYPES = (np.uint32, np.uint8, np.uint32, np.uint16, np.int64, np.int64, np.uint32, np.uint8, np.uint8)


def _met(most: int):
    """Pieces by anchor: later copies are spans; the earliest of each content is wanted where the anchor has several contents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = []
        for b in batches:
            kind = b.column(1).to_numpy()
            for i in np.flatnonzero(kind == _PASSED).tolist():
                one = b.slice(i, 1)
                cols = [unpacked(one.column(2 + j), np.int64)[0] for j in range(6) if one.column(2 + j).null_count == 0]
                if len(cols) == 4:
                    yield _found(*cols)
                else:
                    yield _found(*cols[:4], cols[4].view(np.uint64), cols[5], np.ones(len(cols[0]), bool))
            part = b.filter(pa.array(kind == _SENT))
            if part.num_rows:
                cols = [unpacked(part.column(2 + j), t) for j, t in enumerate(_TYPES)]
                p = np.repeat(part.column(0).to_numpy().astype(np.uint64), cols[0][1])
                a = p << _U(40) | cols[1][0].astype(np.uint64) << _U(32) | cols[0][0]
                c = cols[3][0].astype(np.uint64) << _U(32) | cols[2][0]
                got.append((a, c, *(x[0] for x in cols[4:])))
        if not got:
            return
        a, c, d, y, s, n, k = (np.concatenate(x) for x in zip(*got, strict=True))
        got.clear()
        order = np.lexsort((s, y, d, c, a))
        a, c, d, y, s, n, k = (x[order] for x in (a, c, d, y, s, n, k))
        s = s.astype(np.int64)
        mark = n == 0
        bin_head = _runs(a)
        begin = np.flatnonzero(bin_head)
        code = np.cumsum(bin_head) - 1
        marked = np.maximum.reduceat(mark, begin)[code] if len(begin) else mark
        head = _runs(a, c, n, k) & ~mark
        real = np.flatnonzero(~mark)
        kinds = np.bincount(code[head], minlength=len(begin))[code]
        first = np.maximum.accumulate(np.where(head, np.arange(len(a)), 0))
        gone = real[(d[real] != d[first[real]]) | (y[real] != y[first[real]]) | (s[real] != s[first[real]])]
        gone = gone[np.lexsort((s[gone], y[gone], d[gone]))]
        for lo in range(0, len(gone), 1 << 18):
            g = gone[lo : lo + (1 << 18)]
            yield _found(*_merged(d[g], y[g], s[g], s[g] + n[g]))
        want = np.flatnonzero(head & ((kinds > 1) | marked))
        for lo in range(0, len(want), 1 << 18):
            w = want[lo : lo + (1 << 18)]
            yield _found(d[w], y[w], s[w], s[w] + n[w], a[w], k[w], marked[w] | (kinds[w] > most))

    return run


_HELD = "a long, c long, lo int, hi int, k int, doc long, th long, s long, piece binary"


def _held(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 9
    types = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=["a", "c", "lo", "hi", "k", "doc", "th", "s", "piece"])


def _bytes_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Bytes of the wanted pieces ``w`` of each text; ``c`` says whether the bin is to be split."""
    for b in batches:
        data, offs = text_column(b, "text")
        doc, th, wanted = (b.column(b.schema.get_field_index(c)) for c in ("doc", "th", "w"))
        raw, rows = data.tobytes(), []
        for i in range(b.num_rows):
            d, y, base = doc[i].as_py(), th[i].as_py(), int(offs[i])
            for w in wanted[i].as_py():
                rows.append((w["a"], int(w["hot"]), 0, LENGTH - K, w["k"], d, y, w["s"], raw[base + w["s"] : base + w["e"]]))
            if len(rows) > 20_000:
                yield _held(rows)
                rows = []
        yield _held(rows)


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Parts of pieces for either half of the strings' places around the anchor, keyed by the bytes all strings of the half share.

    A string that begins ``i`` bytes before the anchor covers ``[-i, LENGTH - i)``
    around it; all with ``lo <= i <= hi`` share ``[-lo, LENGTH - hi)``.  At
    ``lo == hi`` these are the strings themselves.
    """
    for b in batches:
        out = []
        for r in b.to_pylist():
            k, piece = r["k"], r["piece"]
            mid = (r["lo"] + r["hi"]) // 2
            for lo, hi in {(r["lo"], mid), (min(mid + 1, r["hi"]), r["hi"])}:
                if max(lo, k + LENGTH - len(piece)) > min(hi, k):
                    continue  # the piece holds no such string; if it does, it holds all they share
                core, begin = piece[k - lo : k - hi + LENGTH], max(0, k - hi)
                part = piece[begin : k - lo + LENGTH]
                key = xxhash.xxh3_64_intdigest(core, seed=lo * 128 + hi)
                out.append((_signed(key) ^ r["a"], _signed(xxhash.xxh3_64_intdigest(part, seed=k - begin)), lo, hi, k - begin, r["doc"], r["th"], r["s"] + begin, part))
        yield _held(out)


def _pieces_of(table: pa.Table):
    col = table.column("piece").combine_chunks() if isinstance(table.column("piece"), pa.ChunkedArray) else table.column("piece")
    col = col.cast(pa.large_binary())
    offs = np.frombuffer(col.buffers()[1], np.int64, len(col) + 1, col.offset * 8)
    data = np.frombuffer(col.buffers()[2], np.uint8)[offs[0] : offs[-1]]
    return data, offs - offs[0], *(table.column(c).to_numpy() for c in ("a", "doc", "th", "s"))


def _bins(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Later occurrences in bins that arrive sorted by anchor; a bin is held whole, it is bounded."""
    rest = None
    for b in batches:
        t = pa.Table.from_batches([b])
        t = t if rest is None else pa.concat_tables([rest, t])
        a = t.column("a").to_numpy()
        edge = np.append(0, np.flatnonzero(a[1:] != a[:-1]) + 1)  # the last bin may go on in the next batch
        lo = 0
        while edge[-1] - lo >= rows:
            hi = int(edge[np.searchsorted(edge, lo + rows)])
            yield from _spans_of(t.slice(lo, hi - lo))
            lo = hi
        rest = t.slice(lo)
    if rest is not None:
        yield from _spans_of(rest)


def _spans_of(t: pa.Table) -> Iterator[pa.RecordBatch]:
    if not t.num_rows:
        return
    data, offs, a, doc, th, s = _pieces_of(t)
    order = np.lexsort((s, th, doc, a))
    again = order[~_runs(a[order], doc[order], th[order], s[order])]  # a repeated row's pieces
    begin, end = np.delete(offs[:-1], again), np.delete(offs[1:], again)
    doc, th, s = (np.delete(x, again) for x in (doc, th, s))
    owner = np.repeat(np.arange(len(doc)), end - begin)
    at = gather_runs(begin, end - begin)
    rank = np.empty(len(data), np.int64)  # corpus order of every byte position
    rank[at[np.lexsort((s[owner] + at - begin[owner], th[owner], doc[owner]))]] = np.arange(len(at))
    at, length = later_spans(data, begin, end, rank)
    p = np.searchsorted(begin, at, side="right") - 1
    b = s[p] + at - begin[p]
    order = np.lexsort((b, th[p], doc[p]))
    yield _found(*_merged(doc[p][order], th[p][order], b[order], (b + length)[order]))


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        data, offs = text_column(b, "text")
        spans = b.column(b.schema.get_field_index("spans"))
        ids = b.column(b.schema.get_field_index("doc_id")).cast(pa.int64())
        owner = np.repeat(np.arange(b.num_rows), np.diff(spans.offsets.to_numpy()))[: len(spans.flatten())]
        flat = spans.flatten()
        begin, end = (flat.field(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 1))
        for lo, hi, d, o in chunks(data, offs):
            change = np.zeros(len(d) + 1, np.int32)
            mine = np.flatnonzero((owner >= lo) & (owner < hi))
            base = o[owner[mine] - lo]
            np.add.at(change, base + begin[mine], 1)
            np.add.at(change, base + end[mine], -1)
            gone = np.cumsum(change[:-1]) > 0
            edge = gone.copy()
            edge[1:] &= ~gone[:-1]
            cut = o[:-1][o[:-1] < len(d)]
            edge[cut] = gone[cut]
            sums = [np.concatenate(([0], np.cumsum(x))) for x in (gone, edge)]
            removed, runs = (x[o[1:]] - x[o[:-1]] for x in sums)
            digest = [hashlib.sha256((d[x:y][~gone[x:y]] if r else d[x:y]).tobytes()).hexdigest() for x, y, r in zip(o[:-1].tolist(), o[1:].tolist(), removed.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [ids.slice(lo, hi - lo), pa.array(np.diff(o)), pa.array(removed.astype(np.int64)), pa.array(runs.astype(np.int64)), pa.array(digest, pa.string())],
                names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"],
            )


def _source(docs: DataFrame) -> DataFrame:
    """``doc_id, doc, th, text``: order keys beside the id; the tie key is 0 unless ids repeat with different texts or are null."""
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    h = F.xxhash64("text")
    per = src.select("doc_id", h.alias("h")).groupBy("doc_id").agg(F.min("h").alias("lo"), F.max("h").alias("hi"), F.count("*").alias("n"))
    odd = per.where("lo <> hi or doc_id is null").limit(1).count() > 0
    return src.select("doc_id", F.coalesce("doc_id", F.lit(-(1 << 63))).alias("doc"), (h if odd else F.lit(0).cast("long")).alias("th"), "text")


def repeated_spans(docs: DataFrame, most: int = BIN) -> DataFrame:
    """``doc, th, s, e``: spans of bytes covered by a string that also starts earlier; see :func:`remove_repeats` for the order.

    Only hashes of the pieces are exchanged, and of equal pieces in a group of texts
    only the earliest.  Later copies of a piece go whole; where an anchor has several
    different pieces, the bytes of the earliest of each are fetched and its bin is
    scanned.  Equality of whole pieces rests on 85 bits of two hashes and on their length.
    """
    return _repeated(_source(docs), docs.sparkSession, most)


def _repeated(src: DataFrame, spark: SparkSession, most: int) -> DataFrame:
    partitions = parts(spark)
    place = ["doc", "th", "s"]
    rows = src.where(F.octet_length("text") >= LENGTH).select("doc", "th", "text").mapInArrow(_dealt(partitions), _ROW)
    found, _ = stage(rows.repartitionById(partitions, F.col("p")).mapInArrow(_met(most), _FOUND), "found")
    spans = found.where("a is null").select(*place, "e")
    wanted = found.where("a is not null").groupBy("doc", "th").agg(F.collect_list(F.struct("s", "e", "a", "k", "hot")).alias("w"))
    held, held_path = stage(src.join(wanted, ["doc", "th"]).select("doc", "th", "text", "w").mapInArrow(_bytes_of, _HELD), "pieces")
    cold, hot = held.where("c = 0"), held.where("c = 1")
    while not hot.isEmpty():
        split, path = stage(hot.mapInArrow(_split, _HELD), "pieces")
        first = split.groupBy("a", "c").agg(F.min(F.struct(*place)).alias("f"))
        several = first.groupBy("a").agg(F.count("*").alias("kinds")).where("kinds > 1")
        first, first_path = stage(first.join(several, "a", "left"), "first")
        met = split.join(first, ["a", "c"])
        same = F.struct(*place) == F.col("f")
        gone, _ = stage(met.where(~same).select(*place, (F.col("s") + F.length("piece")).alias("e")), "spans")
        left, left_path = stage(met.where(same & F.col("kinds").isNotNull()).select(*split.columns, "kinds"), "pieces")
        spans = spans.unionByName(gone)
        large = (F.col("kinds") > most) & (F.col("lo") < F.col("hi"))
        cold, hot = cold.unionByName(left.where(~large).select(*split.columns)), left.where(large).select(*split.columns)
        for p in (path, first_path):
            drop(spark, p)
    scanned = cold.select("a", *place, "piece").repartition(partitions, "a").sortWithinPartitions("a").mapInArrow(_bins, _FOUND)
    return spans.unionByName(scanned.select(*place, "e"))


def remove_repeats(docs: DataFrame, most: int = BIN) -> DataFrame:
    """Per document what is left after removing each byte of a string of 100 bytes that starts earlier.

    A null text is empty; texts under 100 bytes keep everything; an empty table gives
    no rows; columns but ``doc_id`` and ``text`` are not read.  Equal rows are one place
    in corpus order and keep what the first of them keeps.  Rows of one id with different
    texts are different documents, ordered by a hash of the text; rows without an id
    come before all others in the same order.
    """
    src = _source(docs)
    spans = _repeated(src, docs.sparkSession, most).groupBy("doc", "th").agg(F.collect_list(F.struct("s", "e")).alias("spans"))
    empty = F.expr("cast(array() as array<struct<s: bigint, e: bigint>>)")
    joined = src.join(spans, ["doc", "th"], "left").select("doc_id", "text", F.coalesce("spans", empty).alias("spans"))
    return joined.mapInArrow(_digest, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
