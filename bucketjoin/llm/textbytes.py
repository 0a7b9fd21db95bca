"""Vectorised text primitives on UTF-8 bytes: chunking, words, shingles, pre-tokens.

Everything works on one numpy byte array that holds many documents one after
another plus their offsets, so a document costs a few array operations instead of
a Python loop.  Arrays stay small because callers walk a batch in chunks of a
quarter of a megabyte; a longer document forms a chunk of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

__all__ = [
    "CHUNK", "chunks", "weights", "text_column", "mix", "words", "shingles", "pretokens",
    "positional_hash", "substring_hashes", "first_and_codes", "gather_runs",
]

CHUNK = 1 << 18
_U = np.uint64
_ODD = _U(0x9E3779B97F4A7C15 | 1)


def _table(seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 2**64, 256, dtype=np.uint64)


_BYTE = _table(20240)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BYTE_LOWER = _BYTE[_LOWER]
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_BASE = _U(0xD6E8FEB86659FD93)
_BASE_INV = _U(pow(int(_BASE), -1, 2**64))
_SHINGLE = _U(0xA0761D6478BD642F)

_pows: dict[str, np.ndarray] = {"p": np.ones(1, np.uint64), "i": np.ones(1, np.uint64)}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, cached per worker."""
    if len(_pows["p"]) < n + 1:
        size = max(n + 1, CHUNK + 1)
        for key, base in (("p", _BASE), ("i", _BASE_INV)):
            a = np.full(size, base, np.uint64)
            a[0] = 1
            _pows[key] = np.multiply.accumulate(a)
    return _pows["p"][: n + 1], _pows["i"][: n + 1]


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over all 64 output bits."""
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U(33))
    x = x * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


def weights(k: int) -> list[np.uint64]:
    """Position weights of a sequence of ``k`` hashes."""
    return [_U(pow(int(_SHINGLE), j, 2**64)) for j in range(k)]


def text_column(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and int64 offsets of a string column; a null text counts as empty."""
    col = batch.column(batch.schema.get_field_index(name))
    col = pc.fill_null(col.cast(pa.large_string()), "")
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    offs = np.frombuffer(col.buffers()[1], np.int64, len(col) + 1, col.offset * 8) if len(col) else np.zeros(1, np.int64)
    data = col.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data, offs


def chunks(data: np.ndarray, offs: np.ndarray, limit: int = CHUNK) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Walk documents in runs of at most ``limit`` bytes (one document at least)."""
    n, lo = len(offs) - 1, 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1)
        hi = min(hi, n, lo + (1 << 16))
        yield lo, hi, data[offs[lo] : offs[hi]], (offs[lo : hi + 1] - offs[lo]).astype(np.int64)
        lo = hi


def positional_hash(vals: np.ndarray) -> np.ndarray:
    """Prefix sums of byte values times position powers; length is len(vals)+1."""
    p, _ = _powers(len(vals))
    out = np.zeros(len(vals) + 1, np.uint64)
    np.cumsum(vals * p[: len(vals)], out=out[1:])
    return out


def substring_hashes(prefix: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the substrings [start, end)."""
    _, inv = _powers(len(prefix) - 1)
    return mix((prefix[ends] - prefix[starts]) * inv[starts] + (ends - starts).astype(np.uint64) * _ODD)


def words(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words ``[^\\x20\\x09-\\x0D]+`` with A-Z lower-cased.

    Returns start, end, 64-bit hash and document index of each word.
    """
    n = len(data)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(0, np.uint64), z
    inside = ~_SPACE[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    cut = offs[(offs > 0) & (offs < n)]
    first[cut] = inside[cut]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    last[cut - 1] = inside[cut - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    h = substring_hashes(positional_hash(_BYTE_LOWER[data]), starts, ends)
    doc = np.searchsorted(offs, starts, side="right") - 1
    return starts, ends, h, doc


def shingles(h: np.ndarray, doc: np.ndarray, n_docs: int, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word shingles (a shorter document: its whole sequence) and their documents."""
    if not len(h):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    count = np.bincount(doc, minlength=n_docs)
    acc = np.zeros(max(len(h) - k + 1, 0), np.uint64)
    for j, w in enumerate(weights(k)):
        acc += h[j : j + len(acc)] * w
    whole = np.flatnonzero(doc[: len(acc)] == doc[k - 1 :][: len(acc)]) if len(acc) else np.zeros(0, np.int64)
    out, of = mix(acc[whole]), doc[whole]
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        begin = np.concatenate(([0], np.cumsum(count)))
        extra = np.empty(len(short), np.uint64)
        with np.errstate(over="ignore"):
            for i, d in enumerate(short):
                extra[i] = (h[begin[d] : begin[d + 1]] * np.array(weights(int(count[d])), np.uint64)).sum() + _U(int(count[d]) * 7919)
        out, of = np.concatenate((out, mix(extra ^ _ODD))), np.concatenate((of, short))
        order = np.argsort(of, kind="stable")
        out, of = out[order], of[order]
    return out, of


def first_and_codes(h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct values, the index of one occurrence of each, and each element's code."""
    import pandas as pd

    codes, uniq = pd.factorize(h)
    at = np.empty(len(uniq), np.int64)
    at[codes[::-1]] = np.arange(len(h) - 1, -1, -1)
    return uniq, at, codes


def gather_runs(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices of all elements of the runs [start, start+length), run after run."""
    total = int(lengths.sum())
    before = np.cumsum(lengths) - lengths
    return np.repeat(starts - before, lengths) + np.arange(total)


# ---------------------------------------------------------------- pre-tokens
# Byte classes: 0 letter, 1 number, 2 other, 3 white space, 4 not handled here.
_CLASS = np.full(256, 4, np.uint8)
_CLASS[:128] = 2
_CLASS[[c for c in range(128) if chr(c).isalpha()]] = 0
_CLASS[48:58] = 1
_CLASS[[32, 9, 10, 11, 12, 13]] = 3
_CLASS[28:32] = 4
_LEAD2 = np.zeros(256, bool)
_LEAD2[[*range(0xC3, 0xCA), 0xD0, 0xD1]] = True  # two-byte leads all of whose characters are letters, but for the two signs below
_ENDINGS1 = np.zeros(256, bool)
_ENDINGS1[[ord(c) for c in "stmd"]] = True


def pretokens(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte-level BPE pre-tokens of documents in a handled set of characters.

    The split is the usual one of byte-level BPE: a contraction, or an optional
    blank with a run of letters, of numbers or of other characters, or white space
    (but for its last character where a token follows).  Returns the starts, the
    ends, and a flag per document: False where a character is outside the handled
    set (ASCII, Latin, basic Cyrillic letters, general punctuation), so that the
    caller has to ask the library.
    """
    n = len(data)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.ones(len(offs) - 1, bool)
    c = _CLASS[data]
    if (data >= 128).any():
        lead = np.flatnonzero(_LEAD2[data[:-1]])
        nxt = data[lead + 1]
        sign = (data[lead] == 0xC3) & ((nxt == 0x97) | (nxt == 0xB7))
        c[lead] = c[lead + 1] = np.where(sign, 2, 0)
        tri = np.flatnonzero((data[:-2] == 0xE2) & (data[1:-1] == 0x80) & (data[2:] >= 0x90) & (data[2:] <= 0xA7))
        c[tri] = c[tri + 1] = c[tri + 2] = 2
    ok = np.ones(len(offs) - 1, bool)
    odd = np.flatnonzero(c == 4)
    if len(odd):
        ok[np.searchsorted(offs, odd, side="right") - 1] = False
    begin = np.zeros(n, bool)
    begin[offs[:-1][offs[:-1] < n]] = True
    space, blank = c == 3, data == 32
    s = np.ones(n, bool)
    s[1:] = c[1:] != c[:-1]
    attached = np.zeros(n, bool)
    attached[1:] = ~space[1:] & blank[:-1] & ~begin[1:]
    s &= ~attached
    before_token = np.zeros(n, bool)  # white space right before a token of the same document
    before_token[:-1] = space[:-1] & ~space[1:] & ~begin[1:]
    s |= before_token | begin
    quote = np.flatnonzero((data[:-1] == 39) & s[:-1] & ~begin[1:]) if n > 1 else np.zeros(0, np.int64)
    if len(quote):
        one = quote[_ENDINGS1[data[quote + 1]]]
        rest = quote[~_ENDINGS1[data[quote + 1]]]
        rest = rest[rest + 2 < n]
        rest = rest[~begin[rest + 2]]
        pair = data[rest + 1].astype(np.uint16) << 8 | data[rest + 2]
        two = rest[np.isin(pair, [0x7265, 0x7665, 0x6C6C])]
        for at, size in ((one, 2), (two, 3)):
            s[at + 1] = False
            end = at + size
            end = end[end < n]
            s[end[(c[end] == 0) & ~begin[end]]] = True
    starts = np.flatnonzero(s)
    return starts, np.append(starts[1:], n), ok
