"""Streaming encoding and decoding with a SentencePiece vocabulary.

The lattice of a text has its character boundaries as states and the pieces as
edges.  The trellis keeps the boundaries of the last ``longest piece`` characters
only; ids are committed as soon as the backpointer paths of all boundaries in that
window run through one boundary.

For a unigram model the best path maximises the sum of scores.  For a BPE model the
sum of scores does not give the library's ids, so an edge is admissible only if its
piece and the one before it are stable under the model's merges; then each boundary
has exactly one backpointer, which is the last piece of the prefix's encoding.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runs_table import RunsTable
from .shared import lean
from .textbytes import _BYTE, chunks, first_and_codes, gather_runs, positional_hash, substring_hashes, text_column

__all__ = ["PieceModel", "StreamingEncoder", "encode_documents", "decode_ids", "model_of"]

SPACE = "▁"
MAX_WORDS, MAX_PAIRS = 1_200_000, 500_000


_CODES = 257  # characters up to U+00FF one by one, and one code for the rest


def _codes_of(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and codes of the characters of UTF-8 bytes."""
    at = np.flatnonzero((data & 0xC0) != 0x80)
    first = data[at].astype(np.int16)
    second = data[np.minimum(at + 1, len(data) - 1)].astype(np.int16)
    return at, np.where(first < 128, first, np.where((first == 0xC2) | (first == 0xC3), (first & 3) << 6 | (second & 63), 256))


class PieceModel:
    """Pieces, scores and merge order of a SentencePiece file."""

    def __init__(self, path: str, kind: str = "bpe"):
        import sentencepiece

        self.sp = sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.vocab_size()
        plain = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.kind = kind
        self.ids = {sp.id_to_piece(i): i for i in plain}
        self.score = {p: sp.get_score(i) for p, i in self.ids.items()}
        self.byte_id = {b: i for b in range(256) if sp.is_byte(i := sp.piece_to_id(f"<0x{b:02X}>"))}
        self.unknown = sp.unk_id()
        self.longest = max(map(len, self.ids), default=1)
        self.worst = min(self.score.values(), default=0.0) - 10.0  # of a character outside the vocabulary
        self.ends = sorted({len(p) for p in self.ids}, reverse=True)
        self.follow: dict[str, dict[str, bool]] = {}  # a piece, then the pieces known to be stable behind it or not
        self.known = 0
        self.cuts = self._cuts()
        raw = [p.replace(SPACE, " ").encode() for p in map(sp.id_to_piece, range(n))]
        for b, i in self.byte_id.items():
            raw[i] = bytes([b])
        for i in range(n):
            if sp.is_control(i):
                raw[i] = b""
        raw[self.unknown] = " ⁇ ".encode()
        self.piece_length = np.array([len(r) for r in raw], np.int64)
        self.piece_begin = np.cumsum(self.piece_length) - self.piece_length
        self.piece_bytes = np.frombuffer(b"".join(raw), np.uint8)

    def merge(self, s: str) -> list[str]:
        """Plain merging of a short string: best score first, leftmost of equals."""
        parts, score = list(s), self.score
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                v = score.get(parts[i] + parts[i + 1])
                if v is not None and (best is None or v > best):
                    best, at = v, i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _cuts(self) -> np.ndarray:
        """Character pairs that stand side by side in no piece: between them the lattice falls apart."""
        seen = np.zeros((_CODES, _CODES), bool)
        for p in self.ids:
            c = _codes_of(np.frombuffer(p.replace(SPACE, " ").encode(), np.uint8))[1]
            seen[c[:-1], c[1:]] = True
        return ~seen

    def after(self, piece: str) -> dict[str, bool]:
        """What is known of pieces behind ``piece``; the empty string stands for the start."""
        got = self.follow.get(piece)
        if got is None:
            got = self.follow[piece] = {}
        return got

    def stable(self, a: str, b: str) -> bool:
        """Whether merging ``a`` followed by ``b`` leaves exactly these two pieces (``a`` empty: ``b`` alone)."""
        known = self.after(a)
        got = known.get(b)
        if got is None:
            if self.known >= MAX_PAIRS:
                self.follow.clear()
                self.known, known = 0, self.after(a)
            self.known += 1
            got = known[b] = self.merge(a + b) == ([a, b] if a else [b])
        return got

    def emit(self, piece: str) -> list[int]:
        i = self.ids.get(piece)
        if i is not None:
            return [i]
        if self.byte_id:
            return [self.byte_id[b] for b in piece.encode()]
        return [self.unknown]


class StreamingEncoder:
    """Feeds characters, commits pieces once all surviving paths agree on a boundary."""

    def __init__(self, model: PieceModel):
        self.m = model
        self.text = ""  # characters after the last committed boundary
        self.back = [0]  # backpointer of each boundary, as a boundary of the window
        self.best = [0.0]
        self.before = ""  # the last committed piece
        self.widest = 1

    def _piece(self, at: int) -> str:
        """The piece that ends at a boundary of the window; at 0 the committed one."""
        return self.text[self.back[at] : at] if at else self.before

    def feed(self, s: str) -> list[str]:
        """Characters in, committed pieces out."""
        m, out = self.m, []
        step = m.longest
        for lo in range(0, len(s), step):
            self.text += s[lo : lo + step]
            for end in range(len(self.back), len(self.text) + 1):
                self._extend(end)
            self.widest = max(self.widest, len(self.text))
            out += self._commit()
        return out

    def _extend(self, end: int) -> None:
        m, text = self.m, self.text
        if m.kind == "bpe":
            for n in m.ends:
                lo = end - n
                if lo >= 0 and (n == 1 or text[lo:end] in m.ids) and m.stable(self._piece(lo), text[lo:end]):
                    self.back.append(lo)
                    return
            self.back.append(end - 1)
            return
        best, at = -np.inf, end - 1
        for n in m.ends:
            lo = end - n
            if lo < 0:
                continue
            v = m.score.get(text[lo:end], m.worst if n == 1 else None)
            if v is not None and self.best[lo] + v > best:
                best, at = self.best[lo] + v, lo
        self.back.append(at)
        self.best.append(best)

    def _commit(self) -> list[str]:
        """Trace the paths of all boundaries that a later piece can start from, until they meet."""
        end = len(self.text)
        live = set(range(max(0, end - self.m.longest + 1), end + 1))
        while len(live) > 1:
            top = max(live)
            live.discard(top)
            live.add(self.back[top])
        meet = live.pop()
        pieces = self._path(meet)
        if meet:
            self.before = pieces[-1]
            self.text = self.text[meet:]
            self.back = [0] + [b - meet for b in self.back[meet + 1 :]]
            if self.m.kind != "bpe":
                self.best = [v - self.best[meet] for v in self.best[meet:]]
        return pieces

    def _path(self, end: int) -> list[str]:
        out = []
        while end > 0:
            out.append(self.text[self.back[end] : end])
            end = self.back[end]
        return out[::-1]

    def finish(self) -> list[str]:
        out = self._path(len(self.text))
        self.text, self.back, self.best, self.before = "", [0], [0.0], ""
        return out

    def encode(self, s: str) -> list[int]:
        return [i for p in self.feed(s) + self.finish() for i in self.m.emit(p)]


GROUP = 4 << 20


class _Words:
    """Ids of the distinct parts between which the lattice falls apart, each encoded once; a bounded table of a worker."""

    def __init__(self, model: PieceModel):
        self.model, self.encoder = model, StreamingEncoder(model)
        self.table = RunsTable(self._encode, MAX_WORDS)

    def _encode(self, parts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        found = [self.encoder.encode(p.replace(" ", SPACE)) for p in parts]
        lengths = np.fromiter(map(len, found), np.int64, len(found))
        return lengths, np.fromiter(chain.from_iterable(found), np.uint32, int(lengths.sum()))

    def _parts(self, padded: np.ndarray, o: np.ndarray) -> np.ndarray:
        """Starts of the parts."""
        head = np.zeros(len(padded), bool)
        if self.model.kind == "bpe":
            at, c = _codes_of(padded)
            head[at[1:]] = self.model.cuts[c[:-1], c[1:]]
            if (padded == 0x81).any():  # the mark itself may stand in a text: keep its surroundings whole
                at = np.flatnonzero((padded[:-2] == 0xE2) & (padded[1:-1] == 0x96) & (padded[2:] == 0x81))
                for shift in range(4):
                    head[np.minimum(at + shift, len(head) - 1)] = False
        head[o[:-1][o[1:] > o[:-1]]] = True
        return np.flatnonzero(head)

    def ids(self, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids and the number of each document; a non-empty text is preceded by one blank, as the model does."""
        full = np.flatnonzero(offs[1:] > offs[:-1])
        padded = np.insert(data, offs[full], 32)
        size = offs[1:] - offs[:-1]
        o = np.concatenate(([0], np.cumsum(size + (size > 0))))
        if not len(padded):
            return np.zeros(0, np.int32), np.zeros(len(size), np.int64)
        starts, h = [], []
        for lo, hi, d, q in chunks(padded, o):
            s = self._parts(d, q)
            h.append(substring_hashes(positional_hash(_BYTE[d]), s, np.append(s[1:], len(d))))
            starts.append(s + o[lo])
        starts, h = np.concatenate(starts), np.concatenate(h)
        ends = np.append(starts[1:], len(padded))
        uniq, at, codes = first_and_codes(h)

        def texts(new: np.ndarray) -> list[str]:
            raw, i = padded.tobytes(), at[new]
            return [raw[s:e].decode() for s, e in zip(starts[i].tolist(), ends[i].tolist(), strict=True)]

        rows = self.table.rows(uniq, texts)[codes]
        n = self.table.counts[rows].astype(np.int64)
        total = np.concatenate(([0], np.cumsum(n)))
        edge = total[np.searchsorted(starts, o)]
        return self.table.pool[gather_runs(self.table.begin[rows], n)], edge[1:] - edge[:-1]


def decode_ids(model: PieceModel, ids: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Text bytes of documents and their offsets: pieces joined, marks as blanks, without the leading blank."""
    lengths = model.piece_length[ids]
    data = model.piece_bytes[gather_runs(model.piece_begin[ids], lengths)]
    total = np.concatenate(([0], np.cumsum(lengths)))
    offs = total[np.concatenate(([0], np.cumsum(n)))]
    size = offs[1:] - offs[:-1]
    lead = offs[:-1][size > 0]
    lead = lead[data[lead] == 32]
    drop = np.zeros(len(size), np.int64)
    drop[np.searchsorted(offs, lead, side="right") - 1] = 1
    return np.delete(data, lead), np.concatenate(([0], np.cumsum(size - drop)))


_models: dict[tuple[str, str], _Words] = {}


def model_of(path: str, kind: str = "bpe") -> _Words:
    if (path, kind) not in _models:
        _models[path, kind] = _Words(PieceModel(path, kind))
    return _models[path, kind]


def encode_documents(docs: DataFrame, model_path: str, kind: str = "bpe", with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_tokens, ids_crc32, round_trip`` (and ``ids``) of every whole text.

    ``ids_crc32`` is of the ids as little-endian unsigned 32-bit integers;
    ``round_trip`` tells whether decoding gives the text's bytes again (not so for a
    text that holds the space mark itself, which decodes to a blank).  A null or
    empty text has no ids.  Rows are handled one by one; further columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = model_of(model_path, kind)
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs, GROUP):
                ids, n = words.ids(d, o)
                back, at = decode_ids(words.model, ids, n)
                edge = np.concatenate(([0], np.cumsum(n)))
                raw = memoryview(ids.astype("<u4").tobytes())
                crc = [zlib.crc32(raw[4 * s : 4 * e]) for s, e in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)]
                if len(back) == len(d) and (at == o).all():
                    wrong = np.flatnonzero(back != d)
                    same = np.ones(hi - lo, bool)
                    same[np.searchsorted(o, wrong, side="right") - 1] = False
                else:
                    same = np.array([back[at[i] : at[i + 1]].tobytes() == d[o[i] : o[i + 1]].tobytes() for i in range(hi - lo)])
                cols = [b.column(0).slice(lo, hi - lo), pa.array(n), pa.array(crc, pa.int64()), pa.array(same)]
                names = ["doc_id", "n_tokens", "ids_crc32", "round_trip"]
                if with_ids:
                    cols.append(pa.ListArray.from_arrays(pa.array(edge, pa.int32()), pa.array(ids, pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(cols, names=names)

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return src.mapInArrow(lean(run), "doc_id long, n_tokens long, ids_crc32 long, round_trip boolean" + (", ids array<int>" if with_ids else ""))
