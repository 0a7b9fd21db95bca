"""Byte-level BPE pieces of distinct pre-tokens, kept in a bounded per-worker table."""

from __future__ import annotations

import os
from itertools import chain

import numpy as np

from .runs_table import RunsTable
from .textbytes import _BYTE, chunks, first_and_codes, gather_runs, positional_hash, pretokens, substring_hashes

__all__ = ["PieceTable", "piece_table", "GROUP"]

#: Bytes of documents that are looked up together.
GROUP = 8 << 20

MAX_ENTRIES = 1_200_000


class PieceTable:
    """Maps the hash of a pre-token to its piece ids, asking the library once per distinct one.

    The table holds at most ``MAX_ENTRIES`` pre-tokens; beyond that it starts afresh,
    which costs time but changes no result.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.table = RunsTable(self._encode, MAX_ENTRIES)

    def _encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        lengths, flat = [], []
        for lo in range(0, len(texts), 4096):
            found = [e.ids for e in self.tokenizer.encode_batch_fast(texts[lo : lo + 4096], add_special_tokens=False)]
            lengths.append(np.fromiter(map(len, found), np.int64, len(found)))
            flat.append(np.fromiter(chain.from_iterable(found), np.uint32, int(lengths[-1].sum())))
        return np.concatenate(lengths), np.concatenate(flat)

    def rows(self, data: np.ndarray, h: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Table row of each pre-token."""
        uniq, at, codes = first_and_codes(h)

        def texts(new: np.ndarray) -> list[str]:
            raw, i = data.tobytes(), at[new]
            return [raw[s:e].decode() for s, e in zip(starts[i].tolist(), ends[i].tolist(), strict=True)]

        return self.table.rows(uniq, texts)[codes]

    def _tokens(self, data: np.ndarray, offs: np.ndarray):
        starts, ends, h = [], [], []
        ok = np.ones(len(offs) - 1, bool)
        for lo, hi, d, o in chunks(data, offs):
            s, e, ok[lo:hi] = pretokens(d, o)
            h.append(substring_hashes(positional_hash(_BYTE[d]), s, e))
            starts.append(s + offs[lo])
            ends.append(e + offs[lo])
        starts, ends, h = (np.concatenate(a) if a else np.zeros(0, np.int64) for a in (starts, ends, h))
        if len(data):
            raw = data.tobytes()
            for s in self.special:
                at = raw.find(s)
                while at >= 0:
                    ok[int(np.searchsorted(offs, at, side="right")) - 1] = False
                    at = raw.find(s, at + 1)
        if not ok.all():
            keep = ok[np.searchsorted(offs, starts, side="right") - 1]
            starts, ends, h = starts[keep], ends[keep], h[keep]
        return starts, ends, h, ok

    def _whole(self, data: np.ndarray, offs: np.ndarray, docs: np.ndarray) -> list[list[int]]:
        texts = [data[offs[d] : offs[d + 1]].tobytes().decode() for d in docs]
        return [e.ids for e in self.tokenizer.encode_batch(texts, add_special_tokens=False)]

    def count(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Number of ids of each document: pieces per distinct pre-token, joined and summed."""
        starts, ends, h, ok = self._tokens(data, offs)
        total = np.zeros(len(starts) + 1, np.int64)
        if len(starts):
            rows = self.rows(data, h, starts, ends)
            np.cumsum(self.table.counts[rows], out=total[1:])
        edge = np.searchsorted(starts, offs)
        out = total[edge[1:]] - total[edge[:-1]]
        odd = np.flatnonzero(~ok)
        if len(odd):
            out[odd] = [len(ids) for ids in self._whole(data, offs, odd)]
        return out

    def ids(self, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids, document after document, and the number of each document."""
        starts, ends, h, ok = self._tokens(data, offs)
        rows = self.rows(data, h, starts, ends) if len(starts) else np.zeros(0, np.int64)
        lengths = self.table.counts[rows].astype(np.int64)
        flat = self.table.pool[gather_runs(self.table.begin[rows], lengths)]
        total = np.concatenate(([0], np.cumsum(lengths)))
        edge = total[np.searchsorted(starts, offs)]
        n = edge[1:] - edge[:-1]
        odd = np.flatnonzero(~ok)
        if len(odd):
            cut = np.split(flat, edge[1:-1]) if len(n) > 1 else [flat]
            for d, ids in zip(odd, self._whole(data, offs, odd), strict=True):
                cut[d] = np.asarray(ids, np.uint32)
                n[d] = len(ids)
            flat = np.concatenate(cut)
        return flat, n


_tables: dict[str, PieceTable] = {}


def piece_table(path: str) -> PieceTable:
    """The worker's table for a tokenizer file; it lives as long as the worker."""
    if path not in _tables:
        _tables[path] = PieceTable(path)
    return _tables[path]
