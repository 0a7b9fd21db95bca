"""A bounded table from 64-bit keys to runs of ids, in flat arrays."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

__all__ = ["RunsTable"]


class RunsTable:
    """Keeps the ids of at most ``most`` keys; beyond that it starts afresh, which costs time only."""

    def __init__(self, make: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], most: int):
        self.make, self.most = make, most
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(0, np.uint64)
        self.counts = np.zeros(1 << 16, np.int32)
        self.begin = np.zeros(1 << 16, np.int64)
        self.pool = np.zeros(1 << 18, np.uint32)
        self.used = 0
        self._index = None

    def _grown(self, a: np.ndarray, size: int) -> np.ndarray:
        if size <= len(a):
            return a
        out = np.zeros(max(size, len(a) * 3 // 2), a.dtype)
        out[: len(a)] = a
        return out

    def rows(self, uniq: np.ndarray, text_of: Callable[[np.ndarray], list[str]]) -> np.ndarray:
        """Table row of each distinct key; ``text_of`` gives the texts of those not yet known."""
        import pandas as pd

        if len(self.keys) + len(uniq) > max(self.most, len(uniq)):
            self.clear()
        if self._index is None:
            self._index = pd.Index(self.keys)
        found = self._index.get_indexer(uniq) if len(self.keys) else np.full(len(uniq), -1)
        new = np.flatnonzero(found < 0)
        if len(new):
            lengths, flat = self.make(text_of(new))
            n = len(self.keys)
            self.counts = self._grown(self.counts, n + len(new))
            self.begin = self._grown(self.begin, n + len(new))
            self.pool = self._grown(self.pool, self.used + len(flat))
            self.counts[n : n + len(new)] = lengths
            self.begin[n : n + len(new)] = self.used + np.cumsum(lengths) - lengths
            self.pool[self.used : self.used + len(flat)] = flat
            self.used += len(flat)
            self.keys = np.concatenate((self.keys, uniq[new]))
            self._index = None
            found = found.copy()
            found[new] = np.arange(n, n + len(new))
        return found
