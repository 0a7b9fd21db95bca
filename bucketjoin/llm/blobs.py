"""Exchange of many small fixed-width entries as one binary row per chunk and partition.

A row per entry would cost the shuffle more than the entry itself, so a task sorts
the entries of a chunk by their target partition and sends one row of packed columns
for each.  ``repartitionById`` takes the rows to the partitions named in them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

__all__ = ["target", "deal", "packed", "unpacked", "sorted_runs"]

_U = np.uint64


def target(h: np.ndarray, partitions: int) -> np.ndarray:
    """Partition of each 64-bit hash, from its leading bits."""
    return ((h >> _U(32)) * _U(partitions) >> _U(32)).astype(np.int64)


def packed(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """One binary value for each run ``[bounds[i], bounds[i+1])`` of ``values``."""
    values = np.ascontiguousarray(values)
    offs = (np.asarray(bounds) * values.itemsize).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(offs) - 1, [None, pa.py_buffer(offs), pa.py_buffer(values)])


def deal(part: np.ndarray, columns: list[np.ndarray]) -> tuple[np.ndarray, list[pa.Array]]:
    """Distinct partitions in rising order, and the columns packed by partition; entries of one keep their order."""
    small = part.astype(np.uint16) if len(part) and int(part.max()) < 1 << 16 else part
    order = np.argsort(small, kind="stable")
    p = part[order]
    cut = np.flatnonzero(np.diff(p, prepend=-1))
    bounds = np.append(cut, len(p))
    return p[cut], [packed(c[order], bounds) for c in columns]


def unpacked(col: pa.Array, dtype) -> tuple[np.ndarray, np.ndarray]:
    """All entries of a packed column, one row after another, and the number in each row."""
    if not len(col):
        return np.zeros(0, dtype), np.zeros(0, np.int64)
    offs = np.frombuffer(col.buffers()[1], np.int32, len(col) + 1, col.offset * 4).astype(np.int64)
    buf = col.buffers()[2]
    raw = np.frombuffer(buf, np.uint8)[offs[0] : offs[-1]] if buf is not None and buf.size else np.zeros(0, np.uint8)
    size = np.dtype(dtype).itemsize
    return np.frombuffer(raw.tobytes(), dtype), np.diff(offs) // size


def sorted_runs(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order that sorts ``keys`` and the begin of each run of equal ones (with the end appended)."""
    order = np.argsort(keys, kind="stable")
    k = keys[order]
    head = np.ones(len(k), bool)
    head[1:] = k[1:] != k[:-1]
    return order, np.append(np.flatnonzero(head), len(k))
