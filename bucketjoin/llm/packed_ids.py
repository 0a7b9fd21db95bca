"""Token ids in a fixed-width bit-packed file format.

A dataset is a Parquet folder whose rows are blocks.  A block holds the ids of some
consecutive documents: a header (magic, version, bits per id, ids, documents), the
end offset of each document, and the ids packed in the fewest bits that hold the
vocabulary, least significant bit first, in little-endian 64-bit words.  Blocks are
numbered in document order, so any document can be reached by its block and offset.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .pieces import GROUP, piece_table
from .shared import parts, shared_dir
from .textbytes import chunks, text_column

__all__ = ["bits_for", "pack", "unpack", "unpack_slice", "encode_block", "decode_block", "write_ids", "read_ids", "ids_digest"]

MAGIC = b"BPK1"
_HEAD = struct.Struct("<4sHHQQ")


def bits_for(vocabulary: int) -> int:
    """Fewest bits that hold every id below ``vocabulary``."""
    return max(1, int(vocabulary - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> bytes:
    """Ids as consecutive ``bits``-wide fields in little-endian 64-bit words."""
    ids = np.asarray(ids, np.uint64)
    if len(ids) and int(ids.max()) >> bits:
        raise ValueError("an id does not fit the width")
    if bits in (8, 16, 32):
        raw = ids.astype(f"<u{bits // 8}").tobytes()
        return raw + b"\0" * (-len(raw) % 8)
    at = np.arange(len(ids), dtype=np.uint64) * np.uint64(bits)
    word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
    out = np.zeros((len(ids) * bits + 63) // 64 + 1, np.uint64)
    np.bitwise_or.at(out, word, ids << shift)
    over = np.flatnonzero(shift + np.uint64(bits) > np.uint64(64))
    np.bitwise_or.at(out, word[over] + 1, ids[over] >> (np.uint64(64) - shift[over]))
    return out[:-1].astype("<u8").tobytes()


def unpack_slice(raw: bytes | memoryview, bits: int, lo: int, hi: int) -> np.ndarray:
    """Ids [lo, hi) without touching the others."""
    if bits in (8, 16, 32):
        return np.frombuffer(raw, f"<u{bits // 8}", hi - lo, lo * bits // 8).astype(np.uint32)
    at = np.arange(lo, hi, dtype=np.uint64) * np.uint64(bits)
    first = int(lo * bits // 64)
    last = min((hi * bits + 63) // 64, len(raw) // 8)
    w = np.append(np.frombuffer(raw, "<u8", last - first, first * 8), np.uint64(0))
    word, shift = (at >> np.uint64(6)).astype(np.int64) - first, at & np.uint64(63)
    low = w[word] >> shift
    high = np.where(shift > 0, w[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
    return ((low | high) & np.uint64((1 << bits) - 1)).astype(np.uint32)


def unpack(raw: bytes | memoryview, bits: int, n: int) -> np.ndarray:
    return unpack_slice(raw, bits, 0, n)


def encode_block(ids: np.ndarray, ends: np.ndarray, bits: int) -> bytes:
    """One block: header, document ends, packed ids."""
    return _HEAD.pack(MAGIC, 1, bits, len(ids), len(ends)) + np.asarray(ends, "<u8").tobytes() + pack(ids, bits)


def decode_block(raw: bytes | memoryview, doc: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Ids and document ends of a block, or the ids of its document number ``doc`` alone."""
    magic, version, bits, n, docs = _HEAD.unpack_from(raw, 0)
    if magic != MAGIC or version != 1:
        raise ValueError("not a packed block")
    ends = np.frombuffer(raw, "<u8", docs, _HEAD.size).astype(np.int64)
    body = memoryview(raw)[_HEAD.size + 8 * docs :]
    if doc is None:
        return unpack(body, bits, n), ends
    lo = int(ends[doc - 1]) if doc else 0
    return unpack_slice(body, bits, lo, int(ends[doc])), ends[doc : doc + 1] - lo


_BLOCK = pa.schema([("part", pa.int32()), ("block", pa.int32()), ("before", pa.int64()), ("n_ids", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("payload", pa.binary())])
_BLOCK_DDL = "part int, block int, before long, n_ids long, doc_ids array<long>, payload binary"


def write_ids(docs: DataFrame, path: str, tokenizer_path: str, vocabulary: int, end_id: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encode every document and write the blocks in ascending id order.

    Texts are range-partitioned by id and sorted, then encoded behind the shuffle,
    so that encoding runs once and the sampling of range bounds reads ids only.
    Null texts are empty; a null id sorts first; equal ids keep all their rows.
    """
    bits = bits_for(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        table, part = piece_table(tokenizer_path), TaskContext.get().partitionId()
        block, before = 0, 0
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs, GROUP):
                ids, n = table.ids(d, o)
                if end_id is not None:
                    ids, n = np.insert(ids, np.cumsum(n), end_id), n + 1
                ends = np.cumsum(n)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([part], pa.int32()), pa.array([block], pa.int32()), pa.array([before], pa.int64()), pa.array([len(ids)], pa.int64()), pa.array([b.column(0).slice(lo, hi - lo).to_pylist()], pa.list_(pa.int64())), pa.array([encode_block(ids, ends, bits)], pa.binary())],
                    schema=_BLOCK,
                )
                block, before = block + 1, before + len(ids)

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    ordered = src.repartitionByRange(parts(docs.sparkSession), F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first())
    ordered.mapInArrow(run, _BLOCK_DDL).write.parquet(path)


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """``doc_id, start, ids`` of every document of a dataset.

    ``start`` is the number of ids before the document.  Only one total per written
    partition (bounded by the number of partitions, not of documents) goes to the
    driver, to turn offsets inside a partition into global ones.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                ids, ends = decode_block(b.column(2)[i].as_buffer())
                begin = np.concatenate(([0], ends[:-1])).astype(np.int64)
                base = b.column(0)[i].as_py()
                values = pa.LargeListArray.from_arrays(pa.array(np.append(begin, len(ids)), pa.int64()), pa.array(ids.astype(np.int32)))
                yield pa.RecordBatch.from_arrays([b.column(1)[i].values, pa.array(begin + base), values.cast(pa.list_(pa.int32()))], names=["doc_id", "start", "ids"])

    return _based(spark, path).mapInArrow(run, "doc_id long, start long, ids array<int>")


def _based(spark: SparkSession, path: str) -> DataFrame:
    blocks = spark.read.schema(_BLOCK_DDL).parquet(path)
    totals = sorted((r.part, r.n) for r in blocks.groupBy("part").agg(F.sum("n_ids").alias("n")).collect())
    base, at = [], 0
    for part, n in totals:
        base.append((part, at))
        at += n
    small = spark.createDataFrame(base, "part int, base long")
    return blocks.join(F.broadcast(small), "part").select((F.col("base") + F.col("before")).alias("base"), "doc_ids", "payload")


def ids_digest(spark: SparkSession, path: str) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` read back from a dataset's blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                ids, ends = decode_block(b.column(2)[i].as_buffer())
                raw = memoryview(ids.astype("<u4").tobytes())
                begin = np.concatenate(([0], ends[:-1])).astype(np.int64)
                crc = [zlib.crc32(raw[4 * s : 4 * e]) for s, e in zip(begin.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([b.column(1)[i].values, pa.array(begin + b.column(0)[i].as_py()), pa.array(ends - begin), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return _based(spark, path).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def new_path(spark: SparkSession) -> str:
    """A fresh folder for a dataset in the shared folder."""
    return f"{shared_dir(spark)}/ids-{uuid.uuid4().hex}"
