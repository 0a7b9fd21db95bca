"""Token counts without materialising ids."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pieces import GROUP, piece_table
from .textbytes import chunks, text_column

__all__ = ["token_counts"]


def token_counts(docs: DataFrame, tokenizer_path: str, limit: int = 512, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Tokens of every document: ``doc_id, n_bytes, n_tokens, over_limit``.

    Each task turns its documents into pre-token frequencies, asks the tokenizer
    for the piece count of a distinct pre-token once (a bounded table that a worker
    keeps over its tasks), joins counts and frequencies by the pre-token's hash and
    sums them per document.  The join is local: no row is shuffled, because moving
    every document's pre-tokens would write more than the input itself.

    A null or empty text has 0 bytes and 0 tokens and is not over the limit; a null
    id stays null; repeated rows are counted each; an empty table gives no rows;
    further columns of the input are ignored.  Strings of special tokens inside a
    text count as the library's default counts them.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = piece_table(tokenizer_path)
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs, GROUP):
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(lo, hi - lo), pa.array(o[1:] - o[:-1], pa.int64()), pa.array(table.count(d, o), pa.int64())],
                    names=["doc_id", "n_bytes", "n_tokens"],
                )

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    out = src.mapInArrow(run, "doc_id long, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > F.lit(limit))
