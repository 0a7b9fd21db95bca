"""Hash bitmaps of one side's join keys that drop rows of the other side early."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import DOMAIN, hash_of
from ..plans.basis import PartitionBasis

__all__ = ["BitVectors", "build", "apply", "build_per_bucket", "apply_per_bucket", "merge", "filter_quality", "exact_semijoin", "MAX_BROADCAST_BITS"]

MAX_BROADCAST_BITS = 64 << 23  # 64 MB; the words of a vector never need more, whatever the data


@dataclass(frozen=True)
class BitVectors:
    """``vector_no, word_no, word`` rows, and how positions in them are found."""

    words: DataFrame
    bits: int
    hashes: int = 1
    kind: str = "wide"


def _position(keys: list[Column], bits: int, kind: str, seed: int) -> Column:
    h = hash_of(keys, kind, seed)
    return F.shiftright(h * F.lit(bits), 32) if bits < 1 << 31 else h % F.lit(bits)


def _words(df: DataFrame, by: list[Column], pos: Column) -> DataFrame:
    names = [c for c in df.columns]
    one = df.select(*by, pos.alias("_p")).where("_p is not null")
    assert "_p" not in names
    groups = [c for c in one.columns if c != "_p"]
    return one.groupBy(*groups, F.shiftright("_p", 6).alias("word_no")).agg(F.expr("bit_or(shiftleft(1L, cast(_p & 63 as int)))").alias("word"))


def build(df: DataFrame, keys: list[str], bits: int = 32768, hashes: int = 1, kind: str = "wide") -> BitVectors:
    """``hashes`` vectors of ``bits`` bits each; at most ``bits/64`` words a vector leave the partial aggregation of a task."""
    if bits * hashes > MAX_BROADCAST_BITS:
        raise ValueError("too long to broadcast: use build_per_bucket")
    cols = [F.col(k) for k in keys]
    known = df.dropna(subset=keys)
    parts = [_words(known, [F.lit(i).alias("vector_no")], _position(cols, bits, kind, i)) for i in range(hashes)]
    words = parts[0]
    for p in parts[1:]:
        words = words.unionByName(p)
    return BitVectors(words, bits, hashes, kind)


def apply(df: DataFrame, keys: list[str], bv: BitVectors) -> DataFrame:
    """Rows whose bit is set in every vector; the words are broadcast, their size is bounded by ``bits``."""
    out, cols = df, [F.col(k) for k in keys]
    for i in range(bv.hashes):
        w = F.broadcast(bv.words.where(F.col("vector_no") == i).select(F.col("word_no").alias("_w"), F.col("word").alias("_bits")))
        pos = _position(cols, bv.bits, bv.kind, i)
        out = out.withColumn("_p", pos).join(w, F.shiftright("_p", 6) == F.col("_w")).where("(shiftrightunsigned(_bits, cast(_p & 63 as int)) & 1) = 1").select(*df.columns)
    return out


def build_per_bucket(df: DataFrame, keys: list[str], basis: PartitionBasis, bits: int) -> DataFrame:
    """``bucket_id, word_no, word``: a vector for each bucket, with a second hash so that all its bits are used."""
    cols = [F.col(k) for k in keys]
    return _words(df.dropna(subset=keys), [basis.bucket(cols).alias("bucket_id")], _position(cols, bits, basis.kind, 1))


def apply_per_bucket(df: DataFrame, keys: list[str], basis: PartitionBasis, words: DataFrame, bits: int) -> DataFrame:
    """The same test with the vectors shuffled to their bucket instead of broadcast."""
    cols = [F.col(k) for k in keys]
    w = words.select(F.col("bucket_id").alias("_b"), F.col("word_no").alias("_w"), F.col("word").alias("_bits"))
    marked = df.withColumn("_q", basis.bucket(cols)).withColumn("_p", _position(cols, bits, basis.kind, 1))
    return marked.join(w, (F.col("_q") == F.col("_b")) & (F.shiftright("_p", 6) == F.col("_w"))).where("(shiftrightunsigned(_bits, cast(_p & 63 as int)) & 1) = 1").select(*df.columns)


def merge(words: DataFrame, bits: int, kind: str = "wide") -> BitVectors:
    """One vector from those of all buckets."""
    one = words.groupBy("word_no").agg(F.expr("bit_or(word)").alias("word")).select(F.lit(1).alias("vector_no"), "word_no", "word")
    return BitVectors(one, bits, 1, kind)


def exact_semijoin(s: DataFrame, r: DataFrame, skeys: list[str], rkeys: list[str]) -> DataFrame:
    """Rows of ``s`` with a partner: what the vectors approximate."""
    k = r.select(*[F.col(x).alias(f"_k{i}") for i, x in enumerate(rkeys)])
    cond = F.lit(True)
    for i, x in enumerate(skeys):
        cond = cond & (s[x] == k[f"_k{i}"])
    return s.join(k, cond, "left_semi")


def filter_quality(s: DataFrame, r: DataFrame, skeys: list[str], rkeys: list[str], bv: BitVectors) -> DataFrame:
    """``bits, set_bits, n_rows, passed, matching, phantoms`` of a filter, in one row."""
    count = lambda d, name: d.agg(F.count("*").alias(name))
    out = bv.words.agg(F.coalesce(F.sum(F.bit_count("word")), F.lit(0)).cast("long").alias("set_bits"))
    for d, name in ((s, "n_rows"), (apply(s, skeys, bv), "passed"), (exact_semijoin(s, r, skeys, rkeys), "matching")):
        out = out.join(F.broadcast(count(d, name)))  # one row each
    return out.select(F.lit(bv.bits).cast("long").alias("bits"), "set_bits", "n_rows", "passed", "matching", (F.col("passed") - F.col("matching")).alias("phantoms"))
