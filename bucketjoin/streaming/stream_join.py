"""Joins of streams with stored relations and streams, and windowed counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import filters

__all__ = ["stream_static_join", "daily_counts", "sliding_counts", "sessions", "dedupe_stream", "join_streams", "run_available"]


def stream_static_join(stream: DataFrame, r: DataFrame, stream_key: str, r_key: str, bits: int = 32768) -> DataFrame:
    """Rows of the stream with a partner in ``r``; rows the vector excludes are dropped before the join."""
    kept = filters.apply(stream, [stream_key], filters.build(r, [r_key], bits))
    return kept.join(r, kept[stream_key] == r[r_key])


def daily_counts(stream: DataFrame, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Rows per day and event type; rows later than the watermark are dropped."""
    s = stream.withColumn("_t", F.col(ts).cast("timestamp")).withWatermark("_t", late)
    return s.groupBy(F.window("_t", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("day"), "event_type", "n")


def _timed(stream: DataFrame, ts: str, late: str) -> DataFrame:
    return stream.withColumn("_t", F.col(ts).cast("timestamp")).withWatermark("_t", late)


def sliding_counts(stream: DataFrame, width: str, slide: str, by: str, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Rows per sliding window and ``by``."""
    return _timed(stream, ts, late).groupBy(F.window("_t", width, slide).alias("w"), by).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), by, "n")


def sessions(stream: DataFrame, gap: str, by: str, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Sessions of ``by`` that a pause of ``gap`` ends."""
    return _timed(stream, ts, late).groupBy(F.session_window("_t", gap).alias("w"), by).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), by, "n")


def dedupe_stream(stream: DataFrame, keys: list[str], ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """First row of each key within the watermark."""
    return _timed(stream, ts, late).dropDuplicatesWithinWatermark(keys).drop("_t")


def join_streams(a: DataFrame, b: DataFrame, key: str, within: str, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Pairs of equal ``key`` with ``b`` at most ``within`` after ``a``; both watermarks and the bound let state expire."""
    x = _timed(a, ts, late).select(F.col(key), F.col("_t").alias("a_time"), *[F.col(c).alias(f"a_{c}") for c in a.columns if c not in (key, ts)])
    y = _timed(b, ts, late).select(F.col(key).alias("_key"), F.col("_t").alias("b_time"), *[F.col(c).alias(f"b_{c}") for c in b.columns if c not in (key, ts)])
    return x.join(y, (F.col(key) == F.col("_key")) & (F.col("b_time") >= F.col("a_time")) & (F.col("b_time") <= F.col("a_time") + F.expr(f"INTERVAL {within}"))).drop("_key")


def run_available(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> None:
    """Process what is there, write Parquet, and end; a rerun goes on from the checkpoint."""
    stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
