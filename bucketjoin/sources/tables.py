"""Reads and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

__all__ = ["table", "store", "read_any"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def read_any(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, CSV, JSON, ORC or text."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def store(df: DataFrame, path: str | None, kind: str = "parquet", mode: str = "errorifexists", partition_by: list[str] | None = None) -> None:
    """Write a result; without a path the rows are only computed."""
    if path is None:
        df.write.format("noop").mode("overwrite").save()
        return
    writer = df.write.format(kind).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)
