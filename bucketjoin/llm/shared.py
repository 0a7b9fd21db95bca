"""Shared folders, staged tables and table reads for the text operators."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

__all__ = ["table", "shared_dir", "stage", "drop", "parts", "lean"]


#: Spark's own switch that removes a query's shuffle files at its end.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Bytes of rows that go to a Python worker at a time, so that long texts do not add up.
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    Only where the cluster names none (local tests) a temporary one is made and
    set, so that later calls find it again.
    """
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if conf is None:
        conf = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if conf is None:
        conf = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        spark.sparkContext.setCheckpointDir(conf)
    return conf.rstrip("/")


def _fs(spark: SparkSession, path: str):
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    return jpath, jpath.getFileSystem(spark._jsc.hadoopConfiguration())


def stage(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write ``df`` as Parquet to the shared folder and read it back.

    This cuts the lineage with a table that survives the loss of any executor, so
    the shuffle files behind it are removed once it is written.
    Returns the reread frame and its path, so that :func:`drop` can free it.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/staged/{label}-{uuid.uuid4().hex}"
    before = {name: spark.conf.get(name) for name in (_CLEANUP, _BATCH)}
    spark.conf.set(_CLEANUP, "true")
    spark.conf.set(_BATCH, "16m")
    try:
        df.write.parquet(path)
    finally:
        for name, value in before.items():
            spark.conf.set(name, value)
    jpath, fs = _fs(spark, path)
    fs.deleteOnExit(jpath)
    return spark.read.schema(df.schema).parquet(path), path


def drop(spark: SparkSession, path: str) -> None:
    """Delete a staged table that nothing will read any more."""
    jpath, fs = _fs(spark, path)
    fs.delete(jpath, True)


def parts(spark: SparkSession) -> int:
    """The session's number of shuffle partitions."""
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def lean(fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``fn`` for a Python worker that gives memory it has freed back to the system.

    Workers wait with the executor for later tasks; what their allocators kept
    would count against it all that time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _give_back()
        try:
            yield from fn(batches)
        finally:
            _give_back()

    return run


def _give_back() -> None:
    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):  # glibc
        libc.mallopt(-3, 4 << 20)  # arrays from this size on have pages of their own, which leave with them
        libc.mallopt(-1, 8 << 20)  # free bytes at the heap's end that stay
        libc.malloc_trim(0)
