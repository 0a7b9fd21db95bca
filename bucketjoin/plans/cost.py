"""Page accesses of the join methods, resource cost of configurations, and a throughput model."""

from __future__ import annotations

import math
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

__all__ = ["pages", "curves", "measured_curves", "processor_cost", "resource_cost", "table_one", "priced", "configs_for", "CpuCosts", "sweep", "RATIOS"]

# Memory as a share of the smaller input.
RATIOS = (0.1, 0.2, 0.3, 0.5, 0.75, 1.0, 1.2, 1.5)


def pages(method: str, r: float, s: float, m: float, fudge: float = 1.2, passed: float = 1.0, merge_passes: int = 1) -> float:
    """Page accesses of a method; ``passed`` is the share of ``s`` a bit vector lets through.

    A dropped page of ``s`` saves the write and the read of later phases.
    """
    need = r * fudge
    steps = max(1, math.ceil(need / m))
    if method == "staged":
        left = [max(0.0, 1 - i * m / need) for i in range(1, steps)]
        return r + s + 2 * sum(left) * (r + s * passed)
    if method == "partition_first":
        return r + s + 2 * (r + s * passed)
    if method == "resident_bucket":
        others = max(0, math.ceil((need - m) / (m - 1)))
        q = 1.0 if not others else (m - others) / need
        return r + s + 2 * (1 - q) * (r + s * passed)
    if method == "hashed_loops":
        return r + steps * s
    written = 0 if method.startswith("sort_merge") and r <= m else merge_passes
    if method == "sort_merge":
        return r + s + (2 * (r + s * passed) * (1 + written) if written else 0)
    if method == "sort_merge_fused":
        return r + s + (2 * (r + s * passed) * written if written else 0)
    raise ValueError(method)


def curves(spark: SparkSession, r: int = 250, s: int = 250, ratios: tuple[float, ...] = RATIOS) -> DataFrame:
    """``method, mem_ratio, pages`` of all methods over a sweep of the memory."""
    names = ("staged", "partition_first", "resident_bucket", "hashed_loops", "sort_merge", "sort_merge_fused")
    rows = [(n, x, int(round(pages(n, r, s, round(x * r + 1e-9))))) for n in names for x in ratios]
    return spark.createDataFrame(rows, "method string, mem_ratio double, pages long")


def measured_curves(sizes: DataFrame, page_rows: int = 40, ratios: tuple[float, ...] = RATIOS) -> DataFrame:
    """:func:`curves` for inputs of the counted sizes: ``sizes`` has their rows, ``r`` and ``s``."""
    names = ("staged", "partition_first", "resident_bucket", "hashed_loops", "sort_merge", "sort_merge_fused")

    def run(frames):
        for frame in frames:
            for c in frame.itertuples(index=False):
                r, s = (math.ceil(n / page_rows) for n in (c.r, c.s))
                yield pd.DataFrame([(n, x, int(round(pages(n, r, s, max(2, round(x * r + 1e-9)))))) for n in names for x in ratios], columns=["method", "mem_ratio", "pages"])

    return sizes.mapInPandas(run, "method string, mem_ratio double, pages long")


def processor_cost(mips: float, exponent: float = 1.5, constant: float = 1.0) -> float:
    """Cost of a processor whose speed is ``constant * cost ** exponent``."""
    return (mips / constant) ** (1 / exponent)


def resource_cost(pp: int, jp: int, disks: int, mips_pp: float = 1, mips_jp: float = 1) -> float:
    """All processors plus one unit per disk."""
    return pp * processor_cost(mips_pp) + jp * processor_cost(mips_jp) + disks


# Nodes of each design, in the unit that design grows by.
_SIZES = {"resident": (15, 12, 10, 5, 2, 1), "1:1": (10, 7, 5, 3, 2, 1), "2:1": (6, 5, 4, 3, 2, 1), "1:2": (6, 5, 4, 3, 2, 1)}
_ROLES = {"resident": (1, 1, 0), "1:1": (1, 1, 1), "2:1": (2, 2, 1), "1:2": (1, 1, 2)}


def table_one(spark: SparkSession) -> DataFrame:
    """``design, pp, disks, jp, cost``: the 24 compared configurations at one unit of speed."""
    rows = [(d, p * n, k * n, j * n, int(resource_cost(p * n, j * n, k * n))) for d, sizes in _SIZES.items() for n in sizes for p, k, j in [_ROLES[d]]]
    return spark.createDataFrame(rows, "design string, pp int, disks int, jp int, cost int")


def priced(asked: DataFrame) -> DataFrame:
    """``design, pp, disks, jp, cost, n``: configurations ``asked`` for (number of the design and size), their cost at one unit of speed and how often each is."""
    roles = asked.sparkSession.createDataFrame([(d, i, *r) for i, (d, r) in enumerate(_ROLES.items())], "design string, no int, p int, k int, j int")
    n = F.col("size")
    units = asked.join(F.broadcast(roles), "no").select("design", (F.col("p") * n).alias("pp"), (F.col("k") * n).alias("disks"), (F.col("j") * n).alias("jp"), ((F.col("p") + F.col("k") + F.col("j")) * n).alias("cost"))
    return units.groupBy(*units.columns).agg(F.count("*").alias("n"))


def configs_for(cost: float, design: str, mips: float = 1.0) -> tuple[tuple[int, int, int], bool]:
    """Configuration of a design nearest a cost, and whether it meets it exactly."""
    p, k, j = _ROLES[design]
    unit = resource_cost(p, j, k, mips, mips)
    n = max(1, round(cost / unit))
    return (p * n, k * n, j * n), abs(n * unit - cost) < 1e-9


@dataclass(frozen=True)
class CpuCosts:
    """Instructions per row and per packet end. Calibrated to the published utilizations, not published themselves."""

    cut: float = 900.0
    join: float = 535.0
    packet: float = 1000.0


# Track and packet bytes, disk bytes/s, positioning seconds.
_TRACK, _PACKET, _RATE, _SEEK = 28672, 2048, 1.8e6, 0.026


def sweep(configs: DataFrame, rows: int | Column = 20000, row_bytes: int = 208, cpu: CpuCosts = CpuCosts()) -> DataFrame:
    """Throughput and utilizations of each configuration row (``design, pp, disks, jp, mips, ring_mbit, dma_mbit``) for joins of ``rows`` in all.

    Demands of a query on each resource, in seconds; the busiest resource sets the
    pace of a serial stream.  Plain column arithmetic, so any number of
    configurations is one narrow stage.
    """
    rows = F.lit(rows).cast("double")
    size = rows * row_bytes
    away = F.when(F.col("jp") == 0, 1.0 - 1.0 / F.col("pp")).otherwise(F.lit(1.0))
    joiners = F.when(F.col("jp") == 0, F.col("pp")).otherwise(F.col("jp"))
    d = configs.withColumn("_away", away).withColumn("_join_nodes", joiners)
    sent = F.col("_away") * size / _PACKET * cpu.packet
    d = d.withColumn("_cut_i", rows * cpu.cut + sent).withColumn("_join_i", rows * cpu.join + sent)
    per_s = F.col("mips") * 1e6
    shared = (F.col("_cut_i") + F.col("_join_i")) / (per_s * F.col("pp"))
    d = (
        d.withColumn("cut_s", F.when(F.col("jp") == 0, shared).otherwise(F.col("_cut_i") / (per_s * F.col("pp"))))
        .withColumn("join_s", F.when(F.col("jp") == 0, shared).otherwise(F.col("_join_i") / (per_s * F.col("_join_nodes"))))
        .withColumn("disk_s", size / _TRACK * (_SEEK + _TRACK / _RATE) / F.col("disks"))
        .withColumn("net_s", F.greatest(F.col("_away") * (size * 8 / 1e6) / F.col("ring_mbit"), F.col("_away") * (size * 8 / 1e6) / (F.col("dma_mbit") * F.least("pp", "_join_nodes"))))
    )
    busy = F.nullif(F.greatest("cut_s", "join_s", "disk_s", "net_s"), F.lit(0.0))  # nothing to do: no pace
    speed = F.pow(F.col("mips"), F.lit(1 / 1.5))
    cost = (F.col("pp") + F.col("jp")) * speed + F.col("disks")
    return d.select(
        "design", "pp", "disks", "jp", "mips", "ring_mbit", F.round(cost, 4).alias("cost"), F.round(60.0 / busy, 4).alias("queries_per_minute"),
        F.round(F.col("cut_s") / busy, 4).alias("cut_cpu"), F.round(F.col("join_s") / busy, 4).alias("join_cpu"), F.round(F.col("disk_s") / busy, 4).alias("disk"), F.round(F.col("net_s") / busy, 4).alias("network"),
    )
