"""Seeded simulation of a serial stream of joins, one task per configuration and replica."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .cost import _PACKET, _RATE, _SEEK, _TRACK, CpuCosts

__all__ = ["event_driven", "speedup"]

_OUT = "design string, pp int, disks int, jp int, mips double, ring_mbit double, replica long, queries_per_minute double, cut_cpu double, join_cpu double, disk double, network double"


def _query(c, rng: np.random.Generator, rows: int, row_bytes: int, cpu: CpuCosts) -> tuple[float, np.ndarray]:
    """Seconds of one join and busy seconds of cutters, joiners, disks and network; the smaller relation ends before the other begins."""
    shared = c.jp == 0
    joiners = c.pp if shared else c.jp
    away = 1 - 1 / c.pp if shared else 1.0
    now, seeks = 0.0, 0.0
    tracks = -(-rows * row_bytes // _TRACK)
    per_track = rows / tracks
    per_s = c.mips * 1e6
    sent = away * _TRACK / _PACKET * cpu.packet
    cut_s, join_s = (per_track * cpu.cut + sent) / per_s, (per_track * cpu.join + sent) / per_s
    net_s = away * _TRACK * 8 / 1e6 / min(c.ring_mbit, c.dma_mbit * min(c.pp, joiners))
    for _ in range(2):
        cut_free, disk_free, net_free = [now] * c.pp, [now] * c.disks, now
        join_free = cut_free if shared else [now] * joiners
        ios = np.maximum(0.0, rng.normal(_SEEK, 0.004, tracks)) + _TRACK / _RATE
        seeks += float(ios.sum())
        for t, io in enumerate(ios.tolist()):
            d, p, j = t % c.disks, t % c.pp, (t * 7 + 3) % joiners
            disk_free[d] += io
            cut_free[p] = max(cut_free[p], disk_free[d]) + cut_s
            net_free = max(net_free, cut_free[p]) + net_s
            # a node that has both roles serves arrivals in between: the work adds up, waiting does not
            join_free[j] = join_free[j] + join_s if shared else max(join_free[j], net_free) + join_s
        now = max(*cut_free, *join_free, *disk_free, net_free)
    return now, np.array([2 * tracks * cut_s, 2 * tracks * join_s, seeks, 2 * tracks * net_s])


def event_driven(configs: DataFrame, rows: int = 10000, row_bytes: int = 208, queries: int = 3, replicas: int = 2, cpu: CpuCosts = CpuCosts()) -> DataFrame:
    """Throughput and utilizations by simulation of joins of ``rows`` with as many (or as a column ``rows`` says); the seed comes from the configuration, so a rerun gives the same rows."""

    def run(frames):
        for frame in frames:
            out = []
            for c in frame.itertuples(index=False):
                rng = np.random.default_rng([c.pp, c.disks, c.jp, int(c.mips * 10), int(c.ring_mbit), c.replica])
                took, busy = 0.0, np.zeros(4)
                n = int(getattr(c, "rows", rows))
                if not n:
                    out.append((c.design, c.pp, c.disks, c.jp, c.mips, c.ring_mbit, c.replica, *[None] * 5))
                    continue
                for _ in range(queries):
                    t, b = _query(c, rng, n, row_bytes, cpu)
                    took, busy = took + t, busy + b
                if c.jp == 0:
                    share = (busy[0] + busy[1]) / c.pp / took
                    used = (share, share)
                else:
                    used = (busy[0] / c.pp / took, busy[1] / c.jp / took)
                out.append((c.design, c.pp, c.disks, c.jp, c.mips, c.ring_mbit, c.replica, round(60 * queries / took, 4), round(used[0], 4), round(used[1], 4), round(busy[2] / c.disks / took, 4), round(busy[3] / took, 4)))
            yield pd.DataFrame(out, columns=[x.split()[0] for x in _OUT.split(", ")])

    spread = configs.withColumn("replica", F.explode(F.sequence(F.lit(0), F.lit(replicas - 1)))).withColumn("replica", F.col("replica").cast("long"))
    return spread.repartition(16, "design", "pp", "mips", "replica").mapInPandas(run, _OUT)


def speedup(throughput: DataFrame) -> DataFrame:
    """``design, mips, cost, speedup, linearity`` against the smallest configuration of the design."""
    base = throughput.groupBy("design", "mips").agg(F.min(F.struct("cost", "queries_per_minute")).alias("b"))
    gain = F.col("queries_per_minute") / F.col("b.queries_per_minute")
    return throughput.join(F.broadcast(base), ["design", "mips"]).select("design", "mips", "cost", F.round(gain, 4).alias("speedup"), F.round(gain / (F.col("cost") / F.col("b.cost")), 4).alias("linearity"))
