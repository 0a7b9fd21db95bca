"""Connected components of a link table, without collecting links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import drop, stage

__all__ = ["connected_components"]


def connected_components(links: DataFrame) -> tuple[DataFrame, str | None]:
    """``id, component`` (smallest id reachable) of every id that has a link; ``links`` has ``a, b``.

    Alternates the large-star and small-star steps: a node hooks its larger
    neighbours, then its smaller ones, to its smallest neighbour.  A round
    aggregates by node (minimum, which combines before the shuffle) and joins the
    minimum back, so no node's neighbours meet in one row.  Rounds end only when
    the edge table no longer changes.  Returns the frame and the path of its staged table.
    """
    spark = links.sparkSession
    edges, path = stage(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "links")
    seen = _mark(edges)
    while seen[0]:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        new, new_path = stage(small, "links")
        drop(spark, path)
        edges, path = new, new_path
        now = _mark(edges)
        if now == seen:
            break
        seen = now
    roots = edges.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    out, out_path = stage(edges.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(roots), "components")
    drop(spark, path)
    return out, out_path


def _mark(edges: DataFrame) -> tuple[int, int]:
    """Number and order-free digest of the edges."""
    r = edges.agg(F.count("*").alias("n"), F.coalesce(F.bit_xor(F.xxhash64("u", "v")), F.lit(0)).alias("x"), F.coalesce(F.sum(F.xxhash64("v", "u") % 1000003), F.lit(0)).alias("s")).first()
    return r.n, hash((r.x, r.s))
