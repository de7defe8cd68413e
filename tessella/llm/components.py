"""Connected components of an edge table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import discard, materialise


def components(edges: DataFrame, most: int = 60) -> DataFrame:
    """node, root (the least node it reaches) for all nodes of the edges (u, v); self-loops are allowed.

    Each round points every larger neighbour of a node, then the node and its smaller
    neighbours, to the least of them. All rounds are joins and aggregates; each result is
    written to the shared folder. An empty edge table has no components.
    """
    now = materialise(_pairs(edges.select("u", "v")))
    mark = None
    for _ in range(most):
        large = _star(now, True)
        before, now = now, materialise(_pairs(_star(large, False)))
        discard(before)
        new = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if new == mark:
            break
        mark = new
    else:
        raise RuntimeError("the components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _pairs(edges: DataFrame) -> DataFrame:
    """Distinct edges, the larger node first."""
    return edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Edges (u > v) after a star step around every node."""
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    near = both.where("v > u") if large else both
    moved = near.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved if large else moved.union(least.select("u", F.col("m").alias("v")))
