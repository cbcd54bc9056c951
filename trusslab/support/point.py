"""Support of single pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _neighbours(edges: DataFrame, v: int) -> DataFrame:
    """Both filters reach the scan."""
    return edges.filter(F.col("src") == v).select(F.col("dst").alias("w")).unionByName(edges.filter(F.col("dst") == v).select(F.col("src").alias("w")))


def edge_support(edges: DataFrame, u: int, v: int) -> DataFrame:
    """(src, dst, support) of one edge, as common neighbours of its ends; no row if it is no edge."""
    u, v = min(u, v), max(u, v)
    common = _neighbours(edges, u).intersect(_neighbours(edges, v)).agg(F.count(F.lit(1)).alias("support"))
    return edges.filter((F.col("src") == u) & (F.col("dst") == v)).join(common).select("src", "dst", "support")


def path2_count(edges: DataFrame, u: int, v: int) -> DataFrame:
    """(u, v, paths): entry (u, v) of the squared adjacency matrix, for edges and other pairs alike."""
    met = _neighbours(edges, u).join(_neighbours(edges, v), "w").agg(F.count(F.lit(1)).alias("paths"))
    return met.select(F.lit(u).cast("long").alias("u"), F.lit(v).cast("long").alias("v"), "paths")
