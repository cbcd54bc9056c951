"""Vertex orders."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.canonical import degrees


def directed_by(edges: DataFrame, by: str = "degree") -> DataFrame:
    """Each edge from its lesser to its greater end in the order by (degree, id) or by id.

    Ends are compared pair by pair, so no global ranking is needed. By degree, no vertex has more
    than sqrt(2 E) edges out, which bounds the wedges that the triangle kernels join.
    """
    if by == "id":
        return edges.select("src", "dst")
    if by != "degree":
        raise ValueError(f"unknown order {by!r}")
    d = degrees(edges)
    both = edges.join(d.select(F.col("vertex").alias("src"), F.col("degree").alias("ds")), "src").join(d.select(F.col("vertex").alias("dst"), F.col("degree").alias("dd")), "dst")
    ahead = (F.col("ds") < F.col("dd")) | ((F.col("ds") == F.col("dd")) & (F.col("src") < F.col("dst")))
    return both.select(F.when(ahead, F.col("src")).otherwise(F.col("dst")).alias("src"), F.when(ahead, F.col("dst")).otherwise(F.col("src")).alias("dst"))
