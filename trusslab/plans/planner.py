"""Choice of kernel and sweep from one pass of statistics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A row of so many neighbours is not gathered into an array.
MOST_ROW = 100_000


@dataclass(frozen=True)
class GraphStats:
    edges: int
    vertices: int
    max_degree: int
    max_row: int
    wedges_min: int
    wedges_max: int
    wedges_mid: int


def side_degrees(edges: DataFrame) -> DataFrame:
    """(vertex, up, down): neighbours after and before each vertex."""
    ends = F.array(F.struct(F.col("src").alias("vertex"), F.lit(1).alias("up"), F.lit(0).alias("down")), F.struct(F.col("dst").alias("vertex"), F.lit(0).alias("up"), F.lit(1).alias("down")))
    return edges.select(F.inline(ends)).groupBy("vertex").agg(F.sum("up").alias("up"), F.sum("down").alias("down"))


def wedge_counts(edges: DataFrame) -> DataFrame:
    """One row (wedges_min, wedges_max, wedges_mid): pairs of edges that each sweep direction joins."""
    up, down = F.col("up"), F.col("down")
    pairs = lambda d: F.sum((d * (d - 1) / 2).cast("long"))
    return side_degrees(edges).agg(*[F.coalesce(c, F.lit(0)).cast("long").alias(n) for n, c in (("wedges_min", pairs(up)), ("wedges_max", pairs(down)), ("wedges_mid", F.sum(up * down)))])


def graph_stats(edges: DataFrame, degrees: DataFrame | None = None) -> GraphStats:
    """Of the edges, or of their side_degrees where these are at hand."""
    up, down = F.col("up"), F.col("down")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    pairs = lambda d: F.sum((d * (d - 1) / 2).cast("long"))
    row = (side_degrees(edges) if degrees is None else degrees).agg(zero(F.sum(up)), F.count(F.lit(1)), zero(F.max(up + down)), zero(F.max(up)), zero(pairs(up)), zero(pairs(down)), zero(F.sum(up * down))).first()
    return GraphStats(*map(int, row))


def choose_kernel(stats: GraphStats) -> str:
    """A sweep in the cheapest direction where that shuffles few wedges an edge, and stripes, which shuffle none, elsewhere."""
    if not stats.edges:
        return "row_credit_join"
    cost = {"row_credit_join": stats.wedges_min, "row_credit_max": stats.wedges_max, "row_credit_mid": stats.wedges_mid}
    best = min(cost, key=lambda n: (cost[n], n))
    return best if cost[best] <= 2 * stats.edges else "striped"
