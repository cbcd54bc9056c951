"""All trusses of a graph."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trusslab.graph.canonical import canonical_edges
from trusslab.graph.schema import TRUSSNESS
from trusslab.peel.driver import Rounds, k_truss
from trusslab.plans.staging import staged


def truss_decomposition(edges: DataFrame, kernel: str = "row_credit_join", rounds: Rounds | None = None) -> DataFrame:
    """(src, dst, trussness): the greatest k whose truss keeps the edge. Each k starts from the survivors of the last; what a k
    removes has trussness k - 1. Trusses that keep everything are passed over at the least support."""
    left = staged(canonical_edges(edges), "decompose")
    layers, k = [], 3
    while True:
        kept = k_truss(left, k, kernel=kernel, canonical=True, rounds=rounds)
        gone = left.select("src", "dst").join(kept, ["src", "dst"], "left_anti").select("src", "dst", F.lit(k - 1).cast("long").alias("trussness"))
        layers.append(staged(gone, "layer"))
        least = kept.agg(F.min("support")).first()[0]
        if least is None:
            break
        left, k = kept, max(k + 1, least + 3)
    empty = edges.sparkSession.createDataFrame([], TRUSSNESS)
    return reduce(DataFrame.unionByName, layers, empty)


def truss_profile(trussness: DataFrame) -> DataFrame:
    """(k, edges, vertices) of each non-empty truss from k = 2 on, by sums over the greater trussness values."""
    ends = trussness.select("trussness", F.explode(F.array("src", "dst")).alias("vertex")).groupBy("vertex").agg(F.max("trussness").alias("trussness"))
    by_k = trussness.groupBy("trussness").agg(F.count(F.lit(1)).alias("e")).join(ends.groupBy("trussness").agg(F.count(F.lit(1)).alias("v")), "trussness", "full").na.fill(0)
    # one row a trussness value: as many as distinct k, not as edges
    from_k = Window.orderBy(F.col("trussness").desc()).rowsBetween(Window.unboundedPreceding, 0)
    sums = by_k.select(F.col("trussness").alias("k"), F.sum("e").over(from_k).cast("long").alias("edges"), F.sum("v").over(from_k).cast("long").alias("vertices"))
    below = F.coalesce(F.lag("k").over(Window.orderBy("k")), F.lit(1).cast("long"))
    sums = sums.withColumn("below", below)
    return sums.withColumn("k", F.explode(F.sequence(F.col("below") + 1, F.col("k")))).select("k", "edges", "vertices")


def truss_groups(truss: DataFrame) -> DataFrame:
    """(vertex, group) of the connected groups inside a truss; group is its least vertex."""
    from trusslab.search.groups import components

    return components(truss.select("src", "dst"))
