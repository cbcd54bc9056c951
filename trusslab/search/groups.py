"""Connected groups by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.plans.staging import staged

#: Far above the logarithmic number of rounds that the contractions need.
MOST_ROUNDS = 60


def _star(pairs: DataFrame, small: bool) -> DataFrame:
    """One contraction. Large star: every larger neighbour of u is tied to the least of u's neighbourhood; small star: every smaller one and u."""
    both = pairs.select(F.col("src").alias("u"), F.col("dst").alias("v"))
    around = both.filter("v < u").unionByName(both.select(F.col("v").alias("u"), F.col("u").alias("v")).filter("v < u")) if small else both.unionByName(both.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = around.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    met = around.join(least, "u")
    if small:
        tied = met.select(F.col("v").alias("x"), "m").unionByName(met.select(F.col("u").alias("x"), "m"))
    else:
        tied = met.filter("v > u").select(F.col("v").alias("x"), "m")
    return tied.filter("x <> m").select(F.col("m").alias("src"), F.col("x").alias("dst")).distinct()


def components(pairs: DataFrame) -> DataFrame:
    """(vertex, group) of every vertex of the pairs (src, dst); group is the least vertex that it is connected to.

    Each round is staged, so plans stay short. A vertex with many neighbours is never gathered: its
    least neighbour is an aggregate, and its pairs are joined to that, a join whose skew can be split.
    """
    pairs = staged(pairs.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct(), "pairs")
    before = None
    for _ in range(MOST_ROUNDS):
        state = pairs.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("src", "dst")).alias("x")).first()
        if state == before:
            break
        before = state
        pairs = staged(_star(staged(_star(pairs, small=False), "large-star"), small=True), "small-star")
    else:
        raise RuntimeError(f"no fixpoint after {MOST_ROUNDS} rounds")
    ends = pairs.select(F.col("dst").alias("vertex"), F.col("src").alias("group"))
    return ends.unionByName(pairs.select(F.col("src").alias("vertex"), F.col("src").alias("group")).distinct())
