"""Quadrants and blocks of the masked product."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.canonical import symmetric
from trusslab.graph.layout import block_of
from trusslab.support.credits import three_credits, with_zeros


def quadrant_terms(edges: DataFrame, split: int) -> DataFrame:
    """(quadrant, term, src, dst, credit): each quadrant of the support is the sum of a product through the vertices before the
    split (term 1) and one through those from it on (term 2), under its own mask."""
    e = edges.select("src", "dst")
    top, right = F.col("src") < split, F.col("dst") >= split
    masks = {"TL": e.filter(~right), "TR": e.filter(top & right), "BR": e.filter(~top)}
    sym = symmetric(e)
    terms = []
    for name, mask in masks.items():
        for term, through in ((1, F.col("w") < split), (2, F.col("w") >= split)):
            half = sym.select("src", F.col("dst").alias("w")).filter(through)
            met = mask.join(half, "src").join(half.select(F.col("src").alias("dst"), "w"), ["dst", "w"])
            terms.append(met.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("credit")).select(F.lit(name).alias("quadrant"), F.lit(term).alias("term"), "src", "dst", "credit"))
    out = terms[0]
    for t in terms[1:]:
        out = out.unionByName(t)
    return out


def support_quadrants(edges: DataFrame, split: int) -> DataFrame:
    """(quadrant, src, dst, support)."""
    place = F.when(F.col("dst") < split, "TL").when(F.col("src") >= split, "BR").otherwise("TR")
    return with_zeros(edges, quadrant_terms(edges, split)).select(place.alias("quadrant"), "src", "dst", "support")


def support_blocked(edges: DataFrame, p: int = 4) -> DataFrame:
    """p x p blocks: every edge goes to the p triples of blocks that hold both its ends, and triangles are found within
    triples. A triangle is counted in the one triple of its own blocks. A task holds about 6 E / p**2 edges."""
    e = edges.select("src", "dst", block_of(F.col("src"), p).alias("x"), block_of(F.col("dst"), p).alias("y"))
    triple = F.transform(F.sequence(F.lit(0), F.lit(p - 1)), lambda z: F.array_sort(F.array("x", "y", z)))
    dealt = e.select("src", "dst", "x", "y", F.explode(F.array_distinct(triple)).alias("t")).withColumn("t", (F.col("t")[0] * p + F.col("t")[1]) * p + F.col("t")[2])
    one = dealt.select("t", F.col("src").alias("a"), F.col("dst").alias("c"), F.col("x").alias("ba"), F.col("y").alias("bc"))
    two = dealt.select("t", F.col("src").alias("b"), F.col("dst").alias("c"), F.col("x").alias("bb"))
    three = dealt.select("t", F.col("src").alias("a"), F.col("dst").alias("b"))
    own = F.array_sort(F.array("ba", "bb", "bc"))
    met = one.join(two, ["t", "c"]).filter("a < b").join(three, ["t", "a", "b"]).filter((own[0] * p + own[1]) * p + own[2] == F.col("t"))
    return with_zeros(edges, three_credits(met.select("a", "b", "c")))
