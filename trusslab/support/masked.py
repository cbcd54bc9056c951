"""Support as a masked matrix product."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.canonical import symmetric
from trusslab.support.credits import with_zeros


def masked_counts(edges: DataFrame, mask: DataFrame) -> DataFrame:
    """(src, dst, credit) of the mask's pairs: their common neighbours. The mask is the first join side, so the product of the
    whole matrix is never formed."""
    sym = symmetric(edges)
    out = mask.select("src", "dst").join(sym.select("src", F.col("dst").alias("w")), "src")
    met = out.join(sym.select(F.col("src").alias("dst"), F.col("dst").alias("w")), ["dst", "w"])
    return met.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("credit"))


def support_masked(edges: DataFrame) -> DataFrame:
    return with_zeros(edges, masked_counts(edges, edges))


def support_product_then_mask(edges: DataFrame) -> DataFrame:
    """The ablation: all two-step paths are counted, and the mask comes last."""
    sym = symmetric(edges)
    paths = sym.select(F.col("dst").alias("m"), "src").join(sym.select(F.col("src").alias("m"), "dst"), "m").filter("src < dst")
    product = paths.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("credit"))
    return with_zeros(edges, product.join(edges.select("src", "dst"), ["src", "dst"], "left_semi"))
