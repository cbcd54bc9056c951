"""Shared steps of the crediting kernels."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def with_zeros(edges: DataFrame, credits: DataFrame) -> DataFrame:
    """(src, dst, support) of every edge: the summed credits, and 0 for edges in no triangle."""
    summed = credits.groupBy("src", "dst").agg(F.sum("credit").alias("support"))
    return edges.select("src", "dst").join(summed, ["src", "dst"], "left").select("src", "dst", F.coalesce("support", F.lit(0)).cast("long").alias("support"))


def credit(src: Column, dst: Column, amount: Column | int = 1) -> Column:
    amount = amount if isinstance(amount, Column) else F.lit(amount)
    return F.struct(src.alias("src"), dst.alias("dst"), amount.cast("long").alias("credit"))


def three_credits(triangles: DataFrame) -> DataFrame:
    """One credit for each edge of each triangle (a < b < c)."""
    a, b, c = F.col("a"), F.col("b"), F.col("c")
    return triangles.select(F.inline(F.array(credit(a, b), credit(a, c), credit(b, c))))
