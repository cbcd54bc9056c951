"""From any table of pairs to the canonical edge table, and back to both directions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.schema import require


def canonical_edges(df: DataFrame, a: str = "src", b: str = "dst", strict: bool = False) -> DataFrame:
    """(src < dst), unique: the upper triangle of the adjacency matrix. One shuffle of the edges.

    Loops, repeats, both directions and pairs with a null end are cleaned away; strict: they make the query fail.
    """
    require(df, a, b)
    pairs = df.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b"))
    if strict:
        wrong = F.col("a").isNull() | F.col("b").isNull() | (F.col("a") >= F.col("b"))
        refused = F.when(wrong, F.raise_error(F.concat(F.lit("not a canonical edge: "), F.coalesce(F.col("a").cast("string"), F.lit("null")), F.lit(" "), F.coalesce(F.col("b").cast("string"), F.lit("null")))))
        once = pairs.select(F.coalesce(refused.cast("long"), F.col("a")).alias("src"), F.col("b").alias("dst"))
        seen = once.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))
        return seen.select(F.when(F.col("n") > 1, F.raise_error(F.lit("an edge is repeated")).cast("long")).otherwise(F.col("src")).alias("src"), "dst")
    kept = pairs.filter("a is not null and b is not null and a <> b")
    return kept.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def orient(edges: DataFrame, side: str = "upper") -> DataFrame:
    """The same edges stored as the upper (src < dst) or lower (src > dst) triangle."""
    if side not in ("upper", "lower"):
        raise ValueError(f"side is upper or lower, not {side!r}")
    first, last = ("src", "dst") if side == "upper" else ("dst", "src")
    return require(edges, "src", "dst").select(F.col(first).alias("src"), F.col(last).alias("dst"))


def symmetric(edges: DataFrame) -> DataFrame:
    """Both directions of each edge, in one pass over the table."""
    ends = F.array(F.struct(F.col("src").alias("s"), F.col("dst").alias("d")), F.struct(F.col("dst").alias("s"), F.col("src").alias("d")))
    return require(edges, "src", "dst").select(F.explode(ends).alias("e")).select(F.col("e.s").alias("src"), F.col("e.d").alias("dst"))


def vertices(edges: DataFrame) -> DataFrame:
    return symmetric(edges).select(F.col("src").alias("vertex")).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    """(vertex, degree)."""
    return symmetric(edges).groupBy(F.col("src").alias("vertex")).agg(F.count(F.lit(1)).alias("degree"))
