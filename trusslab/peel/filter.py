"""The keep-mask and its application."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.schema import require, require_k


def keep_mask(support: DataFrame, k: int) -> DataFrame:
    """support with a boolean `keep`: at least k - 2 triangles."""
    return require(support, "support").withColumn("keep", F.col("support") >= require_k(k) - 2)


def pack(support: DataFrame, k: int) -> DataFrame:
    """The edges that stay; a narrow filter."""
    return require(support, "src", "dst", "support").filter(F.col("support") >= require_k(k) - 2).select("src", "dst")


def pack_rows(rows: DataFrame, k: int) -> DataFrame:
    """The same on rows (src, nbrs, supports): packed inside each row, no row moves to another partition."""
    kept = F.filter(F.arrays_zip("nbrs", "supports"), lambda x: x["supports"] >= require_k(k) - 2)
    packed = rows.select("src", F.transform(kept, lambda x: x["nbrs"]).alias("nbrs"), F.transform(kept, lambda x: x["supports"]).alias("supports"))
    return packed.filter(F.size("nbrs") > 0)


def support_plus_two(support: DataFrame) -> DataFrame:
    """The other convention for the same number."""
    return support.withColumn("support_plus_two", F.col("support") + 2)


def narrow_support(support: DataFrame, max_degree: int) -> DataFrame:
    """support in the smallest whole-number type that holds max_degree - 1; a value beyond it fails rather than wraps."""
    for name, bits in (("tinyint", 7), ("smallint", 15), ("int", 31), ("bigint", 63)):
        if max_degree - 1 < 1 << bits:
            most = (1 << bits) - 1
            return support.withColumn("support", F.when(F.col("support") > most, F.raise_error(F.lit(f"support beyond {name}")).cast(name)).otherwise(F.col("support").cast(name)))
    raise ValueError("degree beyond 64 bits")
