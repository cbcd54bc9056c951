"""Small graphs whose trusses are known, as edge tables made by the engine."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trusslab.graph.canonical import canonical_edges
from trusslab.graph.schema import EDGES


def inline(spark: SparkSession, pairs: Iterable[tuple[int, int]]) -> DataFrame:
    return spark.createDataFrame([(int(a), int(b)) for a, b in pairs], EDGES)


def _pairs(spark: SparkSession, n: int) -> DataFrame:
    a, b = spark.range(n).select(F.col("id").alias("src")), spark.range(n).select(F.col("id").alias("dst"))
    return a.join(b, F.col("src") < F.col("dst"))


def complete(spark: SparkSession, n: int) -> DataFrame:
    return _pairs(spark, n)


def path(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(max(n - 1, 0)).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))


def cycle(spark: SparkSession, n: int) -> DataFrame:
    return canonical_edges(spark.range(n).select(F.col("id").alias("src"), F.pmod(F.col("id") + 1, F.lit(n)).alias("dst")))


def star(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(1, n + 1).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"))


def wheel(spark: SparkSession, n: int) -> DataFrame:
    """Hub 0 and a rim of n vertices."""
    rim = canonical_edges(spark.range(n).select((F.col("id") + 1).alias("src"), (F.pmod(F.col("id") + 1, F.lit(n)) + 1).alias("dst")))
    return star(spark, n).unionByName(rim)


def bipartite(spark: SparkSession, a: int, b: int) -> DataFrame:
    return spark.range(a).select(F.col("id").alias("src")).join(spark.range(a, a + b).select(F.col("id").alias("dst")), F.col("src") < F.col("dst"))


def strip(spark: SparkSession, n: int) -> DataFrame:
    """A strip of triangles: each vertex is tied to the next two."""
    return spark.range(n).select(F.col("id").alias("src"), F.explode(F.array(F.col("id") + 1, F.col("id") + 2)).alias("dst")).filter(F.col("dst") < n)


def skewed(spark: SparkSession, n: int, hubs: int) -> DataFrame:
    """Some hubs tied to all vertices, and a path through the rest."""
    spokes = spark.range(hubs).select(F.col("id").alias("src")).join(spark.range(n).select(F.col("id").alias("dst")), F.col("src") < F.col("dst"))
    return spokes.unionByName(spark.range(hubs, n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
