"""Edge lists as files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trusslab.graph.schema import EDGES


def write_edges_tsv(edges: DataFrame, path: str, one_based: bool = False) -> str:
    shift = 1 if one_based else 0
    edges.select((F.col("src") + shift).alias("src"), (F.col("dst") + shift).alias("dst")).write.mode("overwrite").csv(path, sep="\t")
    return path


def read_edges_tsv(spark: SparkSession, path: str, one_based: bool = False, comment: str = "#") -> DataFrame:
    """Pairs as they stand, the first two columns; a line that is not two numbers fails. MatrixMarket bodies: comment '%'."""
    shift = 1 if one_based else 0
    pairs = spark.read.schema(EDGES).csv(path, sep="\t", comment=comment, mode="FAILFAST")
    return pairs.select((F.col("src") - shift).alias("src"), (F.col("dst") - shift).alias("dst"))


def write_edges_json(edges: DataFrame, path: str) -> str:
    edges.write.mode("overwrite").json(path)
    return path


def read_edges_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(EDGES).json(path, mode="FAILFAST")


def write_edges_parquet(edges: DataFrame, path: str) -> str:
    edges.sortWithinPartitions("src", "dst").write.mode("overwrite").parquet(path)
    return path


def read_edges_parquet(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(EDGES).parquet(path)


def drain(df: DataFrame) -> None:
    """Run df to the end and keep nothing: the sink for timing."""
    df.write.format("noop").mode("overwrite").save()
