"""The given Parquet tables."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from trusslab.graph.schema import require


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: Sequence[str] | None = None) -> DataFrame:
    """A table of a scale folder; only the named columns are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return require(df, *columns).select(*columns) if columns else df
