"""Counters of structure and storage."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import LongType

from trusslab.graph.canonical import degrees
from trusslab.plans.staging import shared_dir


def degree_histogram(edges: DataFrame) -> DataFrame:
    """(degree, n)."""
    return degrees(edges).groupBy("degree").agg(F.count(F.lit(1)).alias("n"))


def triangle_total(support: DataFrame) -> DataFrame:
    """One row (edges, triangles, max_support)."""
    return support.agg(F.count(F.lit(1)).alias("edges"), (F.coalesce(F.sum("support"), F.lit(0)) / 3).cast("long").alias("triangles"), F.coalesce(F.max("support"), F.lit(0)).alias("max_support"))


@pandas_udf(LongType())
def merge_steps(a: pd.Series, b: pd.Series) -> pd.Series:
    """Steps of a two-finger merge of two sorted lists, up to the end of either."""

    def steps(x, y) -> int:
        x, y = np.asarray(x), np.asarray(y)
        if not len(x) or not len(y):
            return 0
        last = min(x[-1], y[-1])
        n, m = int(np.searchsorted(x, last, "right")), int(np.searchsorted(y, last, "right"))
        return n + m - len(np.intersect1d(x[:n], y[:m], assume_unique=True))

    return pd.Series([steps(x, y) for x, y in zip(a, b, strict=True)], dtype="int64")


def layout_bytes(df: DataFrame, label: str) -> int:
    """Bytes of df as Parquet files, from the file system that holds the shared folder."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/trusslab/bytes-{label}"
    df.write.mode("overwrite").parquet(path)
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return int(p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getContentSummary(p).getLength())
