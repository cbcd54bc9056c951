"""Graphs and trusses as views for SQL text. A truss is computed by a driver loop, so it is registered, not called from SQL."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession

from trusslab.graph.from_tables import GRAPHS
from trusslab.peel.driver import k_truss
from trusslab.plans.staging import staged


def register_graphs(spark: SparkSession, sf_dir: str, names: Iterable[str]) -> None:
    """Each named graph as a view of its own name, (src, dst)."""
    for name in names:
        if name not in GRAPHS:
            raise ValueError(f"unknown graph {name!r}; there are {', '.join(GRAPHS)}")
        staged(GRAPHS[name](spark, sf_dir), name).createOrReplaceTempView(name)


def register_truss(spark: SparkSession, graph: str, k: int, view: str, **options) -> None:
    """The k-truss of a registered graph as a view (src, dst, support)."""
    k_truss(spark.table(graph), k, **options).createOrReplaceTempView(view)


def truss_sql(spark: SparkSession, text: str) -> DataFrame:
    return spark.sql(text)
