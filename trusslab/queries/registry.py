"""All named queries and their SQL counterparts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from trusslab.queries import operators, truss


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: query for name, (query, _) in (truss.FOUND | operators.FOUND).items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in (truss.FOUND | operators.FOUND).items() if sql is not None}
