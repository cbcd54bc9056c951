"""The schemas of all graph tables, in one place."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

LONG = T.LongType()


def _longs(*names: str) -> T.StructType:
    return T.StructType([T.StructField(n, LONG) for n in names])


#: src < dst, unique.
EDGES = _longs("src", "dst")
#: Both directions.
SYM = _longs("src", "dst")
#: Sorted neighbours, all greater than src.
ROWS = T.StructType([T.StructField("src", LONG), T.StructField("nbrs", T.ArrayType(LONG))])
SUPPORT = _longs("src", "dst", "support")
PARTS = _longs("src", "dst", "low", "mid", "high")
#: The greatest k whose truss keeps the edge.
TRUSSNESS = _longs("src", "dst", "trussness")
#: a < b < c.
TRIANGLES = _longs("a", "b", "c")
ROUNDS = _longs("round", "edges_in", "removed", "support_sum", "millis")
RUNS = T.StructType(
    [
        *[T.StructField(n, T.StringType()) for n in ("workload", "graph", "kernel", "variant")],
        *[T.StructField(n, LONG) for n in ("k", "threads", "rounds", "edges", "swept")],
        T.StructField("millis", T.DoubleType()),
    ]
)


def require(df: DataFrame, *names: str) -> DataFrame:
    """df if it has the columns."""
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"no column {', '.join(missing)} among {df.columns}")
    return df


def require_k(k: int) -> int:
    if not isinstance(k, int) or isinstance(k, bool) or k < 2:
        raise ValueError(f"k must be a whole number from 2 on, not {k!r}")
    return k
