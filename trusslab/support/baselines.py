"""Kernels of the compared formulations."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.canonical import symmetric, vertices
from trusslab.graph.layout import to_rows
from trusslab.measure.counters import layout_bytes
from trusslab.support.credits import three_credits, with_zeros


def incidence(edges: DataFrame) -> DataFrame:
    """(src, dst, vertex): two rows an edge, which its ends name."""
    return edges.select("src", "dst", F.explode(F.array("src", "dst")).alias("vertex"))


def support_incidence(edges: DataFrame) -> DataFrame:
    """Edge-by-vertex times adjacency: a vertex that both ends of an edge reach closes a triangle. Needs a second copy of the graph."""
    reached = incidence(edges).join(symmetric(edges).select(F.col("src").alias("vertex"), F.col("dst").alias("w")), "vertex").groupBy("src", "dst", "w").agg(F.count(F.lit(1)).alias("n"))
    return with_zeros(edges, reached.filter("n = 2").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("credit")))


def support_vertex_messages(edges: DataFrame) -> DataFrame:
    """Every vertex sends its list of neighbours to its neighbours, which intersect it with their own."""
    lists = to_rows(symmetric(edges))
    met = edges.select("src", "dst").join(lists.withColumnRenamed("nbrs", "sent"), "src").join(lists.select(F.col("src").alias("dst"), F.col("nbrs").alias("own")), "dst")
    return met.select("src", "dst", F.size(F.array_intersect("sent", "own")).cast("long").alias("support"))


def support_bruteforce(edges: DataFrame) -> DataFrame:
    """All triples of vertices; for graphs of some dozens of vertices."""
    v = vertices(edges)
    a, b, c = (v.select(F.col("vertex").alias(n)) for n in "abc")
    triples = a.join(b, F.col("a") < F.col("b")).join(c, F.col("b") < F.col("c"))
    for x, y in (("a", "b"), ("a", "c"), ("b", "c")):
        triples = triples.join(edges.select(F.col("src").alias(x), F.col("dst").alias(y)), [x, y], "left_semi")
    return with_zeros(edges, three_credits(triples.select("a", "b", "c")))


def replication_bytes(edges: DataFrame) -> list[tuple[str, int, float]]:
    """(format, bytes as Parquet, seconds to build) of the formats that the formulations keep; the last needs the two before it."""
    found = []
    for name, df in (("upper triangle", edges.select("src", "dst")), ("adjacency", symmetric(edges)), ("incidence", incidence(edges))):
        began = time.time()
        found.append((name, layout_bytes(df, name.replace(" ", "-")), round(time.time() - began, 3)))
    return [*found, ("adjacency and incidence", found[1][1] + found[2][1], round(found[1][2] + found[2][2], 3))]


def replication_cost(edges: DataFrame) -> DataFrame:
    """Rows of one and of both formats: (format, n_rows)."""
    n = edges.agg(F.count(F.lit(1)).alias("n"))
    each = F.array(*[F.struct(F.lit(f).alias("format"), (F.col("n") * k).cast("long").alias("n_rows")) for f, k in (("upper triangle", 1), ("adjacency", 2), ("incidence", 2), ("adjacency and incidence", 4))])
    return n.select(F.inline(each))
