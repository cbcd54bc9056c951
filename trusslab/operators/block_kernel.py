"""Triangles of blocks of the graph in grouped Arrow tasks."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.layout import block_of
from trusslab.plans.staging import shipped
from trusslab.support.credits import with_zeros


def support_block_arrow(edges: DataFrame, p: int = 4) -> DataFrame:
    """As the relational blocks: each triple of hash blocks is one task of about 6 E / p**2 edges; choose p so that it fits."""
    shipped(edges.sparkSession)

    def work(table: pa.Table) -> pa.Table:
        src, dst, t = table["src"].to_numpy(), table["dst"].to_numpy(), table["t"][0].as_py()
        ids, both = np.unique(np.concatenate([src, dst]), return_inverse=True)
        block = np.zeros(len(ids), np.int64)
        block[both[: len(src)]], block[both[len(src) :]] = table["x"].to_numpy(), table["y"].to_numpy()
        a, b = both[: len(src)], both[len(src) :]
        order = np.lexsort((b, a))
        a, b = a[order], b[order]
        first = np.searchsorted(a, np.arange(len(ids) + 1))
        known = a * len(ids) + b
        found = [[], []]
        for i in range(len(a)):
            tail = b[i + 1 : first[a[i] + 1]]
            at = np.searchsorted(known, b[i] * len(ids) + tail)
            hit = tail[(at < len(known)) & (known[np.minimum(at, len(known) - 1)] == b[i] * len(ids) + tail)]
            three = np.sort(np.column_stack([np.full(len(hit), block[a[i]]), np.full(len(hit), block[b[i]]), block[hit]]), axis=1)
            hit = hit[(three[:, 0] * p + three[:, 1]) * p + three[:, 2] == t]
            for x, y in ((np.full(len(hit), a[i]), np.full(len(hit), b[i])), (np.full(len(hit), a[i]), hit), (np.full(len(hit), b[i]), hit)):
                found[0].append(x)
                found[1].append(y)
        x, y = (np.concatenate([np.zeros(0, np.int64), *f]).astype(np.int64) for f in found)
        pair, n = np.unique(x * len(ids) + y, return_counts=True)
        return pa.table([pa.array(ids[pair // len(ids)]), pa.array(ids[pair % len(ids)]), pa.array(n)], names=["src", "dst", "credit"])

    e = edges.select("src", "dst", block_of(F.col("src"), p).alias("x"), block_of(F.col("dst"), p).alias("y"))
    triple = F.transform(F.sequence(F.lit(0), F.lit(p - 1)), lambda z: F.array_sort(F.array("x", "y", z)))
    dealt = e.select("src", "dst", "x", "y", F.explode(F.array_distinct(triple)).alias("t")).withColumn("t", (F.col("t")[0] * p + F.col("t")[1]) * p + F.col("t")[2])
    return with_zeros(edges, dealt.groupBy("t").applyInArrow(work, "src long, dst long, credit long"))
