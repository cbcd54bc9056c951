"""The kernel of one machine: chunks of rows against a shared read-only row-compressed graph."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.schema import EDGES
from trusslab.plans.staging import shipped
from trusslab.support.credits import with_zeros

#: Edges that may be broadcast at most: 16 bytes each, so 160 MB.
MOST_EDGES = 10_000_000


class Rows:
    """Row-compressed upper triangle as arrays; ids are positions in `ids`."""

    def __init__(self, src: np.ndarray, dst: np.ndarray):
        self.ids = np.unique(np.concatenate([src, dst]))
        order = np.lexsort((dst, src))
        self.columns = np.searchsorted(self.ids, dst[order])
        self.offsets = np.searchsorted(np.searchsorted(self.ids, src[order]), np.arange(len(self.ids) + 1))

    def credits(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        """Slots of the support array that row i adds to, and how much: the merges of its tails with the rows they name."""
        start, end = self.offsets[i], self.offsets[i + 1]
        slots, amounts = [], []
        for at in range(start, end - 1):
            j = self.columns[at]
            low, high = self.offsets[j], self.offsets[j + 1]
            if low == high or self.columns[high - 1] < self.columns[at + 1]:
                continue
            _, mine, theirs = np.intersect1d(self.columns[at + 1 : end], self.columns[low:high], assume_unique=True, return_indices=True)
            if len(mine):
                slots += [np.array([at]), mine + at + 1, theirs + low]
                amounts += [np.array([len(mine)]), np.ones(2 * len(mine), np.int64)]
        if not slots:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate(slots), np.concatenate(amounts)


def support_local(edges: DataFrame, chunk: int = 128) -> DataFrame:
    """Support by tasks of `chunk` rows that share a broadcast graph; a sum by edge stands for the atomic adds.

    For graphs of at most MOST_EDGES edges, which is checked; beyond that use a distributed kernel.
    """
    spark = edges.sparkSession
    shipped(spark)
    n = edges.count()
    if n > MOST_EDGES:
        raise ValueError(f"{n} edges are too many to broadcast; the limit is {MOST_EDGES}")
    table = edges.select("src", "dst").toArrow()
    rows = Rows(table["src"].to_numpy(), table["dst"].to_numpy())
    shared = spark.sparkContext.broadcast(rows)

    def work(batches):
        g = shared.value
        owner = np.repeat(np.arange(len(g.ids)), np.diff(g.offsets))
        for batch in batches:
            found = [g.credits(i) for c in batch.column("chunk").to_pylist() for i in range(c * chunk, min((c + 1) * chunk, len(g.ids)))]
            slots = np.concatenate([np.zeros(0, np.int64), *[s for s, _ in found]])
            amounts = np.concatenate([np.zeros(0, np.int64), *[a for _, a in found]])
            summed = np.bincount(slots, weights=amounts, minlength=1) if len(slots) else np.zeros(0)
            hit = np.flatnonzero(summed)
            yield pa.RecordBatch.from_arrays([pa.array(g.ids[owner[hit]]), pa.array(g.ids[g.columns[hit]]), pa.array(summed[hit].astype(np.int64))], ["src", "dst", "credit"])

    chunks = max(1, -(-len(rows.ids) // chunk))
    parts = min(chunks, 4 * spark.sparkContext.defaultParallelism)
    credits = spark.range(0, chunks, 1, parts).select(F.col("id").alias("chunk")).mapInArrow(work, "src long, dst long, credit long")
    return with_zeros(spark.createDataFrame(table, EDGES) if n == 0 else edges, credits)
