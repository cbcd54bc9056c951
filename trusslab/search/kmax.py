"""The greatest k with a non-empty truss, and its certificate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.canonical import canonical_edges
from trusslab.peel.driver import Rounds, k_truss
from trusslab.plans.staging import staged
from trusslab.support.dispatch import kernel as kernel_named


def certify_kmax(edges: DataFrame, k: int, **options) -> DataFrame:
    """One row (k, edges_at_k, edges_above, certified): non-empty at k and empty at k + 1, which starts from what k left."""
    at = k_truss(edges, k, **options)
    n = at.count()
    above = k_truss(at, k + 1, canonical=True, **options).count() if n else 0
    return edges.sparkSession.range(1).select(F.lit(k).cast("long").alias("k"), F.lit(n).cast("long").alias("edges_at_k"), F.lit(above).cast("long").alias("edges_above"), F.lit(n > 0 and above == 0).alias("certified"))


def find_kmax(edges: DataFrame, strategy: str = "ascend", kernel: str = "row_credit_join", rounds: Rounds | None = None) -> int:
    """The greatest k with a non-empty truss; 0 for no edges.

    ascend: k by k, each from the survivors of the one before. gallop: k doubles its distance from 2 until the truss is
    empty, then the gap is halved; every try starts from the greatest k known to survive. The greatest
    support plus 2 bounds k, and so does k (k - 1) / 2 <= edges.
    """
    if strategy not in ("ascend", "gallop"):
        raise ValueError(f"strategy is ascend or gallop, not {strategy!r}")
    left = staged(canonical_edges(edges), "kmax")
    supported = kernel_named(kernel)(left)
    n, most = supported.agg(F.count(F.lit(1)), F.max("support")).first()
    if not n:
        return 0
    bound = min(most + 2, int((1 + (1 + 8 * n) ** 0.5) / 2))
    low, high, step = 2, bound + 1, 1

    def attempt(k: int) -> bool:
        nonlocal left
        kept = k_truss(left, k, kernel=kernel, canonical=True, rounds=rounds)
        if not kept.take(1):
            return False
        left = kept
        return True

    while high - low > 1:
        k = low + 1 if strategy == "ascend" else min(low + step, high - 1) if step else (low + high) // 2
        if attempt(k):
            low, step = k, step * 2
        else:
            high, step = k, 0
    return low
