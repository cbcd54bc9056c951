"""k-trusses by peel rounds: count, filter, pack, until nothing goes."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from trusslab.graph.canonical import canonical_edges, degrees, symmetric
from trusslab.graph.schema import ROUNDS, require_k
from trusslab.peel.by_blocks import by_messages, by_products, peel_by_blocks
from trusslab.plans.planner import choose_kernel, graph_stats, side_degrees
from trusslab.plans.staging import discard, staged
from trusslab.support.dispatch import kernel as kernel_named
from trusslab.support.masked import masked_counts

MOST_ROUNDS = 10_000
RECOUNT = 50
#: Kernels whose rounds stay in blocks of edges.
BY_BLOCK = {"striped": by_products, "vertex_messages": by_messages}


@dataclass
class Rounds:
    """What each round did; filled while a truss is computed."""

    rows: list[tuple[int, int, int, int, int]] = field(default_factory=list)

    def add(self, edges_in: int, removed: int, support_sum: int, began: float) -> None:
        self.rows.append((len(self.rows) + 1, edges_in, removed, support_sum, int(1000 * (time.time() - began))))

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, ROUNDS)

    @property
    def swept(self) -> int:
        return sum(r[1] for r in self.rows)


def _measured(df: DataFrame, label: str, **what) -> tuple[DataFrame, dict[str, int]]:
    """df written once, with figures taken on the way: no second job counts them."""
    seen = Observation(label)
    out = staged(df.observe(seen, *[c.alias(n) for n, c in what.items()]), label)
    return out, {n: int(v or 0) for n, v in seen.get.items()}


def _round(supported: DataFrame, k: int, rounds: Rounds) -> tuple[DataFrame, int]:
    """Support filtered at k and staged; the number of edges that went."""
    began = time.time()
    seen = Observation("peel")
    weak = F.col("support") < k - 2
    kept = supported.observe(seen, F.count(F.lit(1)).alias("edges_in"), F.sum(F.when(weak, 1).otherwise(0)).alias("removed"), F.sum("support").alias("support_sum")).filter(~weak)
    out = staged(kept, "peel")
    got = {n: int(v or 0) for n, v in seen.get.items()}
    rounds.add(got["edges_in"], got["removed"], got["support_sum"], began)
    return out, got["removed"]


def k_core(edges: DataFrame, k: int, max_rounds: int = MOST_ROUNDS) -> DataFrame:
    """The edges among vertices of the k-core."""
    edges = staged(edges.select("src", "dst"), "core")
    for _ in range(max_rounds):
        weak = staged(degrees(edges).filter(F.col("degree") < k).select("vertex"), "core-weak")
        if not weak.take(1):
            return edges
        left = edges.join(weak, F.col("src") == F.col("vertex"), "left_anti").join(weak, F.col("dst") == F.col("vertex"), "left_anti")
        left = staged(left, "core")
        discard(edges)
        discard(weak)
        edges = left
    raise RuntimeError(f"no core after {max_rounds} rounds")


def _jacobi(edges: DataFrame, k: int, count, rounds: Rounds, max_rounds: int) -> DataFrame:
    last = None
    for _ in range(max_rounds):
        counted = count(edges)
        kept, removed = _round(counted, k, rounds)
        discard(counted)
        if last is not None:
            discard(last)
        if not removed:
            return kept
        last, edges = kept, kept.select("src", "dst")
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def _unpacked(edges: DataFrame, k: int, count, rounds: Rounds, max_rounds: int) -> DataFrame:
    """Nothing is packed: removed edges stay in the table and are read in every round."""
    state = staged(edges.select("src", "dst", F.lit(True).alias("keep")), "unpacked")
    for _ in range(max_rounds):
        began = time.time()
        counted = state.join(count(state.filter("keep").select("src", "dst")), ["src", "dst"], "left")
        marked = counted.select("src", "dst", F.col("keep").alias("was"), (F.col("keep") & (F.col("support") >= k - 2)).alias("keep"), "support")
        state, got = _measured(marked, "unpacked", edges_in=F.count(F.lit(1)), removed=F.sum(F.when(F.col("was") & ~F.col("keep"), 1).otherwise(0)), support_sum=F.sum("support"))
        rounds.add(got["edges_in"], got["removed"], got["support_sum"], began)
        if not got["removed"]:
            return state.filter("keep").select("src", "dst", "support")
        state = state.select("src", "dst", "keep")
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def _in_place(edges: DataFrame, k: int, count, rounds: Rounds, max_rounds: int, slices: int) -> DataFrame:
    """Removals show within a round: slices of the edges go one after the other, each against what is left so far."""
    for _ in range(max_rounds):
        gone = 0
        for part in range(slices):
            began = time.time()
            mine = edges.filter(F.pmod(F.xxhash64("src", "dst"), F.lit(slices)) == part)
            weak = mine.join(masked_counts(edges, mine), ["src", "dst"], "left").withColumn("support", F.coalesce("credit", F.lit(0)))
            weak, got = _measured(weak.select("src", "dst", "support"), "slice", edges_in=F.count(F.lit(1)), removed=F.sum(F.when(F.col("support") < k - 2, 1).otherwise(0)), support_sum=F.sum("support"))
            rounds.add(got["edges_in"], got["removed"], got["support_sum"], began)
            if got["removed"]:
                gone += got["removed"]
                edges = staged(edges.join(weak.filter(F.col("support") < k - 2), ["src", "dst"], "left_anti"), "in-place")
        if not gone:
            return staged(count(edges), "in-place")
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def lost_credits(edges: DataFrame, removed: DataFrame) -> DataFrame:
    """(src, dst, credit): for each edge, its triangles that hold a removed edge; a triangle that loses several edges counts once."""
    ends = symmetric(removed).select("src").distinct()
    sym = symmetric(edges).join(ends, "src", "left_semi")
    met = removed.select(F.col("src").alias("u"), F.col("dst").alias("v")).join(sym.select(F.col("src").alias("u"), F.col("dst").alias("w")), "u")
    met = met.join(sym.select(F.col("src").alias("v"), F.col("dst").alias("w")), ["v", "w"])
    three = met.select(F.array_sort(F.array("u", "v", "w")).alias("t")).distinct()
    t = F.col("t")
    pairs = F.array(*[F.struct(t[i].alias("src"), t[j].alias("dst")) for i, j in ((0, 1), (0, 2), (1, 2))])
    return three.select(F.inline(pairs)).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("credit"))


def _frontier(edges: DataFrame, k: int, count, rounds: Rounds, max_rounds: int) -> DataFrame:
    """The first round counts; later ones take off what the removed edges carried, or count anew after a round that removed more
    than one edge in RECOUNT, whose triangles would be more to join than all edges are to count."""
    first = count(edges)
    counted = staged(first, "frontier")
    discard(first)
    for _ in range(max_rounds):
        kept, removed = _round(counted, k, rounds)
        if not removed:
            discard(counted)
            return kept
        if removed * RECOUNT > rounds.rows[-1][1]:
            gone = count(kept.select("src", "dst"))
            left = staged(gone, "frontier")
        else:
            gone = staged(counted.filter(F.col("support") < k - 2), "gone")
            lost = lost_credits(counted.select("src", "dst"), gone)
            left = staged(kept.join(lost, ["src", "dst"], "left").select("src", "dst", (F.col("support") - F.coalesce("credit", F.lit(0))).alias("support")), "frontier")
        for old in (counted, kept, gone):
            discard(old)
        counted = left
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def k_truss(edges: DataFrame, k: int, kernel: str = "row_credit_join", schedule: str = "jacobi", packing: str = "row", prefilter: str | None = None, slices: int = 4, max_rounds: int = MOST_ROUNDS, rounds: Rounds | None = None, canonical: bool = False) -> DataFrame:
    """(src, dst, support) of the greatest subgraph whose every edge lies in at least k - 2 of its triangles.

    schedule: jacobi (a round sees the graph it began with), in_place (slices see earlier removals) or
    frontier (removals are taken off, not recounted). packing: row, or none for the ablation. prefilter:
    "core" first drops vertices outside the (k - 1)-core. k = 2 keeps every edge, also of support 0.
    canonical: edges are src < dst and unique already. kernel: a name of support.dispatch, or auto, which
    takes what the planner chooses from one pass of degree statistics; rounds of kernels by blocks stay in blocks. The result is staged, and the rounds before it are deleted.
    """
    require_k(k)
    rounds = rounds if rounds is not None else Rounds()
    if not (canonical and "staged_at" in edges.__dict__ and edges.columns == ["src", "dst"]):
        edges = staged(edges.select("src", "dst") if canonical else canonical_edges(edges), "truss")
    if kernel == "auto":
        edges.degrees = staged(side_degrees(edges), "degrees")  # for the choice, and for the stripes if it falls on them
        kernel = choose_kernel(graph_stats(edges, edges.degrees))
        if kernel not in BY_BLOCK:
            discard(edges.degrees)
    count = kernel_named(kernel)
    if prefilter == "core":
        edges = k_core(edges, k - 1, max_rounds)
    elif prefilter is not None:
        raise ValueError(f"unknown prefilter {prefilter!r}")
    if packing not in ("row", "none"):
        raise ValueError(f"packing is row or none, not {packing!r}")
    if packing == "none":
        return _unpacked(edges, k, count, rounds, max_rounds)
    if schedule in ("jacobi", "frontier") and kernel in BY_BLOCK:
        return peel_by_blocks(edges, k, rounds, max_rounds, BY_BLOCK[kernel], schedule == "frontier")
    if schedule == "jacobi":
        return _jacobi(edges, k, count, rounds, max_rounds)
    if schedule == "in_place":
        return _in_place(edges, k, count, rounds, max_rounds, slices)
    if schedule == "frontier":
        return _frontier(edges, k, count, rounds, max_rounds)
    raise ValueError(f"unknown schedule {schedule!r}")


def baseline_serial(edges: DataFrame, k: int, rounds: Rounds | None = None) -> DataFrame:
    """The incidence kernel on one task after the other: every shuffle has one partition, so nothing runs in parallel."""
    conf = edges.sparkSession.conf
    before = conf.get("spark.sql.shuffle.partitions")
    conf.set("spark.sql.shuffle.partitions", "1")
    try:  # rounds are staged, so all work is done before the setting returns
        return k_truss(staged(edges.coalesce(1), "serial"), k, kernel="incidence", rounds=rounds)
    finally:
        conf.set("spark.sql.shuffle.partitions", before)
