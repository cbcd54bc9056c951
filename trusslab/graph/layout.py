"""Storage layouts of an edge table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trusslab.graph.schema import require


def to_rows(edges: DataFrame) -> DataFrame:
    """Row-compressed: src with its sorted neighbours. A row must fit in a task; graphs with hub rows use the relational kernels."""
    return require(edges, "src", "dst").groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("nbrs"))


def from_rows(rows: DataFrame) -> DataFrame:
    return require(rows, "src", "nbrs").select("src", F.explode("nbrs").alias("dst"))


def block_of(vertex: Column, p: int) -> Column:
    return F.pmod(F.xxhash64(vertex), F.lit(p)).cast("int")


def to_layout(edges: DataFrame, layout: str, p: int = 4) -> DataFrame:
    """csr: rows; csc: dst with its sorted sources; coo: the edge table; blocked: edges with the hash blocks of their ends."""
    if layout == "csr":
        return to_rows(edges)
    if layout == "csc":
        return edges.groupBy("dst").agg(F.sort_array(F.collect_list("src")).alias("nbrs"))
    if layout == "coo":
        return edges.select("src", "dst")
    if layout == "blocked":
        return edges.select(F.pmod("src", F.lit(p)).cast("int").alias("blk_src"), F.pmod("dst", F.lit(p)).cast("int").alias("blk_dst"), "src", "dst")
    raise ValueError(f"unknown layout {layout!r}")


def save_rows(edges: DataFrame, table: str, buckets: int) -> DataFrame:
    """A table bucketed by src and sorted by (src, dst): later joins and sums on src need no shuffle."""
    edges.repartition(buckets, "src").write.mode("overwrite").bucketBy(buckets, "src").sortBy("src", "dst").saveAsTable(table)
    return edges.sparkSession.table(table)


def narrow_ids(edges: DataFrame) -> DataFrame:
    """32-bit ends; an id beyond that fails rather than wraps."""
    bad = lambda c: F.when(~F.col(c).between(-(1 << 31), (1 << 31) - 1), F.raise_error(F.lit("id beyond 32 bits")).cast("int")).otherwise(F.col(c).cast("int")).alias(c)
    return edges.select(bad("src"), bad("dst"))


def pack_edge(src: Column, dst: Column) -> Column:
    """Both ends, which must lie in [0, 2**31), in one long: half the bytes of a shuffled key."""
    fits = src.between(0, (1 << 31) - 1) & dst.between(0, (1 << 31) - 1)
    return F.when(fits, F.shiftleft(src.cast("long"), 32).bitwiseOR(dst.cast("long"))).otherwise(F.raise_error(F.lit("id beyond 31 bits")).cast("long"))


def unpack_edge(packed: Column) -> tuple[Column, Column]:
    return F.shiftright(packed, 32), packed.bitwiseAND(F.lit((1 << 32) - 1))
