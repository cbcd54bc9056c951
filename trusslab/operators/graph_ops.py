"""Selections, joins, sums and rankings of edge tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trusslab.graph.canonical import degrees, symmetric
from trusslab.graph.schema import require


def induced(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """The edges with both ends among vertices(vertex)."""
    v = vertices.select("vertex")
    return edges.join(v, F.col("src") == F.col("vertex"), "left_semi").join(v, F.col("dst") == F.col("vertex"), "left_semi")


def ego(edges: DataFrame, vertex: int, hops: int = 1) -> DataFrame:
    """The edges among a vertex and what lies within `hops` of it."""
    reached = symmetric(edges).filter(F.col("src") == vertex).select(F.col("dst").alias("vertex"))
    for _ in range(hops - 1):
        reached = reached.unionByName(symmetric(edges).join(reached, F.col("src") == F.col("vertex"), "left_semi").select(F.col("dst").alias("vertex"))).distinct()
    return induced(edges, reached.unionByName(edges.sparkSession.range(1).select(F.lit(vertex).cast("long").alias("vertex"))).distinct())


def by_degree(edges: DataFrame, low: int, high: int) -> DataFrame:
    """The edges among vertices with a degree from low to high."""
    return induced(edges, degrees(edges).filter(F.col("degree").between(low, high)))


def join_with(left: DataFrame, right: DataFrame, on: str | list[str], how: str = "inner", hint: str | None = None) -> DataFrame:
    """A join by a named strategy: merge, shuffle_hash or broadcast (for a right side of a checked size)."""
    if hint not in (None, "merge", "shuffle_hash", "broadcast"):
        raise ValueError(f"unknown join hint {hint!r}")
    return left.join(right.hint(hint) if hint else right, on, how)


def within(df: DataFrame, by: str, ts: str, seconds: int) -> DataFrame:
    """Pairs (a, b, gap) of `by` values a < b with rows at most `seconds` apart; gap is the least. Times go to buckets as
    wide as the gap, and each row meets its own bucket and the two beside it: an equi-join, and then the range."""
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    rows = df.select(F.col(by).alias("who"), micros.alias("at"), F.floor(micros / (seconds * 1_000_000)).alias("bucket"))
    near = rows.select(F.col("who").alias("b"), F.col("at").alias("at_b"), F.explode(F.sequence(F.col("bucket") - 1, F.col("bucket") + 1)).alias("bucket"))
    met = rows.select(F.col("who").alias("a"), F.col("at").alias("at_a"), "bucket").join(near, "bucket")
    gap = F.abs(F.col("at_a") - F.col("at_b"))
    return met.filter((F.col("a") < F.col("b")) & (gap <= seconds * 1_000_000)).groupBy("a", "b").agg(F.min(gap).alias("gap"))


def asof(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, value: str) -> DataFrame:
    """left with the latest right value of the same `by` at or before its time; null if there is none. One sort, no pairs."""
    both = left.select(*left.columns, F.col(left_ts).alias("__at"), F.lit(1).alias("__side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__value")).unionByName(right.select(by, F.col(right_ts).alias("__at"), F.lit(0).alias("__side"), F.col(value).alias("__value")), allowMissingColumns=True)
    past = Window.partitionBy(by).orderBy("__at", "__side", "__value").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("__value", ignorenulls=True).over(past)).filter("__side = 1").select(*left.columns, value)


def having_edge(vertices: DataFrame, edges: DataFrame, key: str) -> DataFrame:
    return vertices.join(symmetric(edges), F.col(key) == F.col("src"), "left_semi")


def without_edge(vertices: DataFrame, edges: DataFrame, key: str) -> DataFrame:
    return vertices.join(symmetric(edges), F.col(key) == F.col("src"), "left_anti")


def truss_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(src, dst, side, support_a, support_b) of every edge of either truss; side: both, a or b."""
    met = a.select("src", "dst", F.col("support").alias("support_a"), F.lit(1).alias("in_a")).join(b.select("src", "dst", F.col("support").alias("support_b"), F.lit(1).alias("in_b")), ["src", "dst"], "full")
    side = F.when(F.col("in_a").isNull(), "b").when(F.col("in_b").isNull(), "a").otherwise("both")
    return met.select("src", "dst", side.alias("side"), "support_a", "support_b")


def edge_set_ops(a: DataFrame, b: DataFrame) -> DataFrame:
    """(op, n): sizes of the union, intersection and both differences of two edge sets."""
    a, b = a.select("src", "dst"), b.select("src", "dst")
    parts = {"union": a.union(b).distinct(), "intersect": a.intersect(b), "a_minus_b": a.exceptAll(b), "b_minus_a": b.exceptAll(a)}
    out = None
    for name, df in parts.items():
        one = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def set_ops_of(sizes: DataFrame) -> DataFrame:
    """(op, n) as edge_set_ops has them, from one row (a, b, both)."""
    a, b, both = F.col("a"), F.col("b"), F.col("both")
    found = {"union": a + b - both, "intersect": both, "a_minus_b": a - both, "b_minus_a": b - both}
    return sizes.select(F.inline(F.array(*[F.struct(F.lit(n).alias("op"), c.alias("n")) for n, c in found.items()])))


def rank_support(support: DataFrame) -> DataFrame:
    """support with row_number, rank, dense_rank and ntile(4) of each edge at its src, strongest first."""
    strong, order = F.col("support").desc(), Window.partitionBy("src").orderBy(F.col("support").desc())
    total = Window.partitionBy("src").orderBy(strong, "dst")
    return support.select("*", F.row_number().over(total).alias("row_number"), F.rank().over(order).alias("rank"), F.dense_rank().over(order).alias("dense_rank"), F.ntile(4).over(total).alias("quarter"))


def top_edges(support: DataFrame, n: int) -> DataFrame:
    return support.orderBy(F.col("support").desc(), "src", "dst").limit(n)


def top_per_vertex(support: DataFrame, n: int) -> DataFrame:
    order = Window.partitionBy("src").orderBy(F.col("support").desc(), "dst")
    return support.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= n)


def support_by(edges: DataFrame, attribute: DataFrame, how: str) -> DataFrame:
    """Edges by an attribute (vertex, name) of both ends: group_src, group_dst, level, edges by cube, rollup or grouping sets."""
    named = edges.join(attribute.select(F.col("vertex").alias("src"), F.col("name").alias("group_src")), "src").join(attribute.select(F.col("vertex").alias("dst"), F.col("name").alias("group_dst")), "dst")
    if how not in ("cube", "rollup", "grouping_sets"):
        raise ValueError(f"unknown grouping {how!r}")
    measure = [F.grouping_id().alias("level"), F.count(F.lit(1)).alias("edges")]
    if how == "grouping_sets":
        return named.groupingSets([["group_src"], ["group_dst"]], "group_src", "group_dst").agg(*measure)
    return (named.cube if how == "cube" else named.rollup)("group_src", "group_dst").agg(*measure)


def support_quantiles(support: DataFrame, points: tuple[float, ...] = (0.25, 0.5, 0.75, 0.9)) -> DataFrame:
    exact = F.percentile("support", F.array(*map(F.lit, points)))
    return support.agg(exact.alias("q")).select(*[F.col("q")[i].alias(f"q{int(100 * p)}") for i, p in enumerate(points)])


def distinct_degree(rows: DataFrame, a: str, b: str) -> DataFrame:
    """Different b values of each a."""
    return require(rows, a, b).groupBy(a).agg(F.count_distinct(b).alias("degree"))


def approx_degree(rows: DataFrame, a: str, b: str, rsd: float = 0.02) -> DataFrame:
    return require(rows, a, b).groupBy(a).agg(F.approx_count_distinct(b, rsd).alias("degree"))


def baskets(rows: DataFrame, key: str, member: str) -> DataFrame:
    return rows.groupBy(key).agg(F.sort_array(F.collect_set(member)).alias("members"))


def tail_overlap(rows: DataFrame) -> DataFrame:
    """(src, dst, common): what row src holds after dst, shared with row dst."""
    each = rows.select("src", "nbrs", F.posexplode("nbrs").alias("pos", "dst"))
    tails = each.select("src", "dst", F.slice("nbrs", F.col("pos") + 2, F.greatest(F.size("nbrs") - F.col("pos") - 1, F.lit(0))).alias("tail"))
    return tails.join(rows.select(F.col("src").alias("dst"), F.col("nbrs").alias("other")), "dst").select("src", "dst", F.size(F.array_intersect("tail", "other")).cast("long").alias("common"))


def round_map(rounds: DataFrame) -> DataFrame:
    """One row: a map from round to removed edges, its keys and the sum of its values; both null without rounds."""
    m = rounds.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("round", "removed")))).alias("m"))
    keys, total = F.array_join(F.map_keys("m").cast("array<string>"), ","), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x)
    return m.select(F.when(F.size("m") > 0, keys).alias("rounds"), F.when(F.size("m") > 0, total).alias("removed"))


def pivot_rounds(rounds: DataFrame, least: int) -> DataFrame:
    """One row with a column of removed edges for each round, and `least` columns at least; rounds are few, so they are columns."""
    upto = max(least, rounds.agg(F.max("round")).first()[0] or 0)
    return rounds.groupBy().pivot("round", list(range(1, upto + 1))).agg(F.first("removed")).select(*[F.col(str(i)).alias(f"round_{i}") for i in range(1, upto + 1)])


def running_removed(rounds: DataFrame) -> DataFrame:
    total = Window.orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    return rounds.select("round", "removed", F.sum("removed").over(total).alias("so_far"), F.lag("edges_in").over(Window.orderBy("round")).alias("edges_before"))
