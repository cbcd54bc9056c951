"""Graphs built from the given tables; FIXTURES.md has their rules and sizes."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trusslab.graph.basket_blocks import basket_edges
from trusslab.graph.canonical import canonical_edges
from trusslab.sources.tables import read_table

#: Orders that two suppliers share at least.
SHARED_ORDERS = 30
LINK = r'<a href="(/[^"]*)"'


def shared_pairs(rows: DataFrame, basket: list[str], member: str, least: int = 1) -> DataFrame:
    """Members that share at least `least` different baskets: an equi-join within baskets, never all pairs."""
    seen = rows.select(*basket, F.col(member).cast("long").alias("m")).filter("m is not null").distinct()
    met = seen.select(*basket, F.col("m").alias("src")).join(seen.select(*basket, F.col("m").alias("dst")), basket).filter("src < dst")
    if least == 1:
        return met.select("src", "dst").distinct()
    return met.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least).select("src", "dst")


def pairs_around(rows: DataFrame, basket: list[str], member: str, members: list[int]) -> DataFrame:
    """The edges of shared_pairs with an end among the named members: only their baskets are paired."""
    seen = rows.select(*basket, F.col(member).cast("long").alias("m"))
    own = seen.filter(F.col("m").isin(members)).select(*basket, F.col("m").alias("a")).distinct()
    return canonical_edges(own.join(seen, basket).select("a", "m"), "a", "m")


def copart(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared_pairs(read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"]), ["l_orderkey"], "l_partkey")


def cosupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared_pairs(read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey"]), ["l_orderkey"], "l_suppkey", SHARED_ORDERS)


def _sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey"])
    return lines.join(read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))


def tripartite(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, p, s = F.col("o_custkey") * 3, F.col("l_partkey") * 3 + 1, F.col("l_suppkey") * 3 + 2
    pairs = F.array(*[F.struct(a.alias("a"), b.alias("b")) for a, b in ((c, p), (c, s), (p, s))])
    return canonical_edges(_sales(spark, sf_dir).select(F.explode(pairs).alias("e")).select("e.a", "e.b"), "a", "b")


def cocust(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared_pairs(_sales(spark, sf_dir), ["l_partkey"], "o_custkey", 2)


def _seen_10min(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "events", ["user_id", "ts"]).select("user_id", F.window("ts", "10 minutes")["start"].alias("bucket"))


def baskets_10min(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(k, m): the baskets of user_10min as text and their members."""
    return _seen_10min(spark, sf_dir).select(F.unix_micros(F.col("bucket").cast("timestamp")).cast("string").alias("k"), F.col("user_id").cast("long").alias("m"))


def baskets_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(k, m): the baskets of user_hour as text and their members; an event without a type or time is in none."""
    events = read_table(spark, sf_dir, "events", ["user_id", "ts", "event_type"])
    hour = F.unix_micros(F.date_trunc("hour", F.col("ts").cast("timestamp"))).cast("string")
    return events.select(F.concat(hour, F.lit(" "), "event_type").alias("k"), F.col("user_id").cast("long").alias("m"))


def user_10min(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared_pairs(_seen_10min(spark, sf_dir), ["bucket"], "user_id")


def user_10min_around(spark: SparkSession, sf_dir: str, members: list[int]) -> DataFrame:
    """All edges of user_10min that touch the members."""
    return pairs_around(_seen_10min(spark, sf_dir), ["bucket"], "user_id", members)


def user_10min_among(spark: SparkSession, sf_dir: str, vertices: DataFrame) -> DataFrame:
    """All edges of user_10min with both ends among vertices(vertex)."""
    seen = _seen_10min(spark, sf_dir)
    return shared_pairs(seen.join(vertices, F.col("user_id") == F.col("vertex"), "left_semi"), ["bucket"], "user_id")


def user_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read_table(spark, sf_dir, "events", ["user_id", "ts", "event_type"])
    return shared_pairs(events.select("user_id", "event_type", F.date_trunc("hour", "ts").alias("bucket")), ["bucket", "event_type"], "user_id")


def links(html: Column) -> Column:
    """Local targets of a page, each once."""
    return F.array_distinct(F.regexp_extract_all(html, F.lit(LINK), F.lit(1)))


def page_nav(spark: SparkSession, sf_dir: str, least: int = 2) -> DataFrame:
    pages = read_table(spark, sf_dir, "pages", ["page_id", "html"])
    return basket_edges(pages.select(F.explode(links(F.col("html"))).alias("k"), F.col("page_id").alias("m")), least=least)


def page_nav1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return page_nav(spark, sf_dir, 1)


def sentences(text: Column, least: int = 20) -> Column:
    """Different pieces of a text between full stops, of at least so many characters."""
    return F.array_distinct(F.filter(F.split(text, "[.] "), lambda x: F.length(x) >= least))


def baskets_sent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(k, m): the baskets of doc_sent and their members."""
    docs = read_table(spark, sf_dir, "documents", ["doc_id", "text"])
    return docs.select(F.col("doc_id").cast("long").alias("m"), F.explode(sentences(F.col("text"))).alias("k"))


def doc_sent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return basket_edges(baskets_sent(spark, sf_dir))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def similar_pairs(df: DataFrame, key: str, vector: str, tau: float) -> DataFrame:
    """Pairs of rows with a cosine of at least tau: a nested-loop join, quadratic by nature, for tables of thousands of rows."""
    unit = df.select(F.col(key).cast("long").alias("id"), F.transform(vector, lambda x: x.cast("double")).alias("v"))
    left, right = unit.select(F.col("id").alias("src"), F.col("v").alias("x")), unit.select(F.col("id").alias("dst"), F.col("v").alias("y"))
    return left.join(right, F.col("src") < F.col("dst")).withColumn("cos", cosine(F.col("x"), F.col("y"))).filter(F.col("cos") >= tau).select("src", "dst", "cos")


def embed_cos(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_pairs(read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]), "vec_id", "embedding", 0.3).select("src", "dst")


def fk_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = read_table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).select((F.col("c_custkey") * 3).alias("a"), (F.col("c_nationkey").cast("long") * 3 + 1).alias("b"))
    suppliers = read_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]).select((F.col("s_suppkey") * 3 + 2).alias("a"), (F.col("s_nationkey").cast("long") * 3 + 1).alias("b"))
    return canonical_edges(customers.unionByName(suppliers), "a", "b")


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "conversations", ["conv_id", "turn"])
    here = rows.select((F.col("conv_id") * 100 + F.col("turn")).alias("src"), "conv_id", (F.col("turn") + 1).alias("turn"))
    return here.join(rows, ["conv_id", "turn"]).select("src", (F.col("conv_id") * 100 + F.col("turn")).alias("dst")).distinct()


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (copart, cosupp, tripartite, cocust, user_10min, user_hour, page_nav, page_nav1, doc_sent, embed_cos, fk_star, turns)}
