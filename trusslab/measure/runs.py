"""Timed runs and what is read off them."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trusslab.graph.schema import RUNS
from trusslab.peel.driver import Rounds
from trusslab.plans.staging import staged
from trusslab.sources.edge_lists import drain

#: Edges from which a graph counts as large.
LARGE = 1_000_000


def timed(edges: DataFrame, run: Callable[[DataFrame, Rounds], DataFrame], timeout_s: float = 3600) -> tuple[float | None, Rounds]:
    """Milliseconds of run(edges, rounds) to the noop sink, after the edges are staged and read once; None beyond the time limit.

    The limit cancels the jobs of the run's own job group only.
    """
    spark = edges.sparkSession
    loaded = staged(edges, "timed")
    loaded.count()
    rounds, group = Rounds(), f"timed-{time.time_ns()}"
    spark.sparkContext.setJobGroup(group, "a timed run", interruptOnCancel=True)
    clock = threading.Timer(timeout_s, lambda: spark.sparkContext.cancelJobGroup(group))
    clock.start()
    began = time.time()
    try:
        drain(run(loaded, rounds))
    except Exception:
        if time.time() - began >= timeout_s:
            return None, rounds
        raise
    finally:
        clock.cancel()
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return 1000 * (time.time() - began), rounds


def runs_table(spark: SparkSession, rows: Iterable[tuple]) -> DataFrame:
    """A RUNS table; millis is null for a run that didn't finish."""
    return spark.createDataFrame(list(rows), RUNS)


def with_metps(runs: DataFrame) -> DataFrame:
    """Millions of edges a second: of the graph once (metps_graph), and summed over the rounds (metps_swept)."""
    seconds = F.col("millis") / 1000
    return runs.withColumn("metps_graph", F.col("edges") / seconds / 1e6).withColumn("metps_swept", F.col("swept") / seconds / 1e6)


def speedups(runs: DataFrame, ours: str, theirs: str) -> DataFrame:
    """By size class and over all: graphs, mean, geo_mean, greatest and least ratio of their time to ours, and how many we lose. Runs without a time are left out."""
    mine = runs.filter(F.col("kernel") == ours).groupBy("graph").agg(F.min("millis").alias("mine"), F.max("edges").alias("edges"))
    other = runs.filter(F.col("kernel") == theirs).groupBy("graph").agg(F.min("millis").alias("theirs"))
    ratio = mine.join(other, "graph").filter("mine is not null and theirs is not null").select(F.when(F.col("edges") > LARGE, "large").otherwise("small").alias("size_class"), (F.col("theirs") / F.col("mine")).alias("r"))
    summed = ratio.rollup("size_class").agg(F.count(F.lit(1)).alias("graphs"), F.avg("r").alias("mean"), geo_mean(F.col("r")).alias("geo_mean"), F.max("r").alias("greatest"), F.min("r").alias("least"), F.sum(F.when(F.col("r") < 1, 1).otherwise(0)).alias("lost"))
    return summed.withColumn("size_class", F.coalesce("size_class", F.lit("all")))


def geo_mean(values):
    return F.exp(F.avg(F.ln(values)))


def best_of(runs: DataFrame) -> DataFrame:
    """The fastest variant of each kernel on each graph; ties by name."""
    order = Window.partitionBy("graph", "kernel").orderBy(F.col("millis").asc_nulls_last(), "variant")
    return runs.withColumn("rank", F.row_number().over(order)).filter("rank = 1").drop("rank")


def scaling(runs: DataFrame) -> DataFrame:
    """(graph, kernel, threads, speedup): time on one thread over time on n."""
    one = runs.filter("threads = 1").groupBy("graph", "kernel").agg(F.min("millis").alias("one"))
    return runs.join(one, ["graph", "kernel"]).groupBy("graph", "kernel", "threads").agg((F.max("one") / F.min("millis")).alias("speedup"))


def trend(runs: DataFrame, a: str, b: str) -> DataFrame:
    """One row (graphs, log_corr, rank_corr): how alike two kernels' edges a second go up and down over the graphs."""
    rate = with_metps(runs).filter("millis is not null")
    met = rate.filter(F.col("kernel") == a).groupBy("graph").agg(F.max("metps_graph").alias("x")).join(rate.filter(F.col("kernel") == b).groupBy("graph").agg(F.max("metps_graph").alias("y")), "graph")
    ranked = met.select("x", "y", F.rank().over(Window.orderBy("x")).alias("rx"), F.rank().over(Window.orderBy("y")).alias("ry"))  # a row a graph
    return ranked.agg(F.count(F.lit(1)).alias("graphs"), F.corr(F.log10("x"), F.log10("y")).alias("log_corr"), F.corr("rx", "ry").alias("rank_corr"))


def same_edges(a: DataFrame, b: DataFrame) -> bool:
    """Whether two results have the same edges, tested in both directions."""
    a, b = a.select("src", "dst"), b.select("src", "dst")
    return not a.exceptAll(b).take(1) and not b.exceptAll(a).take(1)
