"""Co-activity edges of windows of an event stream, and trusses of closed windows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import LongType, StructField, StructType

from trusslab.peel.driver import k_truss
from trusslab.plans.staging import staged

DEGREES = StructType([StructField("user_id", LongType()), StructField("n_events", LongType())])


def windowed(events: DataFrame, width: str, slide: str | None = None, kind: str = "tumbling", watermark: str | None = None) -> DataFrame:
    """(start, user_id): who was active in each window. events: user_id, ts (timestamp).

    kind: tumbling, sliding (with slide) or session (width is the gap; a user's session, by its start). With a watermark
    late rows are dropped, and a stream gives each closed window once.
    """
    rows = events.select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    rows = rows.withWatermark("ts", watermark) if watermark else rows
    if kind == "session":
        w = F.session_window("ts", width)
    elif kind in ("tumbling", "sliding"):
        w = F.window("ts", width, slide if kind == "sliding" else None)
    else:
        raise ValueError(f"unknown kind of window {kind!r}")
    return rows.groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def window_edges(active: DataFrame) -> DataFrame:
    """(start, src, dst) of the users active in the same window; a batch, as in foreachBatch."""
    met = active.select("start", F.col("user_id").cast("long").alias("src")).distinct().join(active.select("start", F.col("user_id").cast("long").alias("dst")).distinct(), "start")
    return met.filter("src < dst")


def session_edges(active: DataFrame) -> DataFrame:
    """(start, src, dst) of users whose sessions begin in the same hour."""
    return window_edges(active.withColumn("start", F.date_trunc("hour", "start")))


def stream_edges(events: DataFrame, sink: Callable[[DataFrame, int], None], width: str, slide: str | None = None, kind: str = "tumbling", watermark: str = "10 minutes", checkpoint: str | None = None):
    """Start a query that hands the edges of newly closed windows to sink(edges, batch)."""
    active = windowed(events, width, slide, kind, watermark)
    pairs = session_edges if kind == "session" else window_edges
    writer = active.writeStream.outputMode("append").trigger(availableNow=True).foreachBatch(lambda df, i: sink(pairs(df), i))
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def window_trusses(edges: DataFrame, k: int) -> DataFrame:
    """(start, src, dst, support) of each window's own k-truss. edges: (start, src, dst).

    A user in a window is a vertex of its own, so one peel serves all windows and no triangle crosses them.
    """
    edges = staged(edges.select("start", "src", "dst").distinct(), "window-edges")
    ends = edges.select("start", F.explode(F.array("src", "dst")).alias("user")).distinct()
    named = staged(ends.withColumn("vertex", F.monotonically_increasing_id()), "window-vertices")
    name = lambda user, vertex: named.select("start", F.col("user").alias(user), F.col("vertex").alias(vertex))
    kept = k_truss(edges.join(name("src", "a"), ["start", "src"]).join(name("dst", "b"), ["start", "dst"]).select(F.col("a").alias("src"), F.col("b").alias("dst")), k)
    first, last = named.select(F.col("vertex").alias("a"), "start", F.col("user").alias("x")), named.select(F.col("vertex").alias("b"), F.col("user").alias("y"))
    met = kept.withColumnsRenamed({"src": "a", "dst": "b"}).join(first, "a").join(last, "b")
    return met.select("start", F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"), "support")


def stream_windowed_truss(events: DataFrame, k: int, sink: Callable[[DataFrame, int], None], width: str, watermark: str = "10 minutes", checkpoint: str | None = None):
    """(start, src, dst, support): the k-truss of the contacts of each closed window, however many close in a batch;
    recomputed, as peeling does not grow with the graph."""

    def peeled(edges: DataFrame, batch: int) -> None:
        sink(window_trusses(edges, k), batch)

    return stream_edges(events, peeled, width, watermark=watermark, checkpoint=checkpoint)


def dedupe_within(events: DataFrame, key: str, watermark: str = "10 minutes") -> DataFrame:
    """Each key once among rows no further apart than the watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).dropDuplicatesWithinWatermark([key])


class RunningDegree(StatefulProcessor):
    """Events of each user so far."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self._n = handle.getValueState("n", StructType([StructField("n", LongType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n = (self._n.get()[0] if self._n.exists() else 0) + sum(len(x) for x in rows)
        self._n.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n_events": [n]})

    def close(self) -> None:
        pass


def running_degree(events: DataFrame) -> DataFrame:
    """(user_id, n_events) after each batch, from state kept by user."""
    return events.groupBy("user_id").transformWithStateInPandas(statefulProcessor=RunningDegree(), outputStructType=DEGREES, outputMode="Update", timeMode="None")
