"""Mixing sources to target weights by hash-random order and distributed prefix sums, in JVM expressions only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trusslab.llm.shared import prefix_within, staged, word_count

WEIGHTS = (5, 2, 1)
MOST_EPOCHS = 3
#: Rows a cell of the random order aims at.
CELL_ROWS = 1 << 14


def targets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, most_epochs: int = MOST_EPOCHS) -> DataFrame:
    """Add `target` to a table (source, source_size) of one row a source.

    Targets share the sum of all sizes by weight, weights being dealt in turn to the sources by
    code point, null last. A target stops at most_epochs times its source's size; what is beyond is
    shared again by weight. That fixed point is target = min(cap, weight * level), and the level is
    read off prefix sums over the sources by cap / weight. One task sees one row a source.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    every = Window.partitionBy()
    turn = F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights)))
    dealt = sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), turn + 1)).withColumn("cap", F.col("source_size") * most_epochs).withColumn("ratio", F.col("cap") / F.col("weight"))
    by_ratio = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before, onward = by_ratio.rowsBetween(Window.unboundedPreceding, -1), by_ratio.rowsBetween(0, Window.unboundedFollowing)
    level = (F.sum("source_size").over(every) - F.coalesce(F.sum("cap").over(before), F.lit(0))) / F.sum("weight").over(onward)
    levelled = dealt.withColumn("level", level).withColumn("place", F.row_number().over(by_ratio))
    reached = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("place", "level"))).over(every)["level"]
    return levelled.withColumn("reached", reached).select("source", "source_size", F.least(F.col("cap").cast("double"), F.col("weight") * F.coalesce("reached", F.lit(0.0))).alias("target"))


def random_key(doc_id: Column, seed: int) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null"))))


def mix(docs: DataFrame, weights: Sequence[int] = WEIGHTS, most_epochs: int = MOST_EPOCHS, seed: int = 7) -> DataFrame:
    """doc_id, source, size, source_size, target, taken, key and `copies` of every document.

    Documents of a source stand in the order of a hash of doc_id. A source's budget is its target
    in whole words: as many whole epochs as fit, then documents from the front, and of the document
    at the cut just the words still missing (`taken` has them). So a source's taken words are its
    target less a fraction of a word, and no document is taken more than most_epochs times.
    Null text or no words: size 0, nothing taken. Null source: a source of its own. Repeated rows
    are told apart by their place only. An empty table gives an empty result.
    """
    rows = staged(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size")), "mix-sizes")
    sizes = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
    digits, n = 2, rows.count()
    while n > CELL_ROWS * 16**digits:
        digits += 1
    counted = rows.groupBy(*rows.columns).agg(F.count(F.lit(1)).alias("copies")).withColumn("key", random_key(F.col("doc_id"), seed))
    aimed = staged(targets(sizes, weights, most_epochs), "mix-targets")
    counted = staged(
        counted.select("*", F.substring("key", 1, digits).alias("cell"), F.concat(F.when(F.col("source").isNull(), "1").otherwise("0"), F.coalesce("source", F.lit(""))).alias("name"), (F.col("size") * F.col("copies")).alias("words")), "mix-cells"
    )
    placed = prefix_within(counted, ["name"], "cell", ["key", "doc_id", "size"], "words", "before")
    placed = placed.withColumnRenamed("source", "its").join(aimed, F.col("its").eqNullSafe(F.col("source"))).drop("its")
    # the copies of a repeated row stand one after the other
    each = placed.select("*", F.posexplode(F.sequence(F.lit(1), F.col("copies"))).alias("nth", "_")).withColumn("start", F.col("before") + F.col("nth") * F.col("size"))
    budget = F.floor("target").cast("long")
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(0).cast("long")
    part = F.greatest(F.lit(0), F.least(F.col("size"), budget - epochs * F.col("source_size") - F.col("start")))
    return each.select("doc_id", "source", "size", "source_size", "target", (epochs * F.col("size") + part).cast("long").alias("taken"), "key")


def cuts(mixed: DataFrame) -> DataFrame:
    """A row a source: whole epochs, and the place in the random order of the last document taken once more (or null)."""
    epochs = F.when(F.col("source_size") > 0, F.floor(F.floor("target") / F.col("source_size"))).otherwise(0)
    end = F.when((F.col("taken") > F.col("size") * epochs) & (F.col("size") > 0), F.struct("key", "doc_id", "size"))
    return mixed.groupBy("source").agg(F.max(epochs).cast("int").alias("epochs"), F.max(end).alias("end"))


def mixed_documents(docs: DataFrame, weights: Sequence[int] = WEIGHTS, most_epochs: int = MOST_EPOCHS, seed: int = 7) -> DataFrame:
    """The documents of the mix, with the columns of docs: a row for each time a document is taken.

    As in mix(), but the document at the cut is taken whole. Documents without words have no part in
    a mix of words and stay once. The texts are not shuffled: the prefix sums give one cut a source,
    and each document compares its own key with it.
    """
    found = staged(cuts(mix(docs, weights, most_epochs, seed)), "mix-cuts").select(F.col("source").alias("__tl_source"), F.col("epochs").alias("__tl_epochs"), F.col("end").alias("__tl_end"))
    own = docs.withColumn("__tl_size", word_count(F.col("text")))
    own = own.join(found, F.col("source").cast("string").eqNullSafe(F.col("__tl_source")), "left")
    place = F.struct(random_key(F.col("doc_id"), seed).alias("key"), F.col("doc_id").cast("long").alias("doc_id"), F.col("__tl_size").alias("size"))
    times = F.when(F.col("__tl_size") == 0, 1).otherwise(F.col("__tl_epochs") + F.when(place <= F.col("__tl_end"), 1).otherwise(0))
    return own.withColumn("__tl_times", F.coalesce(times, F.lit(0))).filter("__tl_times > 0").withColumn("__tl_time", F.explode(F.array_repeat(F.lit(1), F.col("__tl_times")))).select(*docs.columns)
