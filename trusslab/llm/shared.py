"""Reading, staging and distributed prefix sums shared by the operators."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trusslab.plans.staging import shipped, staged

__all__ = ["WORD", "prefix_within", "prime_at_least", "shipped", "staged", "table", "utf8_bytes", "word_count"]

#: A word: a maximal run of characters other than ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def utf8_bytes(text: Column) -> Column:
    return F.octet_length(text)


def word_count(text: Column) -> Column:
    """Number of words; 0 for null. Counts word starts, without making the words.

    A start is a position after white space or the beginning where a word character stands.
    """
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def prefix_within(rows: DataFrame, group: Sequence[str], cell: str, order: Sequence[str], value: str, out: str) -> DataFrame:
    """Add `out`: the sum of `value` over the rows of the same group that come earlier by (cell, order).

    Two levels, so that a group with a third of all rows is never sorted by one task: sums of the
    cells (a small table) are prefix-summed per group, and rows are sorted only inside their cell.
    `rows` should be staged, as it is read twice; group and cell columns must not be null.
    """
    keys = [*group, cell]
    off, total = f"__{out}_off", f"__{out}_total"
    sums = rows.groupBy(*keys).agg(F.sum(value).alias(total))
    cells = Window.partitionBy(*group).orderBy(cell).rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn(off, F.coalesce(F.sum(total).over(cells), F.lit(0))).drop(total)
    inside = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return (
        rows.join(sums, keys)
        .withColumn(out, (F.col(off) + F.coalesce(F.sum(value).over(inside), F.lit(0))).cast("long"))
        .drop(off)
    )


def prime_at_least(n: int) -> int:
    n = max(2, n)
    while any(n % d == 0 for d in range(2, int(n**0.5) + 1)):
        n += 1
    return n
