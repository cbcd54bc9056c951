"""Jump consistent hashing of stable keys to shards, in JVM expressions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trusslab.llm.shared import prefix_within, prime_at_least, staged, utf8_bytes

#: Fixed values of the published generator: multiplier of the 64-bit linear congruential step.
MULTIPLIER = 2862933555777941757
LOW = 0xFFFFFFFF
#: Jumps tried before the row is refused; ln(shards) + 1 are needed on average.
MOST_JUMPS = 400
#: Rows a numbering cell aims at.
CELL_ROWS = 1 << 16


def _step(low: Column, high: Column) -> tuple[Column, Column]:
    """key * MULTIPLIER + 1 modulo 2**64 on 32-bit halves, none of whose products leaves 63 bits (ANSI-safe)."""
    m_low, m_high = F.lit(MULTIPLIER & LOW), F.lit(MULTIPLIER >> 32)
    upper = F.shiftright(low, 16) * m_low
    lower = low.bitwiseAND(0xFFFF) * m_low
    mixed = F.shiftleft(upper.bitwiseAND(0xFFFF), 16) + lower.bitwiseAND(LOW) + 1
    carried = F.shiftright(upper, 16) + F.shiftright(lower, 32) + F.shiftright(mixed, 32)
    crossed = (low * m_high).bitwiseAND(LOW) + high.bitwiseAND(0xFFFF) * m_low + F.shiftleft((F.shiftright(high, 16) * m_low).bitwiseAND(0xFFFF), 16)
    return mixed.bitwiseAND(LOW), (carried + crossed).bitwiseAND(LOW)


def jump_shards(key: Column, *counts: int) -> Column:
    """Array of the key's shard for each shard count.

    The candidate shards of a key do not depend on the count: the shard for n is the last
    candidate below n. So one walk up to the largest count answers all counts.
    """
    if not counts or min(counts) < 1:
        raise ValueError("a shard count must be at least 1")
    most = max(counts)
    key = F.coalesce(key.cast("long"), F.lit(0).cast("long"))
    long = lambda v: F.lit(v).cast("long")
    start = F.struct(
        key.bitwiseAND(LOW).alias("low"),
        F.shiftrightunsigned(key, 32).alias("high"),
        long(0).alias("next"),
        F.array(*[long(0) for _ in counts]).alias("found"),
    )

    def jump(s: Column, _: Column) -> Column:
        low, high = _step(s["low"], s["high"])
        stretch = F.lit(float(1 << 31)) / (F.shiftright(high, 1) + 1).cast("double")
        moved = F.struct(
            low.alias("low"),
            high.alias("high"),
            ((s["next"] + 1).cast("double") * stretch).cast("long").alias("next"),
            F.array(*[F.when(s["next"] < n, s["next"]).otherwise(s["found"][i]) for i, n in enumerate(counts)]).alias("found"),
        )
        return F.when(s["next"] >= most, s).otherwise(moved)

    walk = F.aggregate(F.sequence(F.lit(1), F.lit(min(most, MOST_JUMPS))), start, jump, lambda s: F.when((s["next"] >= most) | F.lit(most <= MOST_JUMPS), s["found"]).otherwise(F.raise_error(F.lit("too many jumps"))))
    return walk


def stable_key(column: Column, kind: str) -> Column:
    """The 64-bit key of a column: integers stand for themselves, all else is hashed."""
    return column.cast("long") if kind in ("tinyint", "smallint", "int", "bigint") else F.xxhash64(column)


def shard_rows(df: DataFrame, key: str, shards: int, *, name: str = "shard") -> DataFrame:
    """df with its shard by jump consistent hashing: a narrow expression, no shuffle. A null key counts as 0."""
    return df.withColumn(name, jump_shards(stable_key(F.col(key), dict(df.dtypes)[key]), shards)[0].cast("int"))


def shard_documents(docs: DataFrame, shards: int = 24) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every document.

    shard: by jump hashing of doc_id (null: as 0). grown_shard: the same with one more shard; it
    differs only where a row moves into the new shard. size: UTF-8 bytes + 8; null text: 8, crc of
    the empty text. slot: 0, 1, ... in each shard by (doc_id modulo a prime, doc_id, crc, size);
    repeated rows get slots of their own. An empty table gives an empty result. Other columns of
    docs are not read.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    both = jump_shards(F.col("doc_id"), shards, shards + 1)
    rows = staged(
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), (utf8_bytes(text) + 8).cast("long").alias("size"), F.crc32(F.encode(text, "utf-8")).alias("text_crc32"), both.alias("both")).select(
            "doc_id", "size", "text_crc32", F.col("both")[0].cast("int").alias("shard"), F.col("both")[1].cast("int").alias("grown_shard")
        ),
        "shards",
    )
    cells = prime_at_least(max(17, rows.count() // CELL_ROWS + 1))
    # rows that agree in all columns are counted first, so that a repeated row is one row below
    counted = rows.groupBy(*rows.columns).agg(F.count(F.lit(1)).alias("copies")).withColumn("cell", F.pmod(F.coalesce("doc_id", F.lit(0)), F.lit(cells)))
    counted = staged(counted, "shard-cells")
    placed = prefix_within(counted, ["shard"], "cell", ["doc_id", "text_crc32", "size"], "copies", "first")
    copies = F.explode(F.sequence(F.col("first"), F.col("first") + F.col("copies") - 1))
    return placed.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", copies.alias("slot"), "grown_shard")
