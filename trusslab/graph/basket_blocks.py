"""Edges of shared baskets by blocks of members: no pair of members is ever shuffled or written."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations_with_replacement, product
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSelector, FileSystem
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.plans.staging import discard, fresh, shipped, staged, wrote
from trusslab.support.striped import BITMAP, BYTE_NS, LOOK_NS, STEP, _bitmap, _stripe

#: Rows in a stripe of members; a task holds two stripes of each graph.
ROWS = 500_000
#: Pairs in baskets that a block of edges stands for, which bounds its edges.
PAIRS = 2_000_000


class Side:
    """One graph in a block: the rows (member u, basket) of one stripe by u, and the members v of the other stripe by basket."""

    def __init__(self, mine: pa.Table, other: pa.Table, us: np.ndarray, vs: np.ndarray):
        keys = pa.chunked_array([*mine["k"].chunks, *other["k"].chunks], pa.string()).combine_chunks().dictionary_encode().indices.to_numpy()
        a, b = keys[: mine.num_rows], keys[mine.num_rows :]
        shared = np.intersect1d(a, b)
        at = np.full(len(keys) + 1, -1)
        at[shared] = np.arange(len(shared))
        a, b = at[a], at[b]
        u, v = np.searchsorted(us, mine["m"].to_numpy()), np.searchsorted(vs, other["m"].to_numpy())
        n = max(1, len(shared))
        self.u, self.basket = np.divmod(np.unique(u[a >= 0] * n + a[a >= 0]), n)
        self.of, self.v = np.divmod(np.unique(b[b >= 0] * len(vs) + v[b >= 0]), max(1, len(vs)))
        self.first = np.searchsorted(self.of, np.arange(len(shared) + 1))
        self.baskets = len(shared)

    def pairs(self, n: int) -> np.ndarray:
        return np.bincount(self.u, weights=np.diff(self.first)[self.basket], minlength=n)

    def rows(self, users: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """The rows of some members, which are numbered anew, by member."""
        place = np.full(n, -1)
        place[users] = np.arange(len(users))
        u = place[self.u]
        return u[u >= 0], self.basket[u >= 0]

    def codes(self, users: np.ndarray, n: int, width: int, least: int = 1) -> np.ndarray:
        """place of u * width + v of every edge of some members that share `least` baskets, ascending."""
        u, basket = self.rows(users, n)
        size = np.diff(self.first)[basket]
        entry = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size) + np.repeat(self.first[basket], size)
        every = np.repeat(u, size) * width + self.v[entry]
        if least == 1:
            return np.unique(every)
        every.sort()  # a code comes once a basket, so it has `least` baskets if it is the same so many places on
        last = every[least - 1 :]
        here = last == every[: len(last)]
        return last[here & np.append(last[1:] != last[:-1], True)[: len(last)]]

    def bits(self, users: np.ndarray, n: int, low: int, wide: int) -> np.ndarray:
        """A row of bits for each of some members: the v from `low` on that they meet."""
        u, basket = self.rows(users, n)
        some = (self.v >= low) & (self.v < low + wide)
        maps = _bitmap(self.of[some], self.v[some] - low, self.baskets, wide)
        out, step = np.zeros((len(users), wide // 64), np.uint64), max(1, STEP * 8 // wide)
        for s in range(0, len(u), step):
            here = u[s : s + step]
            starts = np.flatnonzero(np.append(True, here[1:] != here[:-1]))
            out[here[starts]] |= np.bitwise_or.reduceat(maps[basket[s : s + step]], starts, axis=0)
        return out


def _chunks(users: np.ndarray, weight: np.ndarray, most: float) -> Iterator[np.ndarray]:
    ends, low = np.cumsum(weight[users]), 0
    while low < len(users):
        high = max(low + 1, int(np.searchsorted(ends, (ends[low - 1] if low else 0) + most, "right")))
        yield users[low:high]
        low = high


def met(sides: list[Side], us: np.ndarray, vs: np.ndarray, least: int = 1) -> Iterator[tuple[np.ndarray, int, list[np.ndarray]]]:
    """(members u, first v, what each graph holds of them), every pair of a block in one piece. A graph holds rows of bits (two
    dimensions) or ascending codes, place of u * number of v + v (one dimension), whichever is cheaper for these members. Of members
    that share more than one basket at least there are only codes, as bits do not count; a member meets no more pairs than rows."""
    n, width = len(us), len(vs)
    pairs, rows = sum(s.pairs(n) for s in sides), sum(np.bincount(s.u, minlength=n) for s in sides)
    by_bits = ((rows * width / 8 * BYTE_NS < pairs * LOOK_NS) | (pairs > STEP // 4)) & (least == 1)
    for users in _chunks(np.flatnonzero(~by_bits & (pairs > 0)), pairs, STEP // 4):
        yield users, 0, [s.codes(users, n, width, least) for s in sides]
    many = np.flatnonzero(by_bits & (pairs > 0))
    if len(many):
        wide = max(64, min(-(-width // 64) * 64, BITMAP * 8 // max(1, *(s.baskets for s in sides)) // 64 * 64))
        for low in range(0, width, wide):
            for users in _chunks(many, np.ones(n), max(1, BITMAP * 8 // wide)):
                yield users, low, [s.bits(users, n, low, wide) for s in sides]


def _without_self(held: np.ndarray, users: np.ndarray, low: int, width: int) -> np.ndarray:
    """In a block of a stripe with itself, u and v have the same numbers; pairs of a member with itself go."""
    if held.ndim == 1:
        return held[held % width != users[held // width]]
    at = users - low
    mine = np.flatnonzero((at >= 0) & (at < held.shape[1] * 64))
    held[mine, at[mine] >> 6] &= ~np.left_shift(np.uint64(1), (at[mine] & 63).astype(np.uint64))
    return held


def over_blocks(graphs: list[DataFrame], use: Callable, shape: str, both_ways: bool, rows: int = ROWS, least: int = 1, pairs: int | None = None) -> DataFrame:
    """use(users, low, held, us, vs, same) -> columns of the result, over all pieces of `met` of all blocks of graphs (k string, m long).

    Members are cut by id into p stripes of about `rows` rows, rows are written once by stripe, and a task reads the two stripes of
    its block from the shared folder: p times the rows are read, and only the rows themselves are shuffled. both_ways: blocks
    (x, y) and (y, x) both come; else only x <= y. least: baskets that an edge shares. pairs: more stripes are cut where a block
    would stand for more pairs of rows in baskets than this. Pairs of a member with itself never come; a block of a stripe
    with itself (same) holds each other pair twice.
    """
    spark = graphs[0].sparkSession
    shipped(spark)
    every = None
    for i, df in enumerate(graphs):
        one = df.select(F.lit(i).alias("g"), "k", F.col("m").cast("long").alias("m")).filter("k is not null and m is not null")
        every = one if every is None else every.unionByName(one)
    if pairs:
        size = every.groupBy("g", "k").agg(F.count(F.lit(1)).alias("n")).agg(F.sum("n"), F.sum(F.expr("n * (n - 1) div 2"))).first()
        p = max(1, -(-(size[0] or 0) // rows), ceil(sqrt(2 * (size[1] or 0) / pairs)))
    else:
        p = max(1, -(-every.count() // rows))
    bounds = []
    if p > 1:
        bounds = sorted({int(x) for x in every.agg(F.percentile_approx("m", [i / p for i in range(1, p)], max(10_000, 20 * p))).first()[0]})
    path = fresh(spark, "baskets")
    dealt = every.withColumn("x", _stripe(F.col("m"), bounds))
    wrote(dealt.repartition("g", "x").sortWithinPartitions("g", "x", "k"), path, "g", "x")
    system, root = FileSystem.from_uri(path)
    files: dict[tuple[int, int], list[str]] = {}
    for file in system.get_file_info(FileSelector(root, recursive=True)):
        if file.path.endswith(".parquet"):
            g, x = (int(s.split("=")[1]) for s in file.path.split("/")[-3:-1])
            files.setdefault((g, x), []).append(file.path)
    stripes = sorted({x for _, x in files})
    names = list(product(stripes, stripes) if both_ways else combinations_with_replacement(stripes, 2))
    held, n_graphs, kinds = spark.sparkContext.broadcast((path, files, names)), len(graphs), [c.split()[0] for c in shape.split(", ")]

    def work(batches):
        path, files, names = held.value
        system, _ = FileSystem.from_uri(path)
        empty = pa.table({"k": pa.array([], pa.string()), "m": pa.array([], pa.int64())})

        def read(x):
            return [pa.concat_tables([empty, *(pq.read_table(f, columns=["k", "m"], filesystem=system, partitioning=None).cast(empty.schema) for f in files.get((g, x), []))]) for g in range(n_graphs)]

        for batch in batches:
            for i in batch.column("id").to_pylist():
                x, y = names[i]
                mine = read(x)
                other = mine if x == y else read(y)
                us, vs = (np.unique(np.concatenate([t["m"].to_numpy() for t in side])) for side in (mine, other))
                sides = [Side(a, b, us, vs) for a, b in zip(mine, other, strict=True)]
                for users, low, found in met(sides, us, vs, least):
                    if x == y:
                        found = [_without_self(f, users, low, len(vs)) for f in found]
                    columns = use(users, low, found, us, vs, x == y)
                    for s in range(0, len(columns[0]), 100_000):
                        yield pa.RecordBatch.from_arrays([pa.array(c[s : s + 100_000]) for c in columns], kinds)

    out = spark.range(0, len(names), 1, max(1, min(len(names), 20_000))).mapInArrow(work, shape)
    out.scratch_at, out.bounds = path, bounds
    return out


def basket_degrees(rows: DataFrame, size: int = ROWS) -> DataFrame:
    """(vertex, degree) of the graph of rows (k, m), without its edges: how many others each member shares a basket with."""

    def use(users, low, held, us, vs, same):
        (h,) = held
        n = np.bitwise_count(h).sum(axis=1, dtype=np.int64) if h.ndim == 2 else np.bincount(h // len(vs), minlength=len(users))
        return us[users], n.astype(np.int64)

    found = over_blocks([rows], use, "vertex long, n long", True, size)
    return found.groupBy("vertex").agg(F.sum("n").alias("degree")).filter("degree > 0")


def basket_edges(rows: DataFrame, size: int = ROWS, least: int = 1, pairs: int = PAIRS) -> DataFrame:
    """(src < dst), unique: the edges of the graph of rows (k, m), between members that share `least` different baskets."""

    def use(users, low, held, us, vs, same):
        (h,) = held
        if h.ndim == 2:
            u, v = np.nonzero(np.unpackbits(h.view(np.uint8), axis=1, bitorder="little"))
        else:
            u, v = np.divmod(h, len(vs))
        src, dst = us[users[u]], vs[v + low]
        return (src[src < dst], dst[src < dst])

    numbered = _numbered(rows)
    found = over_blocks([numbered], use, "src long, dst long", False, size, least, pairs)
    discard(numbered)
    return found


def _numbered(rows: DataFrame) -> DataFrame:
    """Rows (k, m) written once, with a number for each basket in place of its name, without the baskets of one row, which have no
    pairs. A basket is an array for a moment: its edges are quadratic in its size, so one that were too large could not be listed."""
    baskets = rows.select("k", F.col("m").cast("long").alias("m")).filter("k is not null and m is not null").groupBy("k").agg(F.collect_list("m").alias("ms")).filter(F.size("ms") > 1)
    numbers = baskets.select(F.monotonically_increasing_id().cast("string").alias("k"), "ms")
    return staged(numbers.select("k", F.explode("ms").alias("m")), "numbered")  # not in one step: a row would get a number


def basket_set_sizes(a: DataFrame, b: DataFrame, size: int = ROWS) -> DataFrame:
    """One row (a, b, both): edges of two graphs of rows (k, m) over the same members, and of their intersection."""

    def use(users, low, held, us, vs, same):
        one, two = held
        if one.ndim == 2:
            sizes = [int(np.bitwise_count(x).sum(dtype=np.int64)) for x in (one, two, one & two)]
        else:
            sizes = [len(one), len(two), len(np.intersect1d(one, two, assume_unique=True))]
        return tuple(np.array([n * (1 if same else 2)], np.int64) for n in sizes)  # twice, as a block with itself holds pairs twice

    found = over_blocks([a, b], use, "a long, b long, both long", False, size)
    return found.agg(*[F.coalesce(F.expr(f"sum({c}) div 2"), F.lit(0).cast("long")).alias(c) for c in ("a", "b", "both")])
