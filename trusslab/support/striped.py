"""Support by stripes of vertices: no wedge and no credit is ever shuffled."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSelector, FileSystem
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trusslab.plans.planner import side_degrees
from trusslab.plans.staging import discard, fresh, shipped, staged, wrote

#: Ends of edges in a stripe of vertices; a block of two stripes has at most about as many edges, and a task holds three blocks.
ENDS = 2_000_000
#: Bytes of one bitmap and of one step's temporary arrays.
BITMAP, STEP = 1 << 25, 1 << 24
#: Bytes of a step that stay in a core's cache between operations.
CACHED = 1 << 18
#: Bits of a step whose places are listed.
LISTED = 1 << 21
#: Nanoseconds that a byte of a bitmap row and a looked-up neighbour cost, for the choice between them.
BYTE_NS, LOOK_NS = 0.6, 60


def _narrow(values: np.ndarray) -> tuple[int, int] | None:
    """The first value and the width of the range, if a table of the range is no larger than a few of the values."""
    if not len(values):
        return None
    low, high = int(values.min()), int(values.max())
    return (low, high - low + 1) if high - low < 4 * len(values) + 1024 else None


def _distinct(values: np.ndarray) -> np.ndarray:
    """The different values, ascending."""
    if (span := _narrow(values)) is None:
        return np.unique(values)
    seen = np.zeros(span[1], bool)
    seen[values - span[0]] = True
    return np.flatnonzero(seen) + span[0]


def _slots(values: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Positions in the sorted known values, -1 for others."""
    if not len(known):
        return np.full(len(values), -1)
    low, wide = int(known[0]), int(known[-1]) - int(known[0]) + 1
    if wide <= 4 * (len(known) + len(values)) + 1024:  # a table; its last place stands for values outside
        table = np.full(wide + 1, -1)
        table[known - low] = np.arange(len(known))
        return table[np.where((values >= low) & (values < low + wide), values - low, wide)]
    at = np.minimum(np.searchsorted(known, values), len(known) - 1)
    return np.where(known[at] == values, at, -1)


def _lists(rows: np.ndarray, columns: np.ndarray, known: np.ndarray, shared: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The entries in known rows and shared columns as slots, in order of row and column."""
    c = _slots(columns, shared)
    some = np.flatnonzero(c >= 0)
    r, c = _slots(rows[some], known), c[some]
    keys = (r * len(shared) + c)[r >= 0]
    keys.sort()
    return np.divmod(keys, len(shared))


def _bitmap(rows: np.ndarray, columns: np.ndarray, n: int, width: int) -> np.ndarray:
    """n rows of `width` bits, a multiple of 64, as words; entries are in order."""
    out = np.zeros(n * (width // 8), np.uint8)
    if len(rows):
        at = rows * (width // 8) + (columns >> 3)
        starts = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        out[at[starts]] = np.bitwise_or.reduceat(np.left_shift(1, columns & 7).astype(np.uint8), starts)
    return out.view(np.uint64).reshape(n, width // 64)


def _by_bits(i, j, a, b, n_a: int, n_b: int, width: int) -> np.ndarray:
    found = np.zeros(len(i), np.int64)
    wide = max(64, min(-(-width // 64) * 64, BITMAP * 8 // max(n_a, n_b) // 64 * 64))
    for low in range(0, width, wide):
        maps = [_bitmap(r[m], c[m] - low, n, wide) for r, c, n in ((*a, n_a), (*b, n_b)) for m in [(c >= low) & (c < low + wide)]]
        step = max(1, CACHED * 8 // wide)
        for s in range(0, len(i), step):
            found[s : s + step] += np.bitwise_count(maps[0][i[s : s + step]] & maps[1][j[s : s + step]]).sum(axis=1, dtype=np.int64)
    return found


def _listed_by_bits(i, j, a, b, n_a: int, n_b: int, width: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pair and shared column, a step at a time."""
    wide = max(64, min(-(-width // 64) * 64, BITMAP * 8 // max(n_a, n_b) // 64 * 64, LISTED))
    for low in range(0, width, wide):
        maps = [_bitmap(r[m], c[m] - low, n, wide) for r, c, n in ((*a, n_a), (*b, n_b)) for m in [(c >= low) & (c < low + wide)]]
        step = max(1, LISTED // wide)
        for s in range(0, len(i), step):
            both = (maps[0][i[s : s + step]] & maps[1][j[s : s + step]]).view(np.uint8).reshape(-1)
            some = np.flatnonzero(both)
            byte, bit = np.nonzero(np.unpackbits(both[some][:, None], axis=1, bitorder="little"))
            pair, at = np.divmod(some[byte], wide // 8)
            yield s + pair, low + at * 8 + bit


def _by_lists(i, j, a, b, n_a: int, n_b: int, width: int) -> np.ndarray:
    found = np.zeros(len(i), np.int64)
    for p, owner, _ in _looked_up(i, j, a, b, n_a, n_b, width):
        found[p] += np.bincount(owner, minlength=len(p))
    return found


def _listed_by_lists(i, j, a, b, n_a: int, n_b: int, width: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pair and shared column, a step at a time."""
    for p, owner, column in _looked_up(i, j, a, b, n_a, n_b, width):
        yield p[owner], column


def _looked_up(i, j, a, b, n_a: int, n_b: int, width: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Some pairs, which of them share a column, and the column: the shorter list of each pair is looked up in the longer."""
    at = [np.searchsorted(r, np.arange(n + 1)) for r, n in ((a[0], n_a), (b[0], n_b))]
    size_a, size_b = np.diff(at[0])[i], np.diff(at[1])[j]
    for here, size, first, mine, other, theirs in ((size_a <= size_b, size_a, at[0][i], a, b, j), (size_a > size_b, size_b, at[1][j], b, a, i)):
        pairs = np.flatnonzero(here & (size_a > 0) & (size_b > 0))
        n_other = (n_b, n_a)[other is a]
        flags = _bitmap(*other, n_other, -(-width // 64) * 64).view(np.uint8) if n_other * width <= BITMAP * 8 else None
        keys = other[0] * width + other[1] if flags is None else None
        ends = np.cumsum(size[pairs])
        low = 0
        while low < len(pairs):
            high = max(low + 1, int(np.searchsorted(ends, (ends[low - 1] if low else 0) + STEP // 16, "right")))
            p = pairs[low:high]
            n = size[p]
            owner = np.repeat(np.arange(len(p)), n)
            entry = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + first[p][owner]
            row, column = theirs[p][owner], mine[1][entry]
            if flags is None:
                hit = _slots(row * width + column, keys) >= 0
            else:
                hit = (flags.reshape(-1)[row * flags.shape[1] + (column >> 3)] >> (column & 7).astype(np.uint8)) & 1 == 1
            yield p, owner[hit], column[hit]
            low = high


def common(u: np.ndarray, v: np.ndarray, a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """For each pair (u, v), how many columns row u of a and row v of b share: a product of two sparse blocks under a mask."""
    out = np.zeros(len(u), np.int64)
    for live, listed, *given in _paired(u, v, a, b):
        out[live] = (_by_lists if listed else _by_bits)(*given)
    return out


def common_columns(u: np.ndarray, v: np.ndarray, a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], shared: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The same columns themselves, among the columns that a and b share: numbers of pairs and columns, a bounded step at a time."""
    for live, listed, *given in _paired(u, v, a, b, shared):
        for pair, column in (_listed_by_lists if listed else _listed_by_bits)(*given):
            yield live[pair], shared[column]


def _paired(u: np.ndarray, v: np.ndarray, a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], shared: np.ndarray | None = None) -> Iterator[tuple]:
    """Once, if a and b share columns: the pairs that may share some, whether lookups are cheaper than bitmaps, and what both need."""
    if shared is None:
        shared = _distinct(b[1])
        shared = shared if a is b else shared[_slots(shared, _distinct(a[1])) >= 0]
    if not len(shared) or not len(u):
        return
    us, vs = _distinct(u), _distinct(v)
    i, j = _slots(u, us), _slots(v, vs)
    a, b = _lists(*a, us, shared), _lists(*b, vs, shared)
    size_a, size_b = np.bincount(a[0], minlength=len(us))[i], np.bincount(b[0], minlength=len(vs))[j]
    live = np.flatnonzero((size_a > 0) & (size_b > 0))
    looks = int(np.minimum(size_a[live], size_b[live]).sum())
    yield live, len(live) * len(shared) / 8 * BYTE_NS >= looks * LOOK_NS, i[live], j[live], a, b, len(us), len(vs), len(shared)


def _stripe(vertex: Column, bounds: list[int], first: int = 0) -> Column:
    """The number of bounds at or before a vertex, as a balanced tree of comparisons."""
    if not bounds:
        return F.lit(first)
    half = len(bounds) // 2
    return F.when(vertex < bounds[half], _stripe(vertex, bounds[:half], first)).otherwise(_stripe(vertex, bounds[half + 1 :], first + half + 1))


def _bounds(degrees: DataFrame, ends: int) -> list[int]:
    """Bounds of stripes of about `ends` ends, from the degrees (vertex, up, down): quantiles of the vertices, each as often as it has
    eighths of the mean degree, so far fewer values than edges are sorted."""
    degree = F.col("up") + F.col("down")
    total, n, most = degrees.agg(F.sum(degree), F.count(F.lit(1)), F.max(degree)).first()
    p = max(1, -(-(total or 0) // ends))
    if p == 1:
        return []
    unit = max(total / n / 8, most / 1_000_000)
    every = degrees.select(F.explode(F.array_repeat("vertex", F.ceil(degree / unit).cast("int"))).alias("v"))
    cut = every.agg(F.percentile_approx("v", [i / p for i in range(1, p)], max(10_000, 20 * p))).first()[0]
    return sorted({int(x) for x in cut})


def _dealt(edges: DataFrame, ends: int, bounds: list[int] | None = None) -> tuple[str, Broadcast]:
    """The edges written by the stripes of their ends: the folder, and for the tasks the folder, the files of each block and the blocks.

    With bounds of the stripes, edges that already come by block are worked out once and written where they are, without a shuffle.
    Edges that `by_blocks` wrote are read where they are.
    """
    spark = edges.sparkSession
    shipped(spark)
    if "dealt_at" in edges.__dict__:
        return _found(edges, edges.dealt_at)
    e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    near = bounds is not None
    bounds = bounds if near else _bounds(edges.__dict__.get("degrees", side_degrees(e)), ends)
    path = fresh(spark, "blocks")
    dealt = e.select("src", "dst", _stripe(F.col("src"), bounds).alias("x"), _stripe(F.col("dst"), bounds).alias("y"))
    wrote((dealt if near else dealt.repartition("x", "y")).sortWithinPartitions("x", "y", "src", "dst"), path, "x", "y")
    return _found(edges, path)


def _found(edges: DataFrame, path: str) -> tuple[str, Broadcast]:
    """The blocks in a folder, as `_dealt` returns them."""
    system, root = FileSystem.from_uri(path)
    files: dict[tuple[int, int], list[str]] = {}
    for file in system.get_file_info(FileSelector(root, recursive=True)):
        if file.path.endswith(".parquet"):
            x, y = (int(s.split("=")[1]) for s in file.path.split("/")[-3:-1])
            files.setdefault((x, y), []).append(file.path)
    return path, edges.sparkSession.sparkContext.broadcast((path, files, sorted(files)))


def by_blocks(edges: DataFrame) -> DataFrame:
    """Edges that come by block, with the `bounds` of their stripes, written once without a shuffle: a staged table that kernels by
    stripes read as it is. What the edges were made of is deleted."""
    spark = edges.sparkSession
    path, _ = _dealt(edges, ENDS, edges.bounds)
    discard(edges)
    out = spark.read.schema("src long, dst long").parquet(path).select("src", "dst")
    out.staged_at = out.dealt_at = path
    return out


def staged_graph(edges: DataFrame, label: str) -> DataFrame:
    """A graph written once, by blocks where its edges come so."""
    return by_blocks(edges) if "bounds" in edges.__dict__ else staged(edges, label)


def _reader(held: Broadcast) -> Callable[[int, int], tuple[np.ndarray, np.ndarray]]:
    """Reads the edges (src, dst) of a block."""
    path, files, _ = held.value
    system, _ = FileSystem.from_uri(path)

    def read(x, y):
        tables = [pq.read_table(f, columns=["src", "dst"], filesystem=system, partitioning=None) for f in files[x, y]]
        both = pa.concat_tables(tables)
        return both["src"].to_numpy(), both["dst"].to_numpy()

    return read


def rows_between(read: Callable, files: dict, x: int, z: int) -> tuple[np.ndarray, np.ndarray] | None:
    """The edges between stripes x and z as (vertex of x, vertex of z); both directions of those within one stripe."""
    if (min(x, z), max(x, z)) not in files:
        return None
    u, v = read(min(x, z), max(x, z))
    if x == z:
        return np.concatenate([u, v]), np.concatenate([v, u])
    return (u, v) if x < z else (v, u)


def shared_neighbours(u: np.ndarray, v: np.ndarray, x: int, y: int, stripes: list[int], files: dict, read: Callable) -> np.ndarray:
    """For each pair of a vertex of stripe x and one of stripe y, how many neighbours they share: one product a stripe."""
    out = np.zeros(len(u), np.int64)
    for z in stripes if len(u) else ():
        if (min(x, z), max(x, z)) in files and (min(y, z), max(y, z)) in files:
            a = rows_between(read, files, x, z)
            out += common(u, v, a, a if x == y else rows_between(read, files, y, z))
    return out


def _by_block(edges: DataFrame, path: str, held: Broadcast, work: Callable, shape: list[str]) -> DataFrame:
    n = len(held.value[2])
    out = edges.sparkSession.range(0, n, 1, max(1, min(n, 20_000))).mapInArrow(work, ", ".join(f"{c} long" for c in shape))
    if "dealt_at" not in edges.__dict__:  # else the blocks are the graph, which is read again
        out.scratch_at = path
    return out


def support_striped(edges: DataFrame, ends: int = ENDS, parts: bool = False) -> DataFrame:
    """(src, dst, support), or (src, dst, low, mid, high) with parts, of every edge.

    Vertices are cut by id into p stripes of about `ends` edge ends, edges are written once by the stripes of their ends, and a
    task counts the edges of one block: for every stripe, the columns that the rows of its edges share there, by bitmaps or by
    lookups, whichever is cheaper; parts take up to three products where stripes coincide, else one is enough. An edge's support comes from its own task alone. Disk: the edges twice, while they are dealt.
    Reads: p times the edges at most; blocks without edges cost nothing. The folder of the blocks is the result's `scratch_at`.
    """
    path, held = _dealt(edges, ends)
    shape = ["src", "dst", *(["low", "mid", "high"] if parts else ["support"])]

    def work(batches):
        _, files, names = held.value
        stripes, read = sorted({s for pair in names for s in pair}), _reader(held)
        for batch in batches:
            for k in batch.column("id").to_pylist():
                x, y = names[k]
                u, v = read(x, y)
                if not parts:
                    support = shared_neighbours(u, v, x, y, stripes, files, read)
                    for s, t in pairwise([*range(0, len(u), 100_000), len(u)]):
                        yield pa.RecordBatch.from_arrays([pa.array(c[s:t]) for c in (u, v, support)], shape)
                    continue
                got = {n: np.zeros(len(u), np.int64) for n in ("low", "mid", "high")}
                for z in stripes:
                    if z <= x and (z, x) in files and (z, y) in files:
                        got["low"] += common(u, v, read(z, x)[::-1], read(z, y)[::-1])
                    if x <= z <= y and (x, z) in files and (z, y) in files:
                        got["mid"] += common(u, v, read(x, z), read(z, y)[::-1])
                    if z >= y and (x, z) in files and (y, z) in files:
                        got["high"] += common(u, v, read(x, z), read(y, z))
                columns = [u, v, *got.values()]
                for s, t in pairwise([*range(0, len(u), 100_000), len(u)]):
                    yield pa.RecordBatch.from_arrays([pa.array(c[s:t]) for c in columns], shape)

    return _by_block(edges, path, held, work, shape)


def support_messages(edges: DataFrame, ends: int = ENDS) -> DataFrame:
    """(src, dst, support): every vertex sends its whole list of neighbours to its neighbours, which intersect it with their own.

    Neighbours in one block of edges get it as one message: the block's task reads the lists of the two stripes that its edges
    join. So a list travels once a block, not once an edge, and no message is shuffled or written. Disk as in support_striped.
    """
    path, held = _dealt(edges, ends)
    shape = ["src", "dst", "support"]

    def work(batches):
        _, files, names = held.value
        read = _reader(held)

        def lists(x):
            found = [read(*pair)[::-1] for pair in names if pair[1] == x] + [read(*pair) for pair in names if pair[0] == x]
            return tuple(np.concatenate(c) for c in zip(*found, strict=True))

        for batch in batches:
            for k in batch.column("id").to_pylist():
                x, y = names[k]
                u, v = read(x, y)
                sent = lists(x)
                support = common(u, v, sent, sent if x == y else lists(y))
                for s, t in pairwise([*range(0, len(u), 100_000), len(u)]):
                    yield pa.RecordBatch.from_arrays([pa.array(c[s:t]) for c in (u, v, support)], shape)

    return _by_block(edges, path, held, work, shape)


def triangles_striped(edges: DataFrame, ends: int = ENDS, bounds: list[int] | None = None) -> DataFrame:
    """(a < b < c) of every triangle: a task lists those over the edges (a, b) of one block, so neither wedges nor triangles are
    shuffled or written. Bounds as in `_dealt`: then the edges are on disk once, else as in support_striped."""
    path, held = _dealt(edges, ends, bounds)

    def work(batches):
        _, files, names = held.value
        stripes, read = sorted({s for pair in names for s in pair}), _reader(held)
        for batch in batches:
            for k in batch.column("id").to_pylist():
                x, y = names[k]
                u, v = read(x, y)
                for z in (z for z in stripes if z >= y and (x, z) in files and (y, z) in files):
                    a, b = read(x, z), read(y, z)
                    for pair, c in common_columns(u, v, a, b, np.intersect1d(a[1], b[1])):
                        for s, t in pairwise([*range(0, len(pair), 100_000), len(pair)]):
                            yield pa.RecordBatch.from_arrays([pa.array(col) for col in (u[pair[s:t]], v[pair[s:t]], c[s:t])], ["a", "b", "c"])

    return _by_block(edges, path, held, work, ["a", "b", "c"])
