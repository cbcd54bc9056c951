"""Peel rounds over blocks of edges: a round's tasks read and write blocks, so no edge, wedge or credit is shuffled after the edges are dealt."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSystem
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession

from trusslab.plans.staging import discard, fresh
from trusslab.support.striped import ENDS, _dealt, _slots, common, rows_between, shared_neighbours

Block = tuple[int, int]
#: A round that removed more than one edge in so many is followed by a count of all edges near: to find the lost triangles would cost as much.
OFTEN = 8
#: How a task found the supports of its block.
REPORT = "x long, y long, kept string, gone string, n_in long, n_gone long, support long"


def _read(system: FileSystem, files: list[str], columns: list[str]) -> list[np.ndarray]:
    both = pa.concat_tables([pq.read_table(f, columns=columns, filesystem=system, partitioning=None) for f in files])
    return [both[c].to_numpy() for c in columns]


def _write(system: FileSystem, path: str, columns: dict[str, np.ndarray]) -> str:
    """A file under a name of its own, which counts only if its task reports it: a task that runs twice does no harm."""
    pq.write_table(pa.table(columns), path, filesystem=system, use_dictionary=False, column_encoding={c: "DELTA_BINARY_PACKED" for c in columns})
    return path


class Lists:
    """The lists of neighbours that one task reads from a state of the graph."""

    def __init__(self, system: FileSystem, files: dict[Block, list[str]]):
        self.system, self.files = system, files
        self.stripes = sorted({s for pair in files for s in pair})

    def edges(self, x: int, y: int) -> list[np.ndarray]:
        return _read(self.system, self.files[x, y], ["src", "dst"])

    def rows(self, x: int, z: int):
        return rows_between(self.edges, self.files, x, z)

    def vertices(self, x: int) -> np.ndarray:
        """The vertices of stripe x."""
        ends = [self.edges(*pair)[pair[1] == x] if pair[0] != pair[1] else np.concatenate(self.edges(*pair)) for pair in self.files if x in pair]
        return np.unique(np.concatenate(ends)) if ends else np.zeros(0, np.int64)

    def all_rows(self, x: int) -> tuple[np.ndarray, np.ndarray]:
        found = [self.rows(x, z) for z in self.stripes]
        return tuple(np.concatenate(c) for c in zip(*(f for f in found if f is not None), strict=True))


def by_products(u: np.ndarray, v: np.ndarray, x: int, y: int, now: Lists) -> np.ndarray:
    """Supports as in striped.support_striped."""
    return shared_neighbours(u, v, x, y, now.stripes, now.files, now.edges)


def by_messages(u: np.ndarray, v: np.ndarray, x: int, y: int, now: Lists) -> np.ndarray:
    """Supports as in striped.support_messages: whole lists of neighbours are sent, and met."""
    sent = now.all_rows(x)
    return common(u, v, sent, sent if x == y else now.all_rows(y))


def _lost(u: np.ndarray, v: np.ndarray, x: int, y: int, before: Lists, gone: Lists) -> np.ndarray:
    """For each edge, its triangles before the round that hold a removed edge: those that lose one end's edge or the other's, less those that lose both."""
    out = np.zeros(len(u), np.int64)
    for z in before.stripes if len(u) else ():
        a, b = gone.rows(x, z), gone.rows(y, z)
        if a is not None and (other := before.rows(y, z)) is not None:
            out += common(u, v, a, other)
        if b is not None and (other := before.rows(x, z)) is not None:
            out += common(u, v, other, b)
        if a is not None and b is not None:
            out -= common(u, v, a, b)
    return out


def _round(spark: SparkSession, held: Broadcast, n: int, k: int, count: Callable, few: bool, take_off: bool) -> list:
    """A task a block: supports of its edges, weak edges apart, both written. An edge none of whose ends lost an edge in the round
    before has the support it had; if few edges went, so has one that lost no triangle. A block of only such edges stays as it is."""

    def work(batches):
        path, blocks, before, gone, first = held.value
        system, root = FileSystem.from_uri(path)
        names = sorted(blocks)
        for batch in batches:
            for i in batch.column("id").to_pylist():
                x, y = names[i]
                now = Lists(system, blocks)
                if first:
                    u, v = now.edges(x, y)
                    support = count(u, v, x, y, now)
                else:
                    u, v, support = _read(system, blocks[x, y], ["src", "dst", "support"])
                    went = Lists(system, gone)
                    near = np.flatnonzero((_slots(u, went.vertices(x)) >= 0) | (_slots(v, went.vertices(y)) >= 0))
                    support = support.copy()
                    if few:
                        lost = _lost(u[near], v[near], x, y, Lists(system, before), went)
                        near, lost = near[lost > 0], lost[lost > 0]
                    if len(near):
                        support[near] = support[near] - lost if few and take_off else count(u[near], v[near], x, y, now)
                weak = support < k - 2
                files = [blocks[x, y][0] if not first and not weak.any() and not len(near) else "", ""]
                for j, some in enumerate((~weak, weak)):
                    if not files[j] and some.any():
                        files[j] = _write(system, f"{root}/{x}-{y}-{uuid.uuid4().hex}.parquet", {"src": u[some], "dst": v[some]} | ({} if j else {"support": support[some]}))
                yield pa.RecordBatch.from_arrays([pa.array([c]) for c in (x, y, *files, len(u), int(weak.sum()), int(support.sum()))], [c.split()[0] for c in REPORT.split(", ")])

    return spark.range(0, n, 1, max(1, min(n, 20_000))).mapInArrow(work, REPORT).collect()  # a row a block, no edges


def peel_by_blocks(edges: DataFrame, k: int, rounds, max_rounds: int, count: Callable = by_products, frontier: bool = False) -> DataFrame:
    """(src, dst, support) of the k-truss; edges are unique src < dst.

    Edges are dealt once by the stripes of their ends. A round sees the graph it began with; it counts every edge in the first round
    and, later, those that lost a triangle, or all those next to a removed edge if the round before removed more than one edge in
    OFTEN. frontier: in the former case it takes the lost triangles off and counts nothing. The driver holds the names of the blocks' files. Disk: the edges of two rounds.
    """
    spark = edges.sparkSession
    began = time.time()
    dealt, held = _dealt(edges, ENDS)
    blocks, path = held.value[1], fresh(spark, "peel")
    system, root = FileSystem.from_uri(path)
    system.create_dir(root)
    before, gone, mine, first, few = {}, {}, set(), True, False
    for _ in range(max_rounds):
        state = spark.sparkContext.broadcast((path, blocks, before, gone, first))
        found = _round(spark, state, len(blocks), k, count, few, frontier)
        state.unpersist()
        n_in, n_gone = sum(r["n_in"] for r in found), sum(r["n_gone"] for r in found)
        rounds.add(n_in, n_gone, sum(r["support"] for r in found), began)
        began = time.time()
        before, blocks, gone = blocks, {(r["x"], r["y"]): [r["kept"]] for r in found if r["kept"]}, {(r["x"], r["y"]): [r["gone"]] for r in found if r["gone"]}
        used = {f for group in (before, blocks, gone) for files in group.values() for f in files}
        for file in mine - used:
            system.delete_file(file)
        mine = {f for group in ((blocks, gone) if first else (before, blocks, gone)) for files in group.values() for f in files}
        if n_gone and not blocks:
            rounds.add(0, 0, 0, began)
        if not n_gone or not blocks:
            break
        few, first = n_gone * OFTEN <= n_in, False
    else:
        raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
    for file in mine - {f for files in blocks.values() for f in files}:
        system.delete_file(file)
    if "degrees" in edges.__dict__:
        discard(edges.degrees)
    if "dealt_at" not in edges.__dict__:
        system.delete_dir(FileSystem.from_uri(dealt)[1])
    files = [f"{path}/{f.rpartition('/')[2]}" for (f,) in blocks.values()]
    schema = "src long, dst long, support long"
    out = spark.read.schema(schema).parquet(*files) if files else spark.createDataFrame([], schema)
    out.staged_at = path
    return out
