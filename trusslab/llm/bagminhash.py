"""Near-duplicate classes by BagMinHash signatures, banding, and exact multiset overlap."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trusslab.llm.shared import shipped, staged
from trusslab.llm.words import Words, mixed, pieces, windows
from trusslab.search.groups import components

SHINGLE, SIMILARITY = 5, 0.8
#: 20 bands of 3: a pair of similarity 0.8 shares no band with probability 1e-6.
BANDS, ROWS = 20, 3
STEP = np.uint64(0x9E3779B97F4A7C15)
#: Texts and shingles of a block: one task verifies two blocks of a cluster against each other.
BLOCK, BLOCK_SHINGLES = 8192, 4_000_000
#: Rows of a tile; elements in more than DENSE texts are columns of a dense product, COLUMNS at a time.
TILE, DENSE, COLUMNS = 1024, 32, 512


def multisets(texts: pa.Array, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Different shingles of each text in ascending order, how often each occurs, and the bounds of the texts."""
    words = Words(texts)
    found, bounds = windows(words.hashes(), words.first, k, short=True)
    owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    order = np.lexsort((found, owner))
    found, owner = found[order], owner[order]
    new = np.append(True, (found[1:] != found[:-1]) | (owner[1:] != owner[:-1]))[: len(found)]
    at = np.flatnonzero(new)
    counts = np.diff(np.append(at, len(found)))
    return found[at], counts, np.append(0, np.cumsum(np.bincount(owner[at], minlength=len(bounds) - 1)))


def signatures(elements: np.ndarray, weights: np.ndarray, bounds: np.ndarray, m: int) -> np.ndarray:
    """BagMinHash signatures (one row of m 64-bit numbers a set; zeros for an empty set) of sets with whole-number weights.

    A weight is cut into unit levels, and each (element, level) has a Poisson process of rate 1 of points
    (time, component); a component's value is the earliest point of any level up to the weight. Levels are taken by
    dyadic ranges (0,1], (1,2], (2,4], (4,8], ...: one process with the summed rate for each, whose points are led down
    to one level by hash bits, so that a weight w costs log w processes. The processes depend on element and range
    alone. Points come in order of time and a process ends at its first point after the latest minimum of its set, so
    a set of n elements costs about n + m log m points.
    """
    n = len(bounds) - 1
    owner = np.repeat(np.arange(n), np.diff(bounds))
    top = np.ceil(np.log2(np.maximum(weights, 1))).astype(np.int64) if len(weights) else np.zeros(0, np.int64)
    ranges = top + 1
    index = np.repeat(np.arange(len(elements)), ranges)
    level = np.arange(len(index)) - np.repeat(np.cumsum(ranges) - ranges, ranges)
    seed = mixed(elements[index] + level.astype(np.uint64) * np.uint64(0xA24BAED4963EE407))
    low = np.where(level == 0, 0, 1 << np.maximum(level - 1, 0))
    width = np.where(level == 0, 1, low)
    weight, owner = weights[index], owner[index]
    time = np.zeros(len(index))
    best = np.full(n * m, np.inf)
    value = np.zeros(n * m, np.uint64)
    latest = np.full(n, np.inf)
    turn = 0
    while len(seed):
        turn = (turn + int(STEP)) & 0xFFFFFFFFFFFFFFFF
        point = mixed(seed + np.uint64(turn))
        time = time - np.log((point >> np.uint64(11)).astype(float) * 2.0**-53 + 2.0**-54) / width
        going = time <= latest[owner]
        seed, owner, weight, low, width, time, point = (x[going] for x in (seed, owner, weight, low, width, time, point))
        lead = mixed(point + np.uint64(1))
        inside = low + (lead >> np.uint64(32)).astype(np.int64) % width < weight
        slot = owner[inside] * m + ((lead[inside] & np.uint64(0xFFFFFFFF)) % np.uint64(m)).astype(np.int64)
        when, what = time[inside], point[inside]
        np.minimum.at(best, slot, when)
        won = best[slot] == when
        value[slot[won]] = what[won]
        latest = best.reshape(n, m).max(1) if n else latest
    return value.reshape(n, m)


def weighted_jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Sum of lesser counts over sum of greater counts; two empty multisets are alike."""
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    shared = np.minimum(a[1][i], b[1][j]).sum()
    whole = a[1].sum() + b[1].sum() - shared
    return float(shared / whole) if whole else 1.0


def _read(docs: DataFrame) -> DataFrame:
    """doc_id, vertex, text. The vertex is the doc_id, or a hash of the text of a document without one."""
    text = F.coalesce("text", F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("doc_id").cast("long"), F.xxhash64(text)).alias("vertex"), text.alias("text"))


def _signed(docs: DataFrame, k: int) -> DataFrame:
    """A staged row a document: doc_id, vertex (its number in graphs of links), copy (hash of its whole text), shingles (how many), keys (one a band; none without words)."""
    kind = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("vertex", T.LongType()), T.StructField("copy", T.BinaryType()), T.StructField("shingles", T.LongType()), T.StructField("keys", T.ArrayType(T.LongType()))])

    def run(batches):
        for batch in batches:
            texts = batch.column("text")
            for a, b in pieces(texts):
                part = texts.slice(a, b - a)
                found, counts, bounds = multisets(part, k)
                signs = signatures(found, counts, bounds, BANDS * ROWS).reshape(len(part), BANDS, ROWS)
                keys = np.tile(np.arange(BANDS, dtype=np.uint64), (len(part), 1))
                for r in range(ROWS):
                    keys = mixed(keys * STEP + signs[:, :, r])
                held = np.diff(bounds) > 0
                offsets = np.append(0, np.cumsum(np.where(held, BANDS, 0))).astype(np.int32)
                sums = np.append(0, np.cumsum(counts))
                copies = [hashlib.blake2b(x or b"", digest_size=16).digest() for x in part.cast(pa.binary()).to_pylist()]
                yield pa.RecordBatch.from_arrays([*[batch.column(n).slice(a, b - a) for n in ("doc_id", "vertex")], pa.array(copies, pa.binary()), pa.array(sums[bounds[1:]] - sums[bounds[:-1]], pa.int64()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys[held].reshape(-1).view(np.int64)))], kind.names)

    return staged(_read(docs).mapInArrow(run, kind), "bags")


class Overlaps:
    """How many elements texts share, a tile of rows against all at a time.

    Frequent elements go through dense products, rare ones through the lists of their texts.
    """

    def __init__(self, elements: np.ndarray, owner: np.ndarray, n: int):
        self.n = n
        _, element, seen = np.unique(elements, return_inverse=True, return_counts=True)
        common = seen[element] > DENSE
        names = np.flatnonzero(seen > DENSE)
        column = np.full(len(seen), -1, np.int32)
        column[names] = np.arange(len(names), dtype=np.int32)
        at, rows = column[element[common]], owner[common]
        order = np.argsort(at, kind="stable")
        self.at, self.rows, self.columns = at[order], rows[order], len(names)
        rare = ~common & (seen[element] > 1)
        order = np.lexsort((owner[rare], element[rare]))
        self.element, self.owner = element[rare][order].astype(np.int32), owner[rare][order]

    def tile(self, low: int, high: int) -> np.ndarray:
        out = np.zeros((high - low, self.n), np.float32)
        for start in range(0, self.columns, COLUMNS):
            i, j = np.searchsorted(self.at, [start, start + COLUMNS])
            dense = np.zeros((self.n, min(COLUMNS, self.columns - start)), np.float32)
            dense[self.rows[i:j], self.at[i:j] - start] = 1
            out += dense[low:high] @ dense.T
        for step in range(1, DENSE):
            same = np.flatnonzero(self.element[step:] == self.element[:-step])
            if not len(same):
                break
            for a, b in ((self.owner[same], self.owner[same + step]), (self.owner[same + step], self.owner[same])):
                mine = (a >= low) & (a < high)
                np.add.at(out, (a[mine] - low, b[mine]), 1)
        return out


def linked(texts: pa.Array, left: np.ndarray, right: np.ndarray, k: int, similarity: float) -> np.ndarray:
    """For each text the number of the first one that it is linked to, directly or over others, by left-right pairs of enough weighted Jaccard similarity.

    The n-th occurrence of a shingle is an element of its own, so set overlaps are multiset overlaps.
    """
    n = len(texts)
    parts, sizes = [], np.zeros(n, np.float32)
    for a, b in pieces(texts):
        found, counts, bounds = multisets(texts.slice(a, b - a), k)
        owner = np.repeat(np.arange(a, b, dtype=np.int32), np.diff(bounds))
        nth = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
        parts.append((mixed(np.repeat(found, counts) + nth.astype(np.uint64) * STEP), np.repeat(owner, counts)))
        sizes[a:b] = np.bincount(owner - a, weights=counts, minlength=b - a)
    overlaps = Overlaps(np.concatenate([x for x, _ in parts]), np.concatenate([x for _, x in parts]), n)
    del parts
    first = np.arange(n)
    for low in range(0, n, TILE):
        high = min(low + TILE, n)
        shared = overlaps.tile(low, high)
        whole = sizes[low:high, None] + sizes[None, :] - shared
        link = shared >= (similarity - 1e-6) * whole
        link &= (left[low:high, None] & right[None, :]) | (right[low:high, None] & left[None, :])
        link[np.arange(high - low), np.arange(low, high)] = True
        for i in np.flatnonzero(link.sum(1) > 1):
            held = np.unique(first[link[i]])
            if len(held) > 1:
                first[np.isin(first, held)] = held[0]
    return first


def _links(docs: DataFrame, k: int, similarity: float) -> DataFrame:
    """docs: cluster, p, q, block, doc_id, text. Links (src, dst) enough to connect what is similar, of each pair of blocks."""

    def work(table: pa.Table) -> pa.Table:
        table = table.take(pa.array(np.argsort(table["doc_id"].to_numpy(), kind="stable")))
        block, p, q = (table[c].to_numpy() for c in ("block", "p", "q"))
        texts = pa.concat_arrays(table["text"].chunks) if table["text"].num_chunks else pa.array([], pa.string())
        first = linked(texts, block == p, block == q, k, similarity)
        ids = table["doc_id"].to_numpy()
        moved = np.flatnonzero(first != np.arange(len(first)))
        return pa.table([pa.array(ids[first[moved]]), pa.array(ids[moved])], names=["src", "dst"])

    return docs.groupBy("cluster", "p", "q").applyInArrow(work, "src long, dst long")


def near_classes(docs: DataFrame, k: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, class_id, copies_of of every document.

    class_id: the least doc_id of the documents connected by links, a link being a weighted Jaccard similarity of k-word
    shingle multisets of at least `similarity`; copies_of: the least doc_id with the same text. Equal texts are
    classes of copies first, so only one text of each goes further. Texts that share bands, directly or over others,
    form a cluster; a cluster is cut into blocks of a bounded number of texts and shingles, and each pair of blocks is verified in full, so
    no candidate is left out and no pair of texts is ever a row. A text of fewer than k words is one shingle;
    texts without words are alike only if equal; null texts count as empty. Every row of docs gives a row. Texts of
    one doc_id are of one class. Documents without a doc_id join classes by their text, and have class null where no member has a
    doc_id. Empty table: empty result.
    """
    shipped(docs.sparkSession)
    signed = _signed(docs, k)
    firsts = staged(signed.groupBy("copy").agg(F.min("vertex").alias("first"), F.min("doc_id").alias("copies_of"), F.max("shingles").alias("shingles"), F.first("keys").alias("keys")), "bag-firsts")
    entries = firsts.select(F.col("first").alias("doc"), F.explode("keys").alias("key"))
    heads = entries.groupBy("key").agg(F.min("doc").alias("head"), F.max("doc").alias("tail")).filter("head < tail").select("key", "head")
    clusters = staged(components(entries.join(heads, "key").filter("doc <> head").select(F.col("head").alias("src"), F.col("doc").alias("dst"))), "bag-clusters")
    held = clusters.join(firsts.select(F.col("first").alias("vertex"), "shingles"), "vertex")
    sizes = held.groupBy("group").agg(F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK), F.ceil(F.sum("shingles") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    block = F.pmod(F.xxhash64("doc_id"), F.col("blocks")).cast("int")
    dealt = clusters.withColumnRenamed("vertex", "doc_id").join(sizes, "group").withColumn("block", block).withColumn("x", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select(F.col("group").alias("cluster"), F.least("block", "x").alias("p"), F.greatest("block", "x").alias("q"), "block", "doc_id")
    texts = _read(docs).select(F.col("vertex").alias("doc_id"), "text")
    links = staged(_links(dealt.join(texts, "doc_id"), k, similarity), "bag-links")
    classes = components(links)
    grouped = firsts.join(classes.select(F.col("vertex").alias("first"), "group"), "first", "left").select("copy", "copies_of", F.coalesce("group", "first").alias("group"))
    roots = grouped.join(grouped.groupBy("group").agg(F.min("copies_of").alias("class_id")), "group").select("copy", "class_id", "copies_of")
    return signed.select("doc_id", "copy").join(roots, "copy").select("doc_id", "class_id", "copies_of")


def one_of_each(docs: DataFrame, k: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """The document with the least doc_id of each class, with the columns of docs; repeated rows of it stay once, and documents without a doc_id stay."""
    kept = staged(near_classes(docs, k, similarity).filter("doc_id = class_id").select(F.col("doc_id").alias("__tl_id")), "bag-kept")
    met = docs.join(kept, F.col("doc_id").cast("long") == F.col("__tl_id"), "left_semi").dropDuplicates(["doc_id", "text"])
    return met.unionByName(docs.filter("doc_id is null"))
