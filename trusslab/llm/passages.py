"""Repeated passages by a log-structured index of window fingerprints."""

from __future__ import annotations

import gc
import hashlib
import uuid
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trusslab.llm.shared import shipped, staged
from trusslab.plans.staging import discard
from trusslab.llm.words import BASES, Words, packed, pieces, unpacked, windows

WINDOW = 13
#: A window's fingerprint is the least hash of its k-word parts, so two equal windows have equal fingerprints, and
#: neighbouring windows mostly share one: about one in five is new.
PART = 5
#: Neighbouring doc_ids that are worked on together: 2**CHUNK_BITS.
CHUNK_BITS = 8
CHUNK = 1 << CHUNK_BITS
#: Runs of one level that are compacted into one of the next.
FANOUT = 4
#: Batches that the registered query appends one after the other.
BATCHES = 2
LONG, TEXT, BLOB = T.LongType(), T.StringType(), T.BinaryType()


def fingerprints(words: Words, window: int = WINDOW, part: int = PART) -> tuple[np.ndarray, np.ndarray]:
    """The fingerprint of each window of each text, and the bounds of the texts in them."""
    parts, bounds = windows(words.hashes(), words.first, part, short=False)
    width = window - part + 1
    counts = np.maximum(np.diff(words.first) - window + 1, 0)
    first = np.append(0, np.cumsum(counts))
    owner = np.repeat(np.arange(len(counts)), counts)
    at = np.arange(first[-1]) - first[owner] + bounds[:-1][owner]
    least, span = parts, 1
    while span * 2 <= width:
        least = np.minimum(least[:-span], least[span:])
        span *= 2
    if not len(at):
        return np.zeros(0, np.uint64), first
    return np.minimum(least[at], least[at + width - span]), first


#: Chunk of the documents without a doc_id.
NOWHERE = -(1 << 60)


def _chunk(doc_id: Column) -> Column:
    """Number of the chunk; documents without a doc_id have one of their own."""
    return F.coalesce(F.shiftright(doc_id, CHUNK_BITS), F.lit(NOWHERE)).cast("long")


def _freed(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of finished jobs, which otherwise stay until the driver collects its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


class WindowIndex:
    """Sorted immutable runs of window fingerprints of past documents.

    A run is a table (h, doc) bucketed and sorted by fingerprint h, with the least and the greatest doc_id of each chunk
    that has it. A new batch becomes a run and is merge-joined with each run, itself included, without a shuffle. Runs of a level
    are compacted when there are FANOUT of them. A fingerprint in a third of all documents is one row a chunk and task.
    """

    def __init__(self, spark: SparkSession, fanout: int = FANOUT):
        shipped(spark)
        self.spark, self.fanout = spark, fanout
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[list[str]] = []

    def _save(self, rows: DataFrame) -> str:
        name = f"window_run_{uuid.uuid4().hex}"
        rows.repartition(self.buckets, "h").write.bucketBy(self.buckets, "h").sortBy("h").saveAsTable(name)
        _freed(self.spark)
        return name

    def runs(self) -> list[str]:
        return [name for level in self.levels for name in level]

    def add(self, batch: DataFrame, window: int = WINDOW) -> list[DataFrame]:
        """Append a batch (doc_id, text). Rows (chunk, h) of both sides that share a fingerprint between two documents."""
        name = self._save(_marked(batch, window))
        new = self.spark.table(name)
        own = new.groupBy("h").agg(F.min("doc").alias("least"), F.max("doc").alias("most"))
        row = lambda df: df.select(_chunk(F.col("doc")).alias("chunk"), "h")
        shared = [row(new.join(own.filter("least < most").select("h"), "h"))]
        for past in map(self.spark.table, self.runs()):
            shared += [row(past.join(own.select("h"), "h")), row(new.join(past.groupBy("h").agg(F.count(F.lit(1)).alias("n")).select("h"), "h"))]
        found = [staged(x, "shared-windows") for x in shared]
        self._put(name, 0)
        return found

    def _put(self, name: str, level: int) -> None:
        while len(self.levels) <= level:
            self.levels.append([])
        self.levels[level].append(name)
        if len(self.levels[level]) >= self.fanout:
            old, self.levels[level] = self.levels[level], []
            merged = reduce(DataFrame.unionByName, map(self.spark.table, old))
            self._put(self._save(merged.groupBy("h", _chunk(F.col("doc")).alias("chunk")).agg(F.array_distinct(F.array(F.min("doc"), F.max("doc"))).alias("docs")).select("h", F.explode("docs").alias("doc"))), level + 1)
            for x in old:
                self.spark.sql(f"DROP TABLE {x}")

    def drop(self) -> None:
        for name in self.runs():
            self.spark.sql(f"DROP TABLE {name}")
        self.levels = []


def _marked(batch: DataFrame, window: int) -> DataFrame:
    """(h, doc): the different fingerprints of each chunk's documents that come together, with their least and greatest doc_id."""
    schema = T.StructType([T.StructField(x, LONG) for x in ("h", "doc")])

    def run(batches):
        for batch in batches:
            texts, docs = batch.column("text"), batch.column("doc_id").to_numpy()
            for a, b in pieces(texts):
                marks, first = fingerprints(Words(texts.slice(a, b - a)), window)
                if not len(marks):
                    continue
                ids = np.repeat(docs[a:b], np.diff(first))
                fresh = np.append(True, (marks[1:] != marks[:-1]) | (ids[1:] != ids[:-1]))[: len(marks)]
                marks, ids = marks[fresh], ids[fresh]
                order = np.lexsort((ids, ids // CHUNK, marks))
                marks, ids = marks[order], ids[order]
                chunk = ids // CHUNK
                at = np.flatnonzero(np.append(True, (marks[1:] != marks[:-1]) | (chunk[1:] != chunk[:-1]))[: len(marks)])
                last = np.append(at[1:], len(marks)) - 1
                more = ids[last] > ids[at]
                marks = marks.view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.append(marks[at], marks[at][more])), pa.array(np.append(ids[at], ids[last][more]))], schema.names)

    return batch.filter("doc_id is not null").select("doc_id", "text").mapInArrow(run, schema)


def _digest(words: list[bytes]) -> str:
    return hashlib.sha256(b" ".join(words)).hexdigest()


def _pieces_of(words: Words, i: int, kept: np.ndarray | None = None) -> list[bytes]:
    """The words of text i, or those that are kept."""
    a, b = words.first[i], words.first[i + 1]
    starts, ends = words.starts[a:b], words.ends[a:b]
    if kept is not None:
        starts, ends = starts[kept], ends[kept]
    low, high = words.offsets[i], words.offsets[i + 1]
    data = words.data[low:high].tobytes()
    return [data[x:y] for x, y in zip((starts - low).tolist(), (ends - low).tolist(), strict=True)]


#: kind 0: a document without candidates; 1: those with candidates of a chunk, packed; 2: windows of a chunk in a bucket.
ROWS = T.StructType([T.StructField("kind", T.IntegerType()), *[T.StructField(n, LONG) for n in ("chunk", "seq", "doc_id", "n_words")], T.StructField("kept_sha256", TEXT), T.StructField("packed", BLOB), T.StructField("bucket", LONG), T.StructField("hashes", BLOB), T.StructField("least", BLOB)])


def _ranges(at: np.ndarray) -> bytes:
    """Ascending numbers as starts and lengths of their runs."""
    cuts = np.flatnonzero(np.append(True, np.diff(at) != 1))
    return np.column_stack([at[cuts], np.diff(np.append(cuts, len(at)))]).astype("<i4").tobytes()


def _unranged(packed: bytes) -> np.ndarray:
    starts, sizes = np.frombuffer(packed, "<i4").reshape(-1, 2).T.astype(np.int64)
    ends = np.cumsum(sizes)
    return np.repeat(starts - ends + sizes, sizes) + np.arange(ends[-1])


def _unique(first: np.ndarray, second: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Different (first, second) in ascending order, their least doc, and the number of each row's."""
    order = np.lexsort((docs, second, first))
    f, s = first[order], second[order]
    new = np.append(True, (f[1:] != f[:-1]) | (s[1:] != s[:-1]))[: len(f)]
    at = np.flatnonzero(new)
    code = np.zeros(len(f), np.int64)
    code[order] = np.cumsum(new) - 1
    return f[at], s[at], docs[order][at], code


def _bundled(docs: DataFrame) -> DataFrame:
    """(chunk, packed): the documents of a chunk that come together, compressed before they are shuffled."""

    def run(batches):
        for batch in batches:
            ids = batch.column("doc_id")
            chunk = np.where(ids.is_valid().to_numpy(zero_copy_only=False), ids.fill_null(0).to_numpy() // CHUNK, NOWHERE)
            order = np.argsort(chunk, kind="stable")
            cuts = np.flatnonzero(np.append(True, np.diff(chunk[order]) != 0)[: len(order)])
            table = pa.Table.from_batches([batch]).take(pa.array(order))
            blobs = [packed(table.slice(a, b - a)) for a, b in zip(cuts, np.append(cuts[1:], len(order)), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(chunk[order][cuts]), pa.array(blobs, pa.binary())], ["chunk", "packed"])

    return docs.select("doc_id", "text").mapInArrow(run, "chunk long, packed binary")


def _candidates(shift: int, window: int):
    """For cogrouped applyInArrow: the documents of a chunk and the shared fingerprints of that chunk.

    Gives ROWS. Of a document with candidate windows are kept: where they start, and the number of each among the chunk's
    different windows. Windows come with the least doc_id of the chunk that has them.
    """

    def work(docs: pa.Table, shared: pa.Table) -> pa.Table:
        rows: list[tuple] = []
        if docs.num_rows:
            chunk = docs["chunk"][0].as_py()
            docs = pa.concat_tables(unpacked(x) for x in docs["packed"].to_pylist())
            docs = docs.take(pa.array(np.argsort(docs["doc_id"].combine_chunks().fill_null(0).to_numpy(), kind="stable")))
            ids, texts = docs["doc_id"].combine_chunks().fill_null(0).to_numpy(), pa.concat_arrays(docs["text"].chunks)
            names = docs["doc_id"].to_pylist()
            wanted = np.unique(shared["h"].to_numpy()).view(np.uint64)
            held: list[tuple[int, np.ndarray]] = []
            firsts, seconds, owners = [], [], []
            for a, b in pieces(texts):
                part = texts.slice(a, b - a)
                words = Words(part)
                marks, first = fingerprints(words, window)
                place = np.minimum(np.searchsorted(np.sort(wanted), marks), max(len(wanted) - 1, 0))
                hit = np.sort(wanted)[place] == marks if len(wanted) else np.zeros(len(marks), bool)
                if hit.any():
                    where = np.flatnonzero(hit)
                    one = windows(words.hashes(), words.first, window, short=False)[0]
                    two = windows(words.hashes(BASES[1]), words.first, window, short=False)[0]
                    firsts.append(one[where])
                    seconds.append(two[where])
                for i in range(b - a):
                    mine = np.flatnonzero(hit[first[i] : first[i + 1]])
                    n = int(words.first[i + 1] - words.first[i])
                    if len(mine):
                        held.append((a + i, n, mine))
                        owners.append(np.full(len(mine), ids[a + i]))
                    else:
                        rows.append((0, chunk, a + i, names[a + i], n, _digest(_pieces_of(words, i)), None, None, None, None))
            if held:
                f, s, least, code = _unique(np.concatenate(firsts), np.concatenate(seconds), np.concatenate(owners))
                edges = np.cumsum([0, *(len(x) for _, _, x in held)])
                kept = {
                    "doc_id": pa.array([names[seq] for seq, _, _ in held], pa.int64()),
                    "n_words": pa.array([n for _, n, _ in held], pa.int64()),
                    "text": texts.take(pa.array([seq for seq, _, _ in held])),
                    "at": pa.array([_ranges(x) for _, _, x in held], pa.binary()),
                    "code": pa.array([code[x:y].astype("<i4").tobytes() for x, y in zip(edges[:-1], edges[1:], strict=True)], pa.binary()),
                }
                rows.append((1, chunk, 0, None, None, None, packed(pa.table(kept)), None, None, None))
                bucket = (f >> np.uint64(shift)).astype(np.int64) if shift < 64 else np.zeros(len(f), np.int64)
                cuts = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
                short, offset = (s >> np.uint64(32)).astype("<u4"), (least - chunk * CHUNK).astype(np.uint8)
                for x, y in zip(cuts, np.append(cuts[1:], len(f)), strict=True):
                    rows.append((2, chunk, int(x), None, None, None, None, int(bucket[x]), f[x:y].tobytes() + short[x:y].tobytes(), offset[x:y].tobytes()))
        columns = list(zip(*rows, strict=True)) if rows else [[]] * len(ROWS)
        kinds = {T.IntegerType(): pa.int32(), LONG: pa.int64(), TEXT: pa.string(), BLOB: pa.binary()}
        return pa.table([pa.array(c, kinds[f.dataType]) for c, f in zip(columns, ROWS, strict=True)], names=ROWS.names)

    return work


def _judge(rows: pa.Table) -> pa.Table:
    """Of one bucket: for each chunk's windows whether a chunk with smaller doc_ids has the same, a bit each."""
    least = [c * CHUNK + np.frombuffer(x, np.uint8).astype(np.int64) for c, x in zip(rows["chunk"].to_pylist(), rows["least"].to_pylist(), strict=True)]
    firsts, seconds = [], []
    for x in rows["hashes"].to_pylist():
        firsts.append(np.frombuffer(x, "<u8", len(x) // 12))
        seconds.append(np.frombuffer(x, "<u4", len(x) // 12, len(x) // 12 * 8))
    docs = np.concatenate(least)
    _, _, first, code = _unique(np.concatenate(firsts), np.concatenate(seconds), docs)
    earlier = first[code] < docs
    edges = np.cumsum([0, *map(len, least)])
    bits = [np.packbits(earlier[a:b]).tobytes() for a, b in zip(edges[:-1], edges[1:], strict=True)]
    return pa.table([rows["chunk"], rows["seq"], pa.array([len(x) for x in least], pa.int64()), pa.array(bits, pa.binary()), rows["least"]], names=["chunk", "seq", "n", "bits", "least"])


def _removed(window: int):
    """For cogrouped applyInArrow: the chunk's documents with candidates, and the verdicts on its windows."""

    def work(docs: pa.Table, verdicts: pa.Table) -> pa.Table:
        out: list[tuple] = []
        if docs.num_rows:
            order = np.argsort(verdicts["seq"].to_numpy(), kind="stable")
            told = verdicts.take(pa.array(order))
            bits = [np.unpackbits(np.frombuffer(b, np.uint8), count=n).astype(bool) for b, n in zip(told["bits"].to_pylist(), told["n"].to_pylist(), strict=True)]
            earlier, least = np.concatenate(bits), np.concatenate([c * CHUNK + np.frombuffer(x, np.uint8).astype(np.int64) for c, x in zip(told["chunk"].to_pylist(), told["least"].to_pylist(), strict=True)])
            docs = unpacked(docs["packed"][0].as_py())
            for doc, n, text, at, code in zip(*(docs[c].to_pylist() for c in ("doc_id", "n_words", "text", "at", "code")), strict=True):
                at, code = _unranged(at), np.frombuffer(code, "<i4")
                gone = at[earlier[code] | (least[code] < doc)]
                change = np.bincount(gone, minlength=n + 1) - np.bincount(gone + window, minlength=n + 1)[: n + 1]
                kept = np.cumsum(change)[:n] == 0
                words = Words(pa.array([text]))
                out.append((doc, n, int(n - kept.sum()), _digest(_pieces_of(words, 0, kept))))
        columns = list(zip(*out, strict=True)) if out else [[]] * 4
        return pa.table([pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.int64(), pa.int64(), pa.string()), strict=True)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return work


def batches_of(docs: DataFrame, count: int) -> list[DataFrame]:
    """docs by ranges of doc_id of equal width, in ascending order."""
    low, high = docs.agg(F.min("doc_id"), F.max("doc_id")).first()
    if low is None:
        return [docs]
    edges = [low + (high - low + 1) * i // count for i in range(count + 1)]
    return [docs.filter(F.col("doc_id").between(a, b - 1)) for a, b in zip(edges[:-1], edges[1:], strict=True) if a < b]


def without_repeats(docs: DataFrame, window: int = WINDOW, batches: int = BATCHES) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every document after removing words of repeated passages.

    A word goes if a window of `window` consecutive words that covers it also starts in a document with a smaller
    doc_id. Batches of ascending doc_ids are appended to an index; the merge-joins tell which chunks share which fingerprints;
    only windows with a shared fingerprint are then compared, by 96 bits of two hashes of all their words, in buckets of hashes.
    Null texts have no words; texts shorter than a window keep theirs; so do documents without a doc_id, which have no place
    in the order. Rows of one doc_id don't count as repeats of each other. Empty table: empty result.
    """
    spark = docs.sparkSession
    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    index = WindowIndex(spark)
    shared = [x for batch in batches_of(read, batches) for x in index.add(batch, window)]
    hits = reduce(DataFrame.unionByName, shared)
    index.drop()
    _freed(spark)
    bits = max(4, (read.count() // 512).bit_length())
    found = staged(_bundled(read).groupBy("chunk").cogroup(hits.groupBy("chunk")).applyInArrow(_candidates(64 - bits, window), ROWS), "passages")
    for x in shared:
        discard(x)
    _freed(spark)
    verdict = T.StructType([T.StructField("chunk", LONG), T.StructField("seq", LONG), T.StructField("n", LONG), T.StructField("bits", BLOB), T.StructField("least", BLOB)])
    judged = staged(found.filter("kind = 2").select("chunk", "seq", "bucket", "hashes", "least").groupBy("bucket").applyInArrow(_judge, verdict), "verdicts")
    _freed(spark)
    result = T.StructType([T.StructField("doc_id", LONG), T.StructField("n_words", LONG), T.StructField("n_removed", LONG), T.StructField("kept_sha256", TEXT)])
    cut = found.filter("kind = 1").select("chunk", "packed").groupBy("chunk").cogroup(judged.groupBy("chunk")).applyInArrow(_removed(window), result)
    return found.filter("kind = 0").select("doc_id", "n_words", F.lit(0).cast("long").alias("n_removed"), "kept_sha256").unionByName(cut)
