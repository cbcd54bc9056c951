"""BPE encoding and decoding by batched numpy merge rounds."""

from __future__ import annotations

import hashlib
import json
import unicodedata
from collections import defaultdict
from collections.abc import Iterator, Sequence
from itertools import islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from trusslab.llm.shared import shipped

#: Texts are worked on in pieces of about so many characters, so that memory doesn't follow the batch.
PIECE_CHARS = 2_000_000
#: Different words a worker keeps between batches.
MOST_WORDS = 200_000
NONE = np.iinfo(np.int64).max


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies: itself if visible, else the next from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(hidden)) for b in range(256)]


class Codec:
    """Encoder and decoder of one vocabulary file (the JSON format of the tokenizers library, byte-level BPE with word ends)."""

    def __init__(self, spec: str):
        self.spec = spec
        parsed = json.loads(spec)
        model = parsed["model"]
        vocab, end = model["vocab"], model["end_of_word_suffix"] or ""
        merges = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        made: dict[str, int] = {}
        for rank, (a, b) in enumerate(merges):
            if made.get(a, -1) >= rank or made.get(b, -1) >= rank:
                raise ValueError("a merge uses a symbol that a later merge makes; rounds would not equal single merges")
            made.setdefault(a + b, rank)
        left, right = (np.array([vocab[m[i]] for m in merges], np.int64) for i in (0, 1))
        keys = (left << 32) | right
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks = keys[order], order.astype(np.int64)
        self.results = np.array([vocab[a + b] for a, b in merges], np.int64)
        letters = byte_letters()
        self.inner = np.array([vocab[x] for x in letters], np.int64)
        self.last = np.array([vocab[x + end] for x in letters], np.int64)
        self.special = {x["content"]: x["id"] for x in parsed["added_tokens"]}
        self.names = np.array([None] * (1 + max([*vocab.values(), *self.special.values()])), object)
        for name, i in [*vocab.items(), *self.special.items()]:
            self.names[i] = name
        self.split = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.piece = regex.compile(parsed["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        self.agreed: set[str] = set(map(chr, range(128))) - set("\x1c\x1d\x1e\x1f")
        self.refused: set[str] = set()
        self._library = None
        self._forget()

    def _forget(self) -> None:
        self.seen: defaultdict[str, int] = defaultdict()
        self.seen.default_factory = self.seen.__len__
        self.ids, self.offsets = np.zeros(0, np.int32), np.zeros(1, np.int64)

    def library(self):
        if self._library is None:
            from tokenizers import Tokenizer

            self._library = Tokenizer.from_str(self.spec)
        return self._library

    def _alike(self, c: str) -> bool:
        """Whether the library reads a character as we do; Unicode tables of another year differ in a few thousand."""
        ours = self._own(f"a{c}b{c}{c}9{c}")
        return ours == self._theirs(f"a{c}b{c}{c}9{c}")

    def _own(self, text: str) -> list[str]:
        # lower() knows the final sigma, which a lower case by character does not
        return self.piece.findall(unicodedata.normalize("NFC", text).replace("Σ", "σ").lower())

    def _theirs(self, text: str) -> list[str]:
        text = self.library().normalizer.normalize_str(text)
        return [text[a:b] for _, (a, b) in self.library().pre_tokenizer.pre_tokenize_str(text)]

    def words(self, text: str) -> list[str]:
        """Words of a text without special tokens."""
        if not text.isascii() or not self.agreed.issuperset(text):
            for c in set(text) - self.agreed:
                if c not in self.refused:
                    (self.agreed if self._alike(c) else self.refused).add(c)
            if not self.refused.isdisjoint(text):
                return self._theirs(text)
        return self._own(text)

    def encode_words(self, words: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids and offsets of words, merged together.

        All symbols stand in one array. In each round the rank of every neighbouring pair is looked
        up in the sorted pair keys, the lowest rank of each word is taken, and all its pairs merge.
        Words in which no pair has a rank leave the array.
        """
        raw = [w.encode("utf-8") for w in words]
        lengths = np.array([len(x) for x in raw], np.int64)
        data = np.frombuffer(b"".join(raw), np.uint8)
        ends = np.cumsum(lengths)
        symbols = self.inner[data]
        symbols[ends[lengths > 0] - 1] = self.last[data[ends[lengths > 0] - 1]]
        owner = np.repeat(np.arange(len(words)), lengths)
        done: list[tuple[np.ndarray, np.ndarray]] = []
        while len(symbols):
            keys = (symbols[:-1] << 32) | symbols[1:]
            at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
            rank = np.where((self.keys[at] == keys) & (owner[:-1] == owner[1:]), self.ranks[at], NONE)
            rank = np.append(rank, NONE)
            starts = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
            lowest = np.minimum.reduceat(rank, starts)
            active = np.repeat(lowest < NONE, np.diff(np.append(starts, len(owner))))
            if not active.all():
                done.append((owner[~active], symbols[~active]))
                lowest = lowest[lowest < NONE]
                symbols, owner, rank = symbols[active], owner[active], rank[active]
                if not len(symbols):
                    break
                starts = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
            chosen = rank == np.repeat(lowest, np.diff(np.append(starts, len(owner))))
            # in a run of equal symbols pairs overlap: from the left, every other one merges
            first = chosen & ~np.append(False, chosen[:-1])
            place = np.arange(len(chosen))
            run = place - np.maximum.accumulate(np.where(first, place, 0))
            chosen &= run % 2 == 0
            symbols = np.where(chosen, self.results[np.where(chosen, rank, 0)], symbols)
            kept = ~np.append(False, chosen[:-1])
            symbols, owner = symbols[kept], owner[kept]
        if not done:
            return np.zeros(0, np.int32), np.zeros(len(words) + 1, np.int64)
        owners, ids = np.concatenate([x for x, _ in done]), np.concatenate([x for _, x in done])
        order = np.argsort(owners, kind="stable")
        counts = np.bincount(owners, minlength=len(words))
        return ids[order].astype(np.int32), np.append(0, np.cumsum(counts))

    def encode(self, texts: Sequence[str | None]) -> list[np.ndarray]:
        """Ids of each text; none for null and empty ones.

        Each different word is merged once; up to MOST_WORDS of them are kept for later batches.
        """
        if len(self.seen) > MOST_WORDS:
            self._forget()
        codes: list[int] = []
        bounds = [0]
        for text in texts:
            for part in self.split.split(text) if self.split and text and "<|" in text else (text or "",):
                if part in self.special:
                    codes.append(-1 - self.special[part])
                elif part:
                    codes.extend(map(self.seen.__getitem__, self.words(part)))
            bounds.append(len(codes))
        known = len(self.offsets) - 1
        ids, offsets = self.encode_words(list(islice(self.seen, known, None)))
        self.ids, self.offsets = np.append(self.ids, ids), np.append(self.offsets, offsets[1:] + len(self.ids))
        coded = np.array(codes, np.int64)
        special = coded < 0
        own = np.flatnonzero(special)
        ids = np.append(self.ids, (-1 - coded[own]).astype(np.int32))
        starts = np.append(self.offsets[:-1], np.arange(len(self.ids), len(ids)))
        sizes = np.append(np.diff(self.offsets), np.ones(len(own), np.int64))
        coded[own] = np.arange(len(self.seen), len(self.seen) + len(own))
        length = sizes[coded]
        ends = np.cumsum(length)
        flat = ids[np.repeat(starts[coded] - ends + length, length) + np.arange(ends[-1] if len(ends) else 0)]
        edges = np.append(0, ends)[bounds]
        return [flat[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)]

    def decode(self, ids: np.ndarray) -> str:
        """The text of ids as the library joins it when the file names no decoder: tokens between single spaces."""
        return " ".join(self.names[ids].tolist())


def read_vocabulary(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()


def default_path() -> str:
    from trusslab import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _pieces(texts: list[str | None]) -> Iterator[tuple[int, int]]:
    start, size = 0, 0
    for i, x in enumerate(texts):
        size += len(x or "")
        if size >= PIECE_CHARS:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


_CODECS: dict[int, Codec] = {}


def _codec(shared) -> Codec:
    """One codec a worker and vocabulary."""
    key = hash(shared.value)
    if key not in _CODECS:
        _CODECS[key] = Codec(shared.value)
    return _CODECS[key]


def _mapped(docs: DataFrame, path: str | None, text: str, column: str, kind: T.DataType, work) -> DataFrame:
    """docs with one more column; work(codec, values) gives an Arrow array for a list of values."""
    if column in docs.columns:
        raise ValueError(f"there is a column {column} already")
    shipped(docs.sparkSession)
    # a vocabulary file is of a fixed size of a few MB
    shared = docs.sparkSession.sparkContext.broadcast(read_vocabulary(path or default_path()))

    def run(batches):
        codec = _codec(shared)
        for batch in batches:
            table = pa.Table.from_batches([batch])
            values = table[text].to_pylist()
            for a, b in _pieces(values):
                part = table.slice(a, b - a)
                yield from part.append_column(column, work(codec, values[a:b])).combine_chunks().to_batches()

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(column, kind)]))


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    offsets = np.append(0, np.cumsum([len(x) for x in arrays])).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int32), *arrays])))


def encode(docs: DataFrame, path: str | None = None, text: str = "text", ids: str = "ids") -> DataFrame:
    """docs with the ids of each whole text. Null and empty texts: no ids. Other columns pass as they are; an existing column `ids` is refused."""
    return _mapped(docs, path, text, ids, T.ArrayType(T.IntegerType()), lambda codec, values: _lists(codec.encode(values)))


def decode(docs: DataFrame, path: str | None = None, ids: str = "ids", decoded: str = "decoded") -> DataFrame:
    """docs with the text of its ids. Null or no ids: empty text."""

    def run(batches):
        codec = _codec(shared)
        for batch in batches:
            table = pa.Table.from_batches([batch])
            texts = [codec.decode(np.array(x or [], np.int64)) for x in table[ids].to_pylist()]
            yield from table.append_column(decoded, pa.array(texts, pa.string())).to_batches()

    if decoded in docs.columns:
        raise ValueError(f"there is a column {decoded} already")
    shipped(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(read_vocabulary(path or default_path()))
    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(decoded, T.StringType())]))


def round_trips(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encode and decode in one pass, so that ids don't leave the worker."""
    kind = T.StructType([T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())])

    def work(codec: Codec, values: list[str | None]) -> pa.Array:
        found = codec.encode(values)
        return pa.StructArray.from_arrays(
            [
                pa.array([len(x) for x in found], pa.int64()),
                pa.array([hashlib.sha256(x.astype("<u4").tobytes()).hexdigest() for x in found], pa.string()),
                pa.array([hashlib.sha256(codec.decode(x).encode("utf-8")).hexdigest() for x in found], pa.string()),
            ],
            ["n_tokens", "ids_sha256", "decoded_sha256"],
        )

    read = _mapped(docs.select("doc_id", "text"), path, "text", "trip", kind, work)
    return read.select("doc_id", "trip.n_tokens", "trip.ids_sha256", "trip.decoded_sha256")
