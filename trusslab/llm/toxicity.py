"""Toxicity by a classifier chain of sparse linear models trained with out-of-fold predictions."""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trusslab.llm.shared import shipped

TOKEN = re.compile(r"\w+|[^\w\s]+")
#: Labelled rows that a model is fitted on at most, chosen by a hash of doc_id: the bound of the driver's work.
SAMPLE_ROWS = 5000
#: A word is a feature if so many rows of the sample have it.
LEAST_ROWS = 5
STEMS = (3, 4, 5, 6, 7)
MOST_WORDS = 200_000
#: Lists of words that are taken apart at a time on the driver.
PART_ROWS = 400
PENALTY, ROUNDS, FOLDS = 1e-4, 400, 3
#: Features that a model keeps at most, by their chi-squared statistic in its own training rows.
SCREENED = 1500
THRESHOLD = 0.5
#: Categories in the order of the chain, as expressions over the columns of labels.
CATEGORIES = (("poor", "quality = 0"), ("toxic", "toxic = 1"), ("toxic_poor", "toxic = 1 AND quality = 0"))


def tokens(text: str | None) -> set[str]:
    return set(TOKEN.findall((text or "").lower()))


def features(word: str) -> list[str]:
    """A word and its beginnings, which stand for the inflected and joined forms of a stem."""
    return [word, *(f"{word[:k]}-" for k in STEMS if k < len(word))]


def feature_rows(words: pa.ListArray, least: int) -> tuple[list[str], Rows]:
    """Names and rows of the features that at least `least` lists of words have. Some hundred lists are taken apart at a time."""
    number: dict[str, int] = {}
    parts, lengths = [], []
    for low in range(0, len(words), PART_ROWS):
        part = words.slice(low, PART_ROWS)
        coded = part.flatten().dictionary_encode()
        owner = np.repeat(np.arange(len(part)), np.diff(part.offsets.to_numpy()))
        made = [[number.setdefault(f, len(number)) for f in features(w)] for w in coded.dictionary.to_pylist()]
        sizes = np.array([len(x) for x in made], np.int64)
        flat = np.array([f for x in made for f in x], np.int64)
        codes = coded.indices.to_numpy().astype(np.int64)
        each = sizes[codes]
        ends = np.cumsum(each)
        found = flat[np.repeat((np.cumsum(sizes) - sizes)[codes] - ends + each, each) + np.arange(each.sum())]
        row, feature = np.divmod(np.unique(np.repeat(owner, each) * max(1, len(number)) + found), max(1, len(number)))
        parts.append(feature.astype(np.int32))
        lengths.append(np.bincount(row, minlength=len(part)))
    seen = np.zeros(len(number), np.int64)
    for x in parts:
        seen += np.bincount(x, minlength=len(number))
    kept = seen >= least
    order = (np.cumsum(kept) - 1).astype(np.int32)
    held = [kept[x] for x in parts]
    owners = [np.repeat(np.arange(len(n)), n)[h] for n, h in zip(lengths, held, strict=True)]
    counts = np.concatenate([np.zeros(0, np.int64), *[np.bincount(o, minlength=len(n)) for o, n in zip(owners, lengths, strict=True)]])
    found = np.concatenate([np.zeros(0, np.int32), *[order[x[h]] for x, h in zip(parts, held, strict=True)]])
    return [f for f, k in zip(number, kept, strict=True) if k], Rows(found, np.append(0, np.cumsum(counts)).astype(np.int64), np.zeros((len(words), 0)))


@dataclass
class Rows:
    """Sparse binary features of some texts: word numbers of row i stand from starts[i] on; dense: columns besides."""

    words: np.ndarray
    starts: np.ndarray
    dense: np.ndarray

    def __len__(self) -> int:
        return len(self.starts) - 1

    def take(self, rows: np.ndarray) -> Rows:
        parts = [self.words[self.starts[i] : self.starts[i + 1]] for i in rows]
        return Rows(np.concatenate([np.zeros(0, np.int32), *parts]), np.append(0, np.cumsum([len(x) for x in parts])).astype(np.int64), self.dense[rows])

    def scores(self, weights: np.ndarray, dense: np.ndarray, bias: float) -> np.ndarray:
        summed = np.append(0.0, np.cumsum(weights[self.words]))
        return summed[self.starts[1:]] - summed[self.starts[:-1]] + self.dense @ dense + bias


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -35, 35)))


def screen(rows: Rows, labels: np.ndarray, n_words: int, most: int = SCREENED) -> np.ndarray:
    """Numbers of the features that tell the classes apart best."""
    n, positive = len(rows), labels.sum()
    seen = np.bincount(rows.words, minlength=n_words).astype(float)
    hit = np.bincount(rows.words[np.repeat(labels > 0, np.diff(rows.starts))], minlength=n_words)
    expected = seen * positive / n
    spread = expected * (1 - positive / n) * (1 - seen / n)
    return np.sort(np.argsort(-((hit - expected) ** 2) / np.maximum(spread, 1e-9), kind="stable")[:most])


def fit_linear(rows: Rows, labels: np.ndarray, n_words: int) -> tuple[np.ndarray, np.ndarray, float]:
    """A screened and then L1-penalised logistic regression. One class only: no weights, and the bias of that class."""
    rate = labels.mean() if len(rows) else 0.0
    if rate in (0.0, 1.0):
        return np.zeros(n_words), np.zeros(rows.dense.shape[1]), 35.0 if rate else -35.0
    chosen = screen(rows, labels, n_words)
    place = np.full(n_words, -1, np.int32)
    place[chosen] = np.arange(len(chosen), dtype=np.int32)
    moved = place[rows.words]
    kept = moved >= 0
    starts = np.append(0, np.cumsum(kept))[rows.starts]
    weights = np.zeros(n_words)
    weights[chosen], dense, bias = descend(Rows(moved[kept], starts, rows.dense), labels, len(chosen))
    return weights, dense, bias


def descend(rows: Rows, labels: np.ndarray, n_words: int, penalty: float = PENALTY, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray, float]:
    """Weights by accelerated proximal gradient steps on the logistic loss with an L1 penalty on word weights."""
    n, d = len(rows), rows.dense.shape[1]
    rate = labels.mean()
    owner = np.repeat(np.arange(n), np.diff(rows.starts))
    # words are scaled by their number of rows, so that one step size serves rare and common ones
    count = np.maximum(np.bincount(rows.words, minlength=n_words), 1)
    scale = 1 / np.sqrt(count / n)
    w = np.zeros(n_words + d + 1)
    w[-1] = np.log(rate / (1 - rate))
    ahead, momentum = w.copy(), 1.0
    # Lipschitz bound by power steps on the scaled matrix
    v = np.ones(n)
    for _ in range(8):
        g = np.bincount(rows.words, weights=v[owner], minlength=n_words) * scale
        u = Rows(rows.words, rows.starts, rows.dense).scores(g * scale, rows.dense.T @ v, v.sum())
        top = np.linalg.norm(u)
        v = u / top
    step = 1 / (0.25 * top / n * 1.1)
    shrink = penalty * step / 1.0
    for _ in range(rounds):
        error = (_sigmoid(rows.scores(ahead[:n_words] * scale, ahead[n_words:-1], ahead[-1])) - labels) / n
        grad = np.concatenate([np.bincount(rows.words, weights=error[owner], minlength=n_words) * scale, rows.dense.T @ error, [error.sum()]])
        new = ahead - step * grad
        new[:n_words] = np.sign(new[:n_words]) * np.maximum(np.abs(new[:n_words]) - shrink * scale, 0)
        following = (1 + np.sqrt(1 + 4 * momentum**2)) / 2
        ahead = new + (momentum - 1) / following * (new - w)
        w, momentum = new, following
    return w[:n_words] * scale, w[n_words:-1], float(w[-1])


@dataclass
class Chain:
    """One linear model a category, in order; each sees the probabilities of those before it."""

    names: tuple[str, ...]
    weights: dict[str, np.ndarray]
    dense: list[np.ndarray]
    biases: np.ndarray

    def probabilities(self, texts: Sequence[str | None]) -> np.ndarray:
        """A row a text. Features of words met before are remembered, for up to MOST_WORDS words."""
        found = np.tile(self.biases, (len(texts), 1))
        known: dict[str, tuple[str, ...]] = {}
        for i, text in enumerate(texts):
            if len(known) > MOST_WORDS:
                known = {}
            words = tokens(text)
            for word in (w for w in words if w not in known):
                known[word] = tuple(f for f in features(word) if f in self.weights)
            for feature in sorted({f for word in words for f in known[word]}):
                found[i] += self.weights[feature]
        for j, dense in enumerate(self.dense):
            found[:, j] = _sigmoid(found[:, j] + found[:, :j] @ dense)
        return found


def fit_chain(words: pa.ListArray, labels: np.ndarray, names: Sequence[str], folds: int = FOLDS, seed: int = 5) -> Chain:
    """words: the different words of each text; labels: one column of 0 and 1 a category.

    Later models train on what earlier ones say of rows they haven't seen.
    """
    n = len(words)
    common, rows = feature_rows(words, LEAST_ROWS)
    fold = np.random.default_rng(seed).permutation(n) % folds
    weights, dense, biases = np.zeros((len(common), len(names))), [], []
    for j in range(len(names)):
        y = labels[:, j].astype(float)
        weights[:, j], d, b = fit_linear(rows, y, len(common))
        dense.append(d)
        biases.append(b)
        if j + 1 < len(names):
            unseen = np.zeros(n)
            for k in range(folds):
                inside, outside = np.flatnonzero(fold != k), np.flatnonzero(fold == k)
                unseen[outside] = _sigmoid(rows.take(outside).scores(*fit_linear(rows.take(inside), y[inside], len(common))))
            rows = Rows(rows.words, rows.starts, np.column_stack([rows.dense, unseen]))
    used = np.flatnonzero(np.abs(weights).sum(1) > 0)
    return Chain(tuple(names), {common[i]: weights[i] for i in used}, dense, np.array(biases, float))


def train(docs: DataFrame, labels: DataFrame, categories: Sequence[tuple[str, str]] = CATEGORIES, sample_rows: int = SAMPLE_ROWS) -> Chain:
    """A chain fitted on at most sample_rows labelled documents (rows with a null label are left out)."""
    shipped(docs.sparkSession)
    marks = [F.expr(e).cast("int").alias(name) for name, e in categories]
    chosen = labels.select(F.col("doc_id").alias("__tl_id"), *marks).dropna().orderBy(F.xxhash64("__tl_id"), "__tl_id", *[name for name, _ in categories]).limit(sample_rows)
    words = T.StructType([T.StructField("__tl_id", T.LongType()), *[T.StructField(name, T.IntegerType()) for name, _ in categories], T.StructField("words", T.ArrayType(T.StringType()))])

    def split(batches):
        for batch in batches:
            sets = [sorted(tokens(x)) for x in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("__tl_id"), *[batch.column(name) for name, _ in categories], pa.array(sets, pa.list_(pa.string()))], ["__tl_id", *[name for name, _ in categories], "words"])

    # the sample has sample_rows rows at most, so it may be broadcast
    met = docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("__tl_id")).select(F.col("__tl_id").cast("long").alias("__tl_id"), "text", *[name for name, _ in categories])
    got = met.mapInArrow(split, words).toArrow()
    listed = got["words"].combine_chunks()
    listed = listed.chunk(0) if isinstance(listed, pa.ChunkedArray) and listed.num_chunks else listed
    listed = listed if isinstance(listed, pa.ListArray) else pa.array([], pa.list_(pa.string()))
    ids = got["__tl_id"].to_numpy()
    order = np.argsort(ids, kind="stable")  # rows arrive in any order
    y = np.array([got[name].to_numpy()[order] for name, _ in categories], float).T.reshape(-1, len(categories))
    return fit_chain(listed.take(pa.array(order)), y, [name for name, _ in categories])


def score(docs: DataFrame, chain: Chain, column: str = "toxicity") -> DataFrame:
    """docs with a column array<double>: the probability of each category of the whole text, in the order of the chain. Null or empty text: as a text without words."""
    if column in docs.columns:
        raise ValueError(f"there is a column {column} already")
    shipped(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(chain)  # words of a bounded sample

    def run(batches):
        for batch in batches:
            table = pa.Table.from_batches([batch])
            found = shared.value.probabilities(table["text"].to_pylist())
            values = pa.FixedSizeListArray.from_arrays(pa.array(found.reshape(-1)), len(shared.value.names)).cast(pa.list_(pa.float64()))
            yield from table.append_column(column, values).to_batches()

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(column, T.ArrayType(T.DoubleType()))]))


def is_toxic(scored: Column, chain: Chain, threshold: float = THRESHOLD) -> Column:
    return scored[chain.names.index("toxic")] >= threshold


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs without those that the chain rejects, with the same columns."""
    chain = train(docs, labels)
    scored = score(docs, chain, "__tl_toxicity")
    return scored.filter(~is_toxic(F.col("__tl_toxicity"), chain, threshold)).select(*docs.columns)
