"""Near duplicates, classifier chains, BPE, passages, search and the pipeline."""

import collections
import itertools
import math
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from trusslab.llm import bagminhash, bpe, passages, search, toxicity
from trusslab.llm.words import Words, windows

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def words_of(text):
    return WORD.findall(text or "")


@pytest.fixture(scope="module")
def corpus(spark):
    """Near and exact copies, shared passages, repeated rows, nulls, empty, blank and long texts."""
    r = random.Random(8)
    vocabulary = [f"w{i}" for i in range(300)]
    texts = {i: " ".join(r.choices(vocabulary, k=r.randint(1, 150))) for i in range(120)}
    for i in range(20, 50):  # copies with a few words changed
        w = texts[r.randrange(20)].split()
        for _ in range(r.randint(0, 3)):
            w[r.randrange(len(w))] = r.choice(vocabulary)
        texts[i] = " ".join(w)
    passage = " ".join(r.choices(vocabulary, k=40))
    for i in range(50, 60):
        texts[i] += " " + passage + " " + r.choice(vocabulary)
    texts |= {120: None, 121: "", 122: "  \n", 123: "a b c", 124: "a b c", 125: "x " * 30_000, 126: "é ☃ 漢字"}
    return texts


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "clash", 1) for i, t in texts.items()], "doc_id long, text string, cluster string, block int").repartition(3)


def test_words_equal_the_pattern(corpus):
    texts = list(corpus.values())
    w = Words(pa.array(texts, pa.string()))
    assert [w.data[a:b].tobytes().decode() for a, b in zip(w.starts, w.ends, strict=True)] == [x for t in texts for x in words_of(t)]
    assert np.diff(w.first).tolist() == [len(words_of(t)) for t in texts]
    found, bounds = windows(w.hashes(), w.first, 5, short=True)
    seen = {}
    for i, t in enumerate(texts):
        x = words_of(t)
        grams = [tuple(x[j : j + 5]) for j in range(max(1, len(x) - 4))] if x else []
        for h, gram in zip(found[bounds[i] : bounds[i + 1]].tolist(), grams, strict=True):
            assert seen.setdefault(h, gram) == gram
    assert len(set(seen.values())) == len(seen)


def test_signatures_estimate_weighted_jaccard():
    r = np.random.default_rng(3)
    a = {int(x): int(w) for x, w in zip(r.integers(0, 60, 60), r.integers(1, 9, 60), strict=True)}
    b = {x: max(1, w + int(r.integers(-2, 3))) for x, w in a.items() if r.random() < 0.8}
    want = sum(min(a[x], b.get(x, 0)) for x in a) / sum(max(a.get(x, 0), b.get(x, 0)) for x in a | b)
    elements = np.array([*a, *b], np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    signs = bagminhash.signatures(elements, np.array([*a.values(), *b.values()]), np.array([0, len(a), len(a) + len(b)]), 4096)
    assert abs((signs[0] == signs[1]).mean() - want) < 0.03
    assert not bagminhash.signatures(elements[:0], elements[:0].astype(int), np.array([0, 0]), 4).any()


@pytest.mark.parametrize("block", [8192, 7])
def test_near_classes_equal_brute_force(spark, corpus, block, monkeypatch):
    monkeypatch.setattr(bagminhash, "BLOCK", block)
    monkeypatch.setattr(bagminhash, "DENSE", 3)
    bags = {}
    for i, t in corpus.items():
        w = words_of(t)
        bags[i] = collections.Counter(tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))) if w else collections.Counter()
    root = {i: i for i in corpus}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in itertools.combinations(sorted(corpus), 2):
        whole = (bags[a] | bags[b]).total()
        if (corpus[a] or "") == (corpus[b] or "") or (whole and (bags[a] & bags[b]).total() / whole >= 0.8):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {r["doc_id"]: r["class_id"] for r in bagminhash.near_classes(frame(spark, corpus)).collect()}
    assert got == {i: find(i) for i in corpus}


def test_one_of_each(spark, corpus):
    docs = frame(spark, corpus)
    docs = docs.union(docs.filter("doc_id = 3")).union(spark.createDataFrame([(None, "free", "c", 1)], docs.schema))
    kept = bagminhash.one_of_each(docs)
    assert kept.columns == docs.columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert len(ids) == len(set(ids)) and None in ids and 123 in ids and 124 not in ids
    assert bagminhash.one_of_each(docs.limit(0)).count() == 0


def test_chain_on_held_out_rows():
    r = random.Random(9)
    words, labels = [], []
    for _ in range(900):
        rude, loud = r.random() < 0.3, r.random() < 0.3
        w = set(r.choices([f"n{i}" for i in range(400)], k=40)) | ({r.choice(["bleep", "bloop", "blarg"])} if rude else set()) | ({"loudly"} if loud else set())
        words.append(sorted(w))
        labels.append([rude, loud, rude and loud])
    y = np.array(labels, float)
    chain = toxicity.fit_chain(pa.array(words[:600]), y[:600], ["rude", "loud", "both"])
    p = chain.probabilities([" ".join(w) for w in words[600:]])
    assert ((p >= 0.5) == (y[600:] == 1)).mean(0).min() > 0.95
    assert chain.dense[2].shape == (2,) and np.abs(chain.dense[2]).max() > 0
    lone = toxicity.fit_chain(pa.array([], pa.list_(pa.string())), np.zeros((0, 2)), ["a", "b"])
    assert (lone.probabilities([None, "", "x"]) < 0.5).all()


def test_toxic_documents_go(spark):
    rows = [(i, f"plain text number {i} with words " + ("foul " if i % 5 == 0 else ""), "en", "s") for i in range(200)] + [(500, None, "en", "s"), (501, "", "en", "s"), (None, "plain", "en", "s")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn("toxic", F.lit("clash"))
    labels = spark.createDataFrame([(i, 1, int(i % 5 == 0)) for i in range(100)] + [(700, 1, None)], "doc_id long, quality int, toxic int")
    kept = toxicity.without_toxic(docs, labels)
    assert kept.columns == docs.columns
    assert sorted((r["doc_id"] for r in kept.collect()), key=str) == sorted((i for i, *_ in rows if i is None or i >= 500 or i % 5), key=str)
    assert toxicity.without_toxic(docs.limit(0), labels).count() == 0
    assert toxicity.without_toxic(docs, labels.limit(0)).count() == docs.count()


def test_bpe_equals_the_library(spark):
    from tokenizers import Tokenizer

    path = bpe.default_path()
    library, codec = Tokenizer.from_file(path), bpe.Codec(bpe.read_vocabulary(path))
    r = random.Random(10)
    alphabet = ["a", "b", "the", "'s", "'re", "'", " ", "\n", "Σ", "ς", "é", "é", "<|endoftext|>", "<|startoftext|>", "<|", "漢", "😀", "9", "٣", "²", "!", "?", "_", "İ", "ß", "՘", "Ɤ", "\x85", "\x1c", "aaaa", "‍"]
    texts = ["".join(r.choices(alphabet, k=r.randint(0, 50))) for _ in range(1500)] + [None, "", " ", "a" * 3000, "ab" * 2000]
    for text, ids in zip(texts, codec.encode(texts), strict=True):
        want = library.encode(text or "", add_special_tokens=False).ids
        assert ids.tolist() == want
        assert codec.decode(ids) == library.decode(want, skip_special_tokens=False)
    docs = spark.createDataFrame(list(enumerate(texts[-40:])), "doc_id long, text string").withColumn("n_tokens", F.lit("clash"))
    both = bpe.decode(bpe.encode(docs)).collect()
    assert all(x["ids"] == library.encode(x["text"] or "", add_special_tokens=False).ids and x["decoded"] == library.decode(x["ids"], skip_special_tokens=False) for x in both)
    assert bpe.encode(docs.limit(0)).count() == bpe.round_trips(docs.limit(0)).count() == 0
    with pytest.raises(ValueError):
        bpe.encode(docs, ids="n_tokens")


def test_passages_equal_brute_force(spark, corpus):
    docs = frame(spark, corpus).union(spark.createDataFrame([(None, corpus[50], "c", 1), (50, corpus[50], "c", 1)], "doc_id long, text string, cluster string, block int"))
    import hashlib

    first = {}
    for i, t in sorted(corpus.items()):
        w = words_of(t)
        for j in range(len(w) - 12):
            first.setdefault(tuple(w[j : j + 13]), i)
    want = {}
    for i, t in corpus.items():
        w = words_of(t)
        gone = {x for j in range(len(w) - 12) if first[tuple(w[j : j + 13])] < i for x in range(j, j + 13)}
        want[i] = (len(w), len(gone), hashlib.sha256(" ".join(x for j, x in enumerate(w) if j not in gone).encode()).hexdigest())
    for batches in (1, 3):
        rows = passages.without_repeats(docs, batches=batches).collect()
        assert len(rows) == docs.count() and sum(r["doc_id"] == 50 for r in rows) == 2
        for r in rows:
            got = (r["n_words"], r["n_removed"], r["kept_sha256"])
            assert got == want[r["doc_id"]] if r["doc_id"] is not None else got[1] == 0
    assert passages.without_repeats(docs.limit(0)).count() == 0


SMALL = [(1, ""), (2, None), (3, " \n"), (4, "a b c"), (4, "a b c"), (5, "a b c"), (None, "a b c"), (None, "x y"), (None, None), (7, "x y z")]


def apart(spark, rows):
    """Each row in a partition of its own, so that workers meet empty texts first."""
    return spark.createDataFrame(rows, "doc_id long, text string").withColumn("class_id", F.lit("clash")).repartition(len(rows), "doc_id", "text")


def test_passages_of_short_texts_and_of_none(spark):
    for rows in (SMALL, SMALL[:3], [(None, "a " * 20)], [(2**63 - 1, "a"), (-(2**63), None)]):
        got = passages.without_repeats(apart(spark, rows)).collect()
        assert sorted((r["doc_id"] or 0, r["n_words"]) for r in got) == sorted((i or 0, len(words_of(t))) for i, t in rows) and not any(r["n_removed"] for r in got)


def test_passages_of_great_doc_ids(spark):
    text = " ".join(f"w{i}" for i in range(20))
    rows = [(sign * (2**62 + i), text) for sign in (1, -1) for i in (255, 300, 7)]
    got = {r["doc_id"]: r["n_removed"] for r in passages.without_repeats(spark.createDataFrame(rows, "doc_id long, text string"), batches=3).collect()}
    assert got == {i: 0 if i == -(2**62) - 300 else 20 for i, _ in rows}


def test_near_classes_give_a_row_a_document(spark):
    got = bagminhash.near_classes(apart(spark, SMALL)).collect()
    classes = {1: 1, 2: 1, 3: 3, 4: 4, 5: 4, 7: 7}
    assert sorted((r["doc_id"], r["class_id"]) for r in got if r["doc_id"]) == [(i, classes[i]) for i, _ in sorted((x for x in SMALL if x[0]), key=lambda x: x[0])]
    assert sorted((r["class_id"] or 0, r["copies_of"] or 0) for r in got if r["doc_id"] is None) == [(0, 0), (1, 1), (4, 4)]
    assert bagminhash.near_classes(apart(spark, SMALL[:3])).count() == 3
    assert bagminhash.near_classes(apart(spark, SMALL).limit(0)).count() == 0


def test_index_compacts(spark, corpus):
    index = passages.WindowIndex(spark, fanout=2)
    read = frame(spark, corpus).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    for batch in passages.batches_of(read, 4):
        index.add(batch)
    assert len(index.runs()) == 1 and [len(x) for x in index.levels] == [0, 0, 1]
    index.drop()


def bm25(texts, queries, k):
    """Best k (doc, score) of each query, by brute force."""
    tf = {i: collections.Counter(words_of(t)) for i, t in texts.items()}
    df, n = collections.Counter(w for t in tf.values() for w in t), len(tf)
    mean = sum(t.total() for t in tf.values()) / n
    found = {}
    for q, text in queries.items():
        asked = collections.Counter(words_of(text))
        scores = {i: sum(c * math.log1p((n - df[w] + 0.5) / (df[w] + 0.5)) * t[w] * 2.2 / (t[w] + 1.2 * (0.25 + 0.75 * t.total() / mean)) for w, c in asked.items() if w in t) for i, t in tf.items()}
        found[q] = sorted(((i, round(s, 6)) for i, s in scores.items() if s > 0), key=lambda x: (-x[1], x[0]))[:k]
    return found


def test_search_equals_brute_force(spark, corpus, monkeypatch):
    for name, value in (("SHARD_DOCS", 30), ("QUERY_DOCS", 2), ("TASK_DOCS", 50), ("TASK_QUERIES", 5)):
        monkeypatch.setattr(search, name, value)
    docs = frame(spark, corpus)
    got = collections.defaultdict(list)
    for r in search.search(docs, docs.filter("doc_id % 10 = 0").withColumnRenamed("doc_id", "query_id"), 7).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["doc_id"], round(r["score"], 6)))
    queries = {q: t for q, t in corpus.items() if q % 10 == 0}
    assert {q: got.get(q, []) for q in queries} == bm25(corpus, queries, 7)
    assert search.search(docs.limit(0), docs.withColumnRenamed("doc_id", "query_id").limit(1)).count() == 0
    assert search.search(docs, docs.withColumnRenamed("doc_id", "query_id").limit(0)).count() == 0


def test_search_of_empty_texts_and_repeats(spark):
    rows = [(1, ""), (2, None), (3, " \n"), (None, "a b"), (4, "a b"), (4, "a b"), (5, "b a"), (6, "c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("score", F.lit("clash")).repartition(8)
    asked = spark.createDataFrame([(1, "a"), (1, "a"), (None, "a"), (2, ""), (3, None)], "query_id long, text string")
    got = search.search(docs, asked, 3).collect()
    assert sorted((r["query_id"], r["rank"], r["doc_id"]) for r in got) == [(1, 1, 4), (1, 1, 4), (1, 2, 4), (1, 2, 4), (1, 3, 5), (1, 3, 5)]
    assert search.search(docs.filter("doc_id < 4"), asked, 3).count() == 0


@pytest.mark.parametrize("columns", [0, 8, 10_000])
def test_walk_passes_over_blocks_and_loses_nothing(columns, monkeypatch):
    for name, value in (("BLOCK_DOCS", 4), ("STRIDE", 3), ("BATCH", 5), ("FEW", 2), ("COLUMNS", columns)):
        monkeypatch.setattr(search, name, value)
    r = random.Random(4)
    texts = {i: " ".join(r.choices([f"{i // 40}w{j}" for j in range(30)] + ["common"], k=r.randint(0, 30))) for i in range(240)}
    for i in range(100, 112):
        texts[i] = texts[99]  # ties
    bags = [search.Bags.of(np.arange(a, a + 80), pa.array([texts[i] for i in range(a, a + 80)], pa.large_string())) for a in (0, 80, 160)]
    mean = sum(b.sizes.sum() for b in bags) / 240
    queries = {q: texts[q] + " common" for q in range(0, 240, 9)}
    asked = search.Bags.of(np.array([*queries]), pa.array([*queries.values()], pa.large_string()))
    df = collections.Counter(t for b in bags for t in b.terms[b.codes].tolist())
    idf = np.array([math.log1p((240 - df[t] + 0.5) / (df[t] + 0.5)) if df[t] else 0.0 for t in asked.terms.tolist()])
    block = search.Asked(asked, idf, 6)
    for b in bags:
        block.meet(search.ShardIndex(b, mean, 6))
    got = {q: [(int(d), round(float(s), 6)) for d, s in zip(block.found[i], block.scores[i], strict=True) if s > 0] for i, q in enumerate(queries)}
    assert got == bm25(texts, queries, 6)
    assert block.read < 0.6 * block.met


@pytest.mark.parametrize("waiting", [0, 1, 6])
def test_documents_that_wait_get_the_scores_of_one_index(waiting, monkeypatch):
    for name, value in (("BLOCK_DOCS", 4), ("STRIDE", 3), ("BATCH", 5), ("FEW", 2), ("COLUMNS", 8), ("WAITING", waiting), ("LOOKED", 40)):
        monkeypatch.setattr(search, name, value)
    r = random.Random(5)
    texts = {i: " ".join(r.choices([f"{i // 40}w{j}" for j in range(30)] + ["common"], k=r.randint(0, 30))) for i in range(160)}
    texts |= {i: "common" if i % 3 else "tie common" for i in range(160, 240)}  # more ties than may wait
    bags = [search.Bags.of(np.arange(a, a + 48), pa.array([texts[i] for i in range(a, a + 48)], pa.large_string())) for a in range(0, 240, 48)]
    mean = sum(b.sizes.sum() for b in bags) / 240
    queries = {q: texts[q] + " common" for q in range(0, 240, 9)}
    asked = search.Bags.of(np.array([*queries]), pa.array([*queries.values()], pa.large_string()))
    df = collections.Counter(t for b in bags for t in b.terms[b.codes].tolist())
    idf = np.array([math.log1p((240 - df[t] + 0.5) / (df[t] + 0.5)) if df[t] else 0.0 for t in asked.terms.tolist()])
    block = search.Asked(asked, idf, 6)
    for shard, b in enumerate(bags):
        block.meet(search.ShardIndex(b, mean, 6), shard)
    assert bool(block.wait_for()) == (waiting > 0)
    for shard in block.wait_for():
        block.settle(search.Entries(bags[shard], mean, 6), shard)
    got = {q: [(int(d), round(float(s), 6)) for d, s in zip(block.found[i], block.scores[i], strict=True) if s > 0] for i, q in enumerate(queries)}
    assert got == bm25(texts, queries, 6)


def test_blocks_whose_documents_share_the_query_are_passed_over(monkeypatch):
    for name, value in (("BLOCK_DOCS", 4), ("STRIDE", 3), ("BATCH", 5), ("FEW", 2), ("COLUMNS", 1)):
        monkeypatch.setattr(search, name, value)
    # a block has four words of the query in four documents, which together, but none alone, reach the best
    texts = {i: f"x x x w{i % 8} u{i}" for i in range(64)} | {64: "x x x w0 w1 w2 u64", 65: "x x x w3 w4 w5 u65"}
    queries = {0: " ".join(f"w{i}" for i in range(8))}
    bags, asked = (search.Bags.of(np.array([*x]), pa.array([*x.values()], pa.large_string())) for x in (texts, queries))
    df = collections.Counter(bags.terms[bags.codes].tolist())
    idf = np.array([math.log1p((66 - df[t] + 0.5) / (df[t] + 0.5)) for t in asked.terms.tolist()])
    block = search.Asked(asked, idf, 2)
    block.meet(search.ShardIndex(bags, bags.sizes.mean(), 2))
    assert [(int(d), round(float(s), 6)) for d, s in zip(block.found[0], block.scores[0], strict=True)] == bm25(texts, queries, 2)[0]
    assert (block.read, block.met) == (1, 17)


def test_search_copies_no_documents_for_batches(spark, corpus, monkeypatch):
    for name, value in (("SHARD_DOCS", 30), ("QUERY_DOCS", 2), ("TASK_DOCS", 1), ("TASK_QUERIES", 2)):
        monkeypatch.setattr(search, name, value)
    docs = frame(spark, corpus)
    found = search.search(docs, docs.filter("doc_id % 10 = 0").withColumnRenamed("doc_id", "query_id"), 7)
    assert "CoGroup" not in found._jdf.queryExecution().executedPlan().toString()
    got = collections.defaultdict(list)
    for r in found.orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["doc_id"], round(r["score"], 6)))
    queries = {q: t for q, t in corpus.items() if q % 10 == 0}
    assert {q: got.get(q, []) for q in queries} == bm25(corpus, queries, 7)


def test_pipeline_stages(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == columns, name
        docs = out
    assert corpus_pipeline.ORACLE_SQL is None
    rows = corpus_pipeline.run(spark, sf).collect()
    assert rows and all(r["n_tokens"] == len(r["ids"]) for r in rows)
