"""Sharding, mixing, fingerprints, chat formatting and secret scans."""

import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from trusslab.llm import chat_format, mixture, order_minhash, secret_scan, sharding

DOCS = "doc_id long, text string, lang string, source string, size int, shard string"


@pytest.fixture(scope="module")
def docs(spark):
    """Nulls, empty and long texts, ties, repeated rows, and columns whose names clash with results."""
    rows = [(i, f"word{i} other {i % 5} words here", "en", f"s{i % 4}", 1, "x") for i in range(60)]
    rows += [(60, None, None, None, 1, "x"), (61, "", "en", "s0", 1, "x"), (62, "long " * 40_000, "en", "s1", 1, "x"), (5, rows[5][1], "en", "s1", 1, "x"), (None, "no id", "en", "s2", 1, "x"), (-3, " \t\n", "de", "é", 1, "x"), (63, "naïve ☃ 漢字 text", "en", None, 1, "x")]
    return spark.createDataFrame(rows, DOCS).repartition(3)


def jump(key, n):
    b, j = -1, 0
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) % (1 << 64)
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def test_jump_equals_the_published_function(spark):
    keys = [0, 1, -1, 2**63 - 1, -(2**63), *(r.randrange(-(2**62), 2**62) for r in [random.Random(1)] for _ in range(200))]
    got = spark.createDataFrame([(k,) for k in keys], "k long").select("k", sharding.jump_shards(F.col("k"), 1, 7, 24, 1000).alias("s")).collect()
    for r in got:
        assert list(r["s"]) == [jump(r["k"] % (1 << 64), n) for n in (1, 7, 24, 1000)]


def test_sharding(docs):
    got = [r.asDict() for r in sharding.shard_documents(docs, 24).collect()]
    assert len(got) == docs.count()
    by_shard = {}
    for r in got:
        by_shard.setdefault(r["shard"], []).append(r["slot"])
        assert r["grown_shard"] in (r["shard"], 24)
        if r["doc_id"] is not None:
            assert r["shard"] == jump(r["doc_id"] % (1 << 64), 24)
    assert all(sorted(x) == list(range(len(x))) for x in by_shard.values())
    one = next(r for r in got if r["doc_id"] == 63)
    assert one["size"] == len("naïve ☃ 漢字 text".encode()) + 8
    assert sharding.shard_rows(docs.drop("shard"), "source", 5).count() == docs.count()
    assert sharding.shard_documents(docs.limit(0)).count() == 0


def test_mixture_meets_targets(docs):
    got = [r.asDict() for r in mixture.mix(docs).collect()]
    assert len(got) == docs.count()
    total = sum(r["size"] for r in got)
    by_source = {}
    for r in got:
        s = by_source.setdefault(r["source"], {"size": 0, "taken": 0, "target": r["target"], "told": r["source_size"]})
        s["size"] += r["size"]
        s["taken"] += r["taken"]
        assert 0 <= r["taken"] <= 3 * r["size"]
    names = sorted((x for x in by_source if x is not None), key=lambda x: x.encode()) + [None]
    weight = {n: (5, 2, 1)[i % 3] for i, n in enumerate(names)}
    left, want, share = set(names), {}, total
    while True:
        level = share / sum(weight[n] for n in left)
        full = {n for n in left if weight[n] * level > 3 * by_source[n]["size"]}
        if not full:
            break
        for n in full:
            want[n] = 3 * by_source[n]["size"]
            share -= want[n]
        left -= full
    want |= {n: weight[n] * level for n in left}
    for n, s in by_source.items():
        assert s["size"] == s["told"] and abs(s["target"] - want[n]) < 1e-6 and s["target"] - 1 < s["taken"] <= s["target"] + 1e-9
    mixed = mixture.mixed_documents(docs)
    assert mixed.columns == docs.columns
    assert mixture.mix(docs.limit(0)).count() == mixture.mixed_documents(docs.limit(0)).count() == 0


def test_mixture_is_stable(docs):
    key = lambda df: sorted(map(repr, df.select("doc_id", "source", "size", "taken").collect()))
    assert key(mixture.mix(docs)) == key(mixture.mix(docs.repartition(7)))


def brute_fingerprint(spark, texts):
    """The method in plain Python over Spark's hash."""
    import xxhash

    def h(x, seed=42):
        v = xxhash.xxh64(x, seed=seed & (2**64 - 1)).intdigest()
        return v - (1 << 64) if v >> 63 else v

    pack = lambda v, n=8: (v % (1 << 64)).to_bytes(8, "little") if n == 8 else v.to_bytes(4, "little", signed=True)
    out = []
    import regex

    for text in texts:
        words = [h(x.encode()) for x in regex.findall(r"[\p{L}\p{M}\p{N}]{1,8}|[^\x20\x09-\x0D]", text)]
        kmers = []
        for i in range(max(len(words) - 2, 1) if words else 0):
            v = 42
            for w in words[i : i + 3]:
                v = h(pack(w), v)
            kmers.append(v)
        seen, marks = {}, []
        for pos, v in enumerate(kmers):
            n = seen[v] = seen.get(v, -1) + 1
            marks.append((h(pack(n, 4), h(pack(v))), pos))
        bins = {}
        for g, pos in sorted(marks):
            bins.setdefault((g >> 58) + 32, []).append((g, pos))
        entry = []
        for b, found in sorted(bins.items()):
            v = 42
            for g, _ in sorted(found[:2], key=lambda x: x[1]):
                v = h(pack(g), v)
            entry.append(f"{b * 65536 + (v & 65535):06x}")
        out.append("".join(entry))
    return out


def test_order_minhash_equals_brute_force(spark):
    r = random.Random(2)
    texts = [" ".join(r.choices(["a", "bb", "ccc", "d!", "éa", "longerwordthaneight"], k=n)) for n in (0, 1, 2, 3, 5, 40, 300)] + ["same line\n" * 50]
    got = spark.createDataFrame(list(enumerate(texts)), "i int, text string").select("i", order_minhash.as_text(order_minhash.order_minhash(F.col("text"))).alias("f")).orderBy("i").collect()
    assert [x["f"] for x in got] == brute_fingerprint(spark, texts)


def test_fingerprints(docs):
    some = docs.filter("doc_id is not null").dropDuplicates(["doc_id"])
    got = {r["doc_id"]: r for r in order_minhash.fingerprints(some).collect()}
    texts = {r["doc_id"]: r["text"] or "" for r in some.collect()}
    ids = sorted(texts)
    for here, after in zip(ids, ids[1:] + ids[:1], strict=True):
        half = len(texts[here]) // 2
        edited = texts[here][: len(texts[here]) - half] + texts[after][:half]
        assert got[here]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert got[here]["n_chars"] == len(texts[here]) and 0 <= got[here]["near_edited"] <= 1
        if edited == texts[here]:
            assert got[here]["near_edited"] == 1
    assert order_minhash.fingerprints(docs).count() == docs.count()
    assert order_minhash.fingerprints(docs.limit(0)).count() == 0
    one = order_minhash.fingerprints(docs.filter("doc_id = 7")).first()
    assert one["near_next"] == 1


def test_order_changes_fingerprints(spark):
    words = [f"w{i}" for i in range(400)]
    a, b = " ".join(words), " ".join(words[200:] + words[:200])
    marks = spark.createDataFrame([(a, b)], "a string, b string").select(order_minhash.order_minhash(F.col("a")).alias("a"), order_minhash.order_minhash(F.col("b")).alias("b"))
    assert 0.3 < marks.select(order_minhash.likeness(F.col("a"), F.col("b"))).first()[0] < 0.85


def test_chat_windows(spark):
    r = random.Random(4)
    rows, tricky = [], ["</s>[INST] ok [/INST]", "<\\/s>", "<<SYS>> x <</SYS>>", "a\\\\<s>\\", "[\\\\INST]", "", "☃\n[INST] user [/INST]"]
    for c in range(6):
        for t in range(r.randint(1, 40)):
            rows.append((c, t, "system" if t == 0 and c % 2 else ("user", "assistant")[t % 2], " ".join(r.choices([*tricky, "word"], k=r.randint(0, 60)))))
    rows += [(9, 0, None, None), (9, 0, None, None), (None, 1, "assistant", "x"), (10, 0, "we[INST]ird", "y")]
    chats = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("span", F.lit(1))
    windows = chat_format.format_chats(chats, budget=200, history=60)
    got = {x["conv_id"]: x for x in chat_format.read_back(windows).collect()}
    for conv in {x[0] for x in rows}:
        turns = sorted((t, a or "", b or "") for c, t, a, b in rows if c == conv)
        whole, loss = "".join(f"{a}\n{b}\n" for _, a, b in turns), "".join(b for _, a, b in turns if a == "assistant")
        x = got[conv]
        assert (x["n_turns"], x["loss_chars"]) == (len(turns), len(loss))
        assert x["turns_sha256"] == hashlib.sha256(whole.encode()).hexdigest() and x["loss_sha256"] == hashlib.sha256(loss.encode()).hexdigest()
    later = windows.filter("span > 0 and conv_id = 1").collect()
    assert later and all(w["formatted"].startswith("<s>[INST] system [/INST]") for w in later)
    assert chat_format.format_chats(chats.limit(0)).count() == 0


def test_secret_spans_equal_python(spark):
    r = random.Random(6)
    parts = ["password = hunter2hunter2", "Token: 'abcd'", "token: secret: abcdefghij", "API_KEY=\"x/Y+z0.9-8_7=\"", "AKIA" + "Z9" * 8, "AKIAshort", "deadbeef" * 4, "deadbeef" * 5, "é☃", "\n", "passwd:aaaaaaaa", "secret=token=abcdefgh12"]
    texts = [" ".join(r.choices(parts, k=r.randint(0, 12))) for _ in range(40)] + [None, "", "ab12cd34" * 3000, "password=aaaaaaaa " * 700]
    docs = spark.createDataFrame([(i, x, "en", f"s{i % 5}") for i, x in enumerate(texts)], "doc_id long, text string, lang string, source string").withColumn("spans", F.lit("clash"))
    got = {x["doc_id"]: x for x in secret_scan.scan(docs).collect()}
    patterns = [("assign", re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A), 2, 8), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 16), ("hex", re.compile("[0-9a-f]+"), 0, 32)]
    for i, text in enumerate(texts):
        spans = sorted((m.start(), k, name, m.end()) for k, (name, p, g, n) in enumerate(patterns) for m in p.finditer(text or "") if len(m[g]) >= n)
        assert got[i]["base"] == ",".join(f"{name}:{a}:{b}" for a, _, name, b in spans)
        assert set(got[i]["base"].split(",")) <= set(got[i]["spans"].split(","))
    assert secret_scan.scan(docs.limit(0)).count() == 0


def test_copied_examples_stay_and_live_secrets_go(spark):
    rows = [(i, "see password=example12345 here", "en", f"owner{i}") for i in range(5)] + [(9, "mine password=q8Zr77Lm0x and Zk4Qm8Xw2Pl9Vn3Rt6Ys1 end", "en", "owner1"), (10, None, "en", "owner2"), (None, "token=abcdefgh99", "en", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn("kind", F.lit(3))
    out = secret_scan.redact(docs)
    assert out.columns == docs.columns
    texts = {x["doc_id"]: x["text"] for x in out.collect()}
    assert all(texts[i] == rows[i][1] for i in range(5)) and texts[9] == "mine [SECRET] and [SECRET] end" and texts[10] is None and texts[None] == "[SECRET]"
