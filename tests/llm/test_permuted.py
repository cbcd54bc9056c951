"""Fingerprints under independent permutations."""

import random

from pyspark.sql import functions as F

from trusslab.llm import order_minhash as om


def brute(text):
    """Every arrival of every k-mer, far beyond where the two least lie."""
    import regex
    import xxhash

    def h(x, seed=42):
        v = xxhash.xxh64(x, seed=seed & (2**64 - 1)).intdigest()
        return v - (1 << 64) if v >> 63 else v

    long = lambda v: (v % (1 << 64)).to_bytes(8, "little")
    short = lambda v: v.to_bytes(4, "little")
    words = [h(x.encode()) for x in regex.findall(r"[\p{L}\p{M}\p{N}]{1,8}|[^\x20\x09-\x0D]", text)]
    seen, marks = {}, []
    for i in range(max(len(words) - 2, 1) if words else 0):
        v = 42
        for w in words[i : i + 3]:
            v = h(long(w), v)
        n = seen[v] = seen.get(v, -1) + 1
        marks.append(h(short(n), h(long(v))))
    out = []
    arrivals = {j: [] for j in range(64)}
    for pos, g in enumerate(marks):
        for r in range(-(-om.AGAIN * om.DRAWS * 64 // len(marks))):
            seed = h(long(r), h(long(g)))
            for c in range(1, 1 + sum((seed & (2**32 - 1)) >= x for x in om.POISSON)):
                v = h(short(c), seed)
                arrivals[(v >> 58) + 32].append((r, v & ((1 << 42) - 1), pos))
    for j, found in arrivals.items() if marks else ():
        order = list(dict.fromkeys(pos for _, _, pos in sorted(found)))[:2] if len(marks) > 1 else [0]
        v = 42
        for pos in sorted(order):
            v = h(long(marks[pos]), v)
        out.append(j * 65536 + (v & 65535))
    return out


def test_equals_all_arrivals(spark):
    r = random.Random(3)
    texts = [" ".join(r.choices(["a", "bb", "ccc", "d!", "éa", "longerwordthaneight"], k=n)) for n in (0, 1, 3, 4, 5, 12, 40, 300)] + ["same line\n" * 50, *(" ".join(str(r.random()) for _ in range(n)) for n in (15, 60, 700))]
    got = spark.createDataFrame(list(enumerate(texts)), "i int, text string").select("i", om.permuted_minhash(F.col("text")).alias("f")).orderBy("i").collect()
    for row, text in zip(got, texts, strict=True):
        assert row["f"] == brute(text), text


def test_moved_halves_of_short_texts(spark):
    """Pairs of k-mers of which both are shared and stand in the same order, as a share of the different pairs: what real permutations give."""
    r = random.Random(1)
    rows, wanted = [], {}
    for n in (10, 20, 30, 50, 100):
        words = [[f"w{r.randrange(10**6)}" for _ in range(n)] for _ in range(20)]
        rows += [(n, " ".join(w), " ".join(w[n // 2 :] + w[: n // 2])) for w in words]
        least = []
        for _ in range(4000):
            left = [tuple((i + d) for d in range(3)) for i in range(n - 2)]
            moved = [*range(n // 2, n), *range(n // 2)]
            right = [tuple(moved[i : i + 3]) for i in range(n - 2)]
            rank = {x: r.random() for x in {*left, *right}}
            least.append([sorted(sorted(side, key=rank.get)[:2], key=side.index) for side in (left, right)])
        wanted[n] = sum(a == b for a, b in least) / len(least)
    marks = spark.createDataFrame(rows, "n int, a string, b string").select("n", om.permuted_minhash(F.col("a")).alias("a"), om.permuted_minhash(F.col("b")).alias("b"))
    got = {x["n"]: x["l"] for x in marks.groupBy("n").agg(F.avg(om.likeness(F.col("a"), F.col("b"))).alias("l")).collect()}
    for n, share in wanted.items():
        assert abs(got[n] - share) < 0.06, (n, got[n], share)


def test_registered_fingerprints_fill_all_permutations(spark):
    got = om.fingerprints(spark.createDataFrame([(1, "one two three four five"), (2, "six seven eight nine"), (3, "")], "doc_id long, text string")).collect()
    assert {r["doc_id"]: len(r["fingerprint"]) for r in got} == {1: 64 * 6, 2: 64 * 6, 3: 0}


def next_of(rows):
    """doc_id and text of the row after each, by doc_id (null first), as a bag."""
    ordered = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0))
    return sorted((str(a), str(b[0]), b[1]) for a, b in zip([r[0] for r in ordered], ordered[1:] + ordered[:1]))


def test_far_doc_ids_leave_cells_small(spark):
    rows = [(i, f"text {i}") for i in range(4000)] + [(1 << 60, "far"), (-(1 << 62), "below"), ((1 << 62) + 5, "above")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    keys = docs.select("doc_id", F.xxhash64("text").alias("__tl_hash"))
    cells = om._placed(keys, om._cut(keys, om.CELL_ROWS)).groupBy("__tl_cell").count()
    assert cells.agg(F.max("count")).first()[0] <= 2 * om.CELL_ROWS
    got = om.with_next(docs, []).select("doc_id", "next").collect()
    assert sorted((str(r["doc_id"]), str(dict(rows_of(rows))[r["next"]["text"]]), r["next"]["text"]) for r in got) == next_of(rows)


def rows_of(rows):
    return [(text, i) for i, text in rows]


def test_many_rows_without_or_of_one_doc_id(spark):
    rows = [(None, f"null {i}") for i in range(1500)] + [(7, f"seven {i}") for i in range(1500)] + [(7, "same")] * 700 + [(9, "nine")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    keys = docs.select("doc_id", F.xxhash64("text").alias("__tl_hash"))
    cells = om._placed(keys, om._cut(keys, om.CELL_ROWS)).groupBy("__tl_cell").count()
    assert cells.agg(F.max("count")).first()[0] <= 700 + 2 * om.CELL_ROWS
    got = om.with_next(docs, []).collect()
    assert sorted(r["text"] for r in got) == sorted(t for _, t in rows) == sorted(r["next"]["text"] for r in got)
    last = [r for r in got if r["doc_id"] == 9]
    assert last[0]["next"]["text"].startswith("null") and sum(r["next"]["text"] == "nine" for r in got) == 1
    assert sum(r["next"]["text"] == "same" and r["text"] != "same" for r in got) == 1
