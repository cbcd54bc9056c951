"""Document fingerprints by order MinHash, in JVM expressions only."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trusslab.llm.shared import staged

#: Pieces of text that k-mers are made of: up to 8 letters or digits, or one other visible character.
PIECE = r"[\p{L}\p{M}\p{N}]{1,8}|\S"
K, TUPLE = 3, 2
#: 2**6 tuples a fingerprint.
BIN_BITS = 6
#: Draws a permutation that the first look aims at, how many times more the second makes for texts of few k-mers and for others,
#: the fewest k-mers of the others, and the most draws of a k-mer a round. A permutation has not met two k-mers by the second look
#: with a chance below 1e-15.
DRAWS, AGAIN, AGAIN_MANY, MANY, MOST_HITS = 10, 8, 4, 20, 8
#: Poisson(1) as bounds of a 32-bit number: how many bounds lie at or below it is the number of draws.
POISSON = [round(2**32 * sum(math.exp(-1) / math.factorial(i) for i in range(n + 1))) for n in range(MOST_HITS)]
#: Earlier k-mers that a repeated one is compared with before its run is looked at.
LOOK_BACK = 8
#: Rows a cell of the walk in order of doc_id aims at, the cells that many documents aim at, and the fewest parts of a cell that is cut.
CELL_ROWS, MOST_CELLS, LEAST_PARTS = 256, 1 << 20, 16


def _let(value: Column, use) -> Column:
    """use(value) with value worked out once a row."""
    return F.transform(F.array(value), use)[0]


def _numbered(kmers: Column) -> Column:
    """array<struct<g, pos>>: a hash of each k-mer with the number of its earlier occurrences, and where it starts."""
    plain = F.transform(kmers, lambda h, i: F.struct(F.xxhash64(h, F.lit(0)).alias("g"), i.alias("pos")))

    def runs(s: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda j: F.when(j == 0, True).otherwise(s[j]["h"] != F.get(s, j - 1)["h"]))

        def run(starts: Column) -> Column:
            def occurrences(a: Column, q: Column) -> Column:
                end = F.coalesce(F.get(starts, q + 1), F.size(s)) - 1
                return F.transform(F.sequence(a, end), lambda j: F.struct(F.xxhash64(s[j]["h"], (j - a).cast("int")).alias("g"), s[j]["i"].alias("pos")))

            return F.flatten(F.transform(starts, occurrences))

        return _let(starts, run)

    repeated = _let(F.sort_array(F.transform(kmers, lambda h, i: F.struct(h.alias("h"), i.alias("i")))), runs)
    return F.when(F.size(F.array_distinct(kmers)) == F.size(kmers), plain).otherwise(repeated)


def order_minhash(text: Column, k: int = K, bits: int = BIN_BITS) -> Column:
    """array<int>: one entry (bin * 65536 + 16-bit hash of the bin's tuple) for each bin that holds a k-mer, ascending.

    K-mers are k consecutive pieces, numbered by occurrence. Their hashes fall into 2**bits bins by
    their upper bits (one permutation serves all bins); of each bin the two least are taken, put in
    the order in which they stand in the text, and hashed as a tuple. So the entries keep when an
    edit leaves the least k-mers and their order alone, and moved passages change them. Fewer than
    k pieces: one k-mer of all. Empty text: no entries.
    """
    shift = 64 - bits
    bin_of = lambda g: (F.shiftright(g, shift) + (1 << (bits - 1))).cast("int")

    def tuples(s: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda j: F.when(j == 0, True).otherwise(bin_of(s[j]["g"]) != bin_of(F.get(s, j - 1)["g"])))

        def entry(j: Column) -> Column:
            one, two = s[j], F.get(s, j + 1)
            both = bin_of(two["g"]) == bin_of(one["g"])
            value = F.when(~F.coalesce(both, F.lit(False)), F.xxhash64(one["g"])).when(one["pos"] < two["pos"], F.xxhash64(one["g"], two["g"])).otherwise(F.xxhash64(two["g"], one["g"]))
            return (bin_of(one["g"]) * 65536 + value.bitwiseAND(F.lit(65535)).cast("int")).cast("int")

        return F.transform(starts, entry)

    def marked(hashes: Column) -> Column:
        kmers = F.transform(F.sequence(F.lit(0), F.greatest(F.size(hashes) - k, F.lit(0))), lambda i: F.xxhash64(*[F.get(hashes, i + j) for j in range(k)]))
        some = _let(kmers, lambda m: _let(F.sort_array(_numbered(m)), tuples))
        return F.when(F.size(hashes) == 0, F.array().cast("array<int>")).otherwise(some)

    return _let(F.transform(F.regexp_extract_all(text, F.lit(PIECE), F.lit(0)), lambda x: F.xxhash64(x)), marked)


def _marks(kmers: Column) -> Column:
    """array<bigint>: a hash of each k-mer with the number of its earlier occurrences, in text order.

    K-mers of a text are told apart by 44 bits to be numbered, 33 in texts of more than 2**20 pieces. Runs of equal ones are
    numbered by a look at the LOOK_BACK before; a text with longer runs goes run by run, so the work grows with the text alone.
    """
    plain = F.transform(kmers, lambda h: F.xxhash64(h, F.lit(0)))
    both = lambda pos, n: F.shiftleft(pos, 31).bitwiseOR(n)

    def repeated(low: int) -> Column:
        """position and number of occurrence of each k-mer, by position; positions take the `low` lower bits."""
        at = lambda x: x.bitwiseAND(F.lit((1 << low) - 1))

        def numbered(s: Column) -> Column:
            differs = lambda x, j, back: F.coalesce(F.shiftright(F.get(s, j - back), low) != F.shiftright(x, low), F.lit(True))

            def near(x: Column, j: Column) -> Column:
                n = F.when(differs(x, j, 1), both(at(x), F.lit(0).cast("long")))
                for back in range(2, LOOK_BACK + 1):
                    n = n.when(differs(x, j, back), both(at(x), F.lit(back - 1).cast("long")))
                return n.otherwise(F.lit(-1).cast("long"))

            def run(starts: Column) -> Column:
                def of_run(a: Column, q: Column) -> Column:
                    end = F.coalesce(F.get(starts, q + 1), F.size(s)) - 1
                    return F.transform(F.sequence(a, end), lambda j: both(at(s[j]), (j - a).cast("long")))

                return F.sort_array(F.flatten(F.transform(starts, of_run)))

            starts = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda j: differs(s[j], j, 1))
            return _let(F.sort_array(F.transform(s, near)), lambda n: F.when(n[0] >= 0, n).otherwise(_let(starts, run)))

        packed = F.transform(kmers, lambda h, i: h.bitwiseAND(F.lit(-(1 << low))).bitwiseOR(i.cast("long")))
        return _let(F.sort_array(packed), numbered)

    numbers = F.when(F.size(kmers) <= 1 << 20, repeated(20)).otherwise(repeated(31))
    told = _let(numbers, lambda n: F.transform(kmers, lambda h, i: F.xxhash64(h, n[i].bitwiseAND(F.lit((1 << 31) - 1)).cast("int"))))
    return F.when(F.size(F.array_distinct(kmers)) == F.size(kmers), plain).otherwise(told)


def _draws(m: Column, rounds: Column, bits: int, place: int, turn: int) -> Column:
    """array<bigint>, ascending: the arrivals of k-mers m[i] under all permutations in rounds 0, 1, ..., and a mark before
    those of each permutation.

    From above: permutation, round (`turn` bits), time within the round, i + 1 (`place` bits; 0: a mark). A k-mer arrives
    Poisson(1) times a round, each time under a permutation drawn by hash; so its first arrivals under the 2**bits
    permutations are independent of each other. With 16 bits of `turn` the bits of a hash that are its time need not be moved, so
    the hash is worked out once.
    """
    permutation, time = -(1 << (64 - bits)), (1 << (64 - bits - turn)) - (1 << place)

    def of_round(r: Column) -> Column:
        def arrivals(g: Column, i: Column) -> Column:
            def one(c: int) -> Column:
                v = F.xxhash64(g, r, F.lit(c))  # worked out at each use
                kept = v.bitwiseAND(F.lit(permutation | time)) if turn == 16 else v.bitwiseAND(F.lit(permutation)).bitwiseOR(F.shiftleft(v, 16 - turn).bitwiseAND(F.lit(time)))
                drawn = kept.bitwiseOR(i + 1)
                return drawn.bitwiseOR(F.shiftleft(r, 64 - bits - turn)) if turn else drawn

            u = F.xxhash64(g, r).bitwiseAND(F.lit((1 << 32) - 1))
            n = F.when(u < POISSON[0], F.lit(None))
            for count, bound in enumerate(POISSON[1:], 1):
                n = n.when(u < bound, F.array(*[one(c) for c in range(1, count + 1)]))
            return n.otherwise(F.array(*[one(c) for c in range(1, MOST_HITS + 1)]))

        return F.flatten(F.filter(F.transform(m, arrivals), lambda x: x.isNotNull()))

    marks = F.array(*[F.lit(j << (64 - bits)).cast("long") for j in range(-(1 << (bits - 1)), 1 << (bits - 1))])
    return F.sort_array(F.concat(marks, F.flatten(F.transform(F.sequence(F.lit(0).cast("long"), rounds - 1), of_round))))


def permuted_minhash(text: Column, k: int = K, bits: int = BIN_BITS) -> Column:
    """array<int>: under each of 2**bits permutations one entry (permutation * 65536 + 16-bit hash of its tuple), ascending.

    K-mers are k consecutive pieces, numbered by occurrence. Each permutation has its own hash of every k-mer, independent of
    the others: the time of its first arrival. The two least of the whole text are taken, put in the order in which they
    stand in the text, and hashed as a tuple. Arrivals are drawn round by round only as far as the two least can lie: about
    DRAWS a permutation, and AGAIN or AGAIN_MANY times as many for a text where a permutation has not met two k-mers by then. A text of one
    k-mer has it under all permutations. Fewer than k pieces: one k-mer of all. Empty text: no entries.
    """
    permutations = 1 << bits
    # from this size on one round is enough, so positions take the bits of the round
    large = AGAIN * DRAWS * permutations

    def pairs(m: Column, times: Column, place: int, turn: int) -> Column:
        """slot, one and two: the places of the two least k-mers under each permutation, -1 or null where too few have arrived."""
        of = lambda x: (x.bitwiseAND(F.lit((1 << place) - 1)) - 1).cast("int")

        def found(s: Column) -> Column:
            def pair(starts: Column) -> Column:
                def entry(a: Column, q: Column) -> Column:
                    one, next_one = of(F.get(s, a + 1)), of(F.get(s, a + 2))
                    end = F.coalesce(F.get(starts, q + 1), F.size(s))
                    later = _let(one, lambda one: of(F.get(F.filter(F.slice(s, a + 2, end - a - 1), lambda y: of(y) != one), F.lit(0))))
                    return F.struct(q.alias("slot"), one.alias("one"), F.when((a + 2 < end) & (next_one != one), next_one).otherwise(later).alias("two"))

                return F.transform(starts, entry)

            free = F.lit((1 << (64 - bits)) - 1)
            return _let(F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda j: s[j].bitwiseAND(free) == 0), pair)

        rounds = F.ceil(times * (DRAWS * permutations) / F.size(m))
        return _let(_draws(m, rounds, bits, place, turn), found)

    def tuples(m: Column) -> Column:
        low = lambda h: h.bitwiseAND(F.lit(65535)).cast("int")
        of = lambda i: F.get(m, i)

        def value(x: Column) -> Column:
            both = F.xxhash64(of(F.least(x["one"], x["two"])), of(F.greatest(x["one"], x["two"])))
            return (x["slot"] * 65536 + low(F.when(x["two"].isNull(), F.xxhash64(of(x["one"]))).otherwise(both))).cast("int")

        whole = lambda p: F.forall(p, lambda x: (x["one"] >= 0) & x["two"].isNotNull())
        sole = F.transform(F.sequence(F.lit(0), F.lit(permutations - 1)), lambda j: (j * 65536 + low(F.xxhash64(m[0]))).cast("int"))
        small = {"place": large.bit_length(), "turn": 16}
        again = F.when(F.size(m) < MANY, AGAIN).otherwise(AGAIN_MANY)
        some = _let(pairs(m, F.lit(1), **small), lambda p: F.when(whole(p), p).otherwise(pairs(m, again, **small)))
        found = F.when(F.size(m) < large, some).otherwise(pairs(m, F.lit(1), place=31, turn=0))
        return F.when(F.size(m) == 1, sole).otherwise(F.transform(found, value))

    def marked(hashes: Column) -> Column:
        kmers = F.transform(F.sequence(F.lit(0), F.greatest(F.size(hashes) - k, F.lit(0))), lambda i: F.xxhash64(*[F.get(hashes, i + j) for j in range(k)]))
        return F.when(F.size(hashes) == 0, F.array().cast("array<int>")).otherwise(_let(kmers, lambda x: _let(_marks(x), tuples)))

    return _let(F.transform(F.regexp_extract_all(text, F.lit(PIECE), F.lit(0)), lambda x: F.xxhash64(x)), marked)


def as_text(marks: Column) -> Column:
    """Six hexadecimal digits an entry: two of the bin, four of the tuple."""
    return F.array_join(F.transform(marks, lambda x: F.lower(F.lpad(F.hex(x), 6, "0"))), "")


def likeness(a: Column, b: Column) -> Column:
    """Share of equal entries among the bins that either fingerprint fills; 1 for two empty texts."""
    bins = lambda x: F.transform(x, lambda v: F.shiftright(v, 16))
    filled = F.size(F.array_union(bins(a), bins(b)))
    return F.when(filled == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a, b)) / filled)


def _cut(keys: DataFrame, rows: int) -> list[DataFrame]:
    """Tables (cell, by_id, low, width, parts, base) of the cells to cut, a table a level; keys: doc_id, hash.

    Cell 0 holds the documents without a doc_id, cell 1 the others. A cell of more than 2 * rows documents is cut into equal widths of
    doc_id, or of the hash where all have one doc_id, until none is left but copies of one row. So a far doc_id leaves
    the others cut as finely as without it. A table has at most as many rows as there are documents / (2 * rows).
    """
    levels, base = [], 2
    while True:
        seen = _placed(keys, levels).groupBy("__tl_cell").agg(F.count(F.lit(1)).alias("n"), *[f(F.col(c).cast("double")).alias(f"{c}_{f.__name__}") for f in (F.min, F.max) for c in ("doc_id", "__tl_hash")])
        by_id = F.coalesce(F.col("doc_id_min") < F.col("doc_id_max"), F.lit(False))
        ends = [F.when(by_id, F.col(f"doc_id_{f}")).otherwise(F.col(f"__tl_hash_{f}")) for f in ("min", "max")]
        parts = F.greatest(F.ceil(F.col("n") / rows), F.lit(LEAST_PARTS)).cast("long")
        heavy = seen.filter(F.col("n") > 2 * rows).select("__tl_cell", by_id.alias("by_id"), ends[0].alias("low"), ((ends[1] - ends[0]) / parts).alias("width"), parts.alias("parts")).filter("width > 0")
        before = F.sum("parts").over(Window.orderBy("__tl_cell")) - F.col("parts")
        heavy = staged(heavy.withColumn("base", before + base), "next-cells")
        added = heavy.agg(F.sum("parts")).first()[0]
        if not added:
            return levels
        levels.append(heavy)
        base += added


def _placed(keys: DataFrame, levels: list[DataFrame]) -> DataFrame:
    """keys (doc_id, __tl_hash and others) with __tl_cell."""
    out = keys.withColumn("__tl_cell", F.col("doc_id").isNotNull().cast("long"))
    for level in levels:
        cut = F.broadcast(level.select("__tl_cell", *[F.col(c).alias(f"__tl_{c}") for c in ("by_id", "low", "width", "parts", "base")]))
        value = F.when(F.col("__tl_by_id"), F.col("doc_id").cast("double")).otherwise(F.col("__tl_hash").cast("double"))
        part = F.least(F.floor((value - F.col("__tl_low")) / F.col("__tl_width")), F.col("__tl_parts") - 1)
        out = out.join(cut, "__tl_cell", "left").withColumn("__tl_cell", F.coalesce(F.col("__tl_base") + part, "__tl_cell")).select(*keys.columns, "__tl_cell")
    return out


def with_next(docs: DataFrame, carried: list[str]) -> DataFrame:
    """docs (doc_id, text and `carried` columns) with `next`, a struct of the text and carried columns of the following
    document by doc_id, null first, equal ones by a hash of the text; after the last comes the first.

    Documents go to cells of neighbours in that order, and the first of each cell also to the cell before,
    so each text is shuffled once and no task sees more than a few cells, however the doc_ids lie. The table of cells has at most
    about LEAST_PARTS * MOST_CELLS rows, whatever the number of documents, so it may be broadcast.
    """
    docs = docs.withColumn("__tl_hash", F.xxhash64("text"))
    keys = staged(docs.select("doc_id", "__tl_hash"), "next-keys")
    levels = _cut(keys, max(CELL_ROWS, keys.count() // MOST_CELLS))
    every = Window.orderBy("__tl_first")
    edges = _placed(keys, levels).groupBy("__tl_cell").agg(F.min(F.struct("doc_id", "__tl_hash")).alias("__tl_first"))
    edges = edges.withColumn("__tl_before", F.coalesce(F.lag("__tl_cell").over(every), F.last("__tl_cell").over(every.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))))
    met = _placed(docs, levels).join(F.broadcast(staged(edges, "next-firsts")), "__tl_cell")
    own = F.struct(F.col("__tl_cell").alias("cell"), F.lit(0).alias("guest"))
    is_first = F.col("doc_id").eqNullSafe(F.col("__tl_first.doc_id")) & (F.col("__tl_hash") == F.col("__tl_first.__tl_hash"))
    guest = F.when(is_first, F.struct(F.col("__tl_before").alias("cell"), F.lit(1).alias("guest")))
    dealt = met.withColumn("__tl_at", F.explode(F.filter(F.array(own, guest), lambda x: x.isNotNull()))).withColumn("__tl_cell", F.col("__tl_at.cell")).withColumn("__tl_guest", F.col("__tl_at.guest"))
    order = Window.partitionBy("__tl_cell").orderBy("__tl_guest", F.col("doc_id").asc_nulls_first(), "__tl_hash")
    out = dealt.withColumn("next", F.lead(F.struct("text", *carried)).over(order)).filter("__tl_guest = 0")
    return out.select(*[c for c in docs.columns if c != "__tl_hash"], "next")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every document.

    edited: the text with its last floor(n_chars / 2) code points replaced by the first as many (or
    all) of the next document. Null text counts as empty. Repeated rows follow one another. An empty
    table gives an empty result; a sole document is its own next.
    """
    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    marked = with_next(read.withColumn("marks", permuted_minhash(F.col("text"))), ["marks"])
    half = F.floor(F.length("text") / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.length("text") - half), F.substring(F.col("next.text"), F.lit(1), half))
    changed = marked.select("doc_id", F.length("text").cast("long").alias("n_chars"), "marks", F.col("next.marks").alias("next_marks"), edited.alias("edited"))
    changed = changed.withColumn("edited_marks", permuted_minhash(F.col("edited")))
    return changed.select(
        "doc_id",
        "n_chars",
        F.sha2("edited", 256).alias("edited_sha256"),
        as_text(F.col("marks")).alias("fingerprint"),
        as_text(F.col("edited_marks")).alias("edited_fingerprint"),
        likeness(F.col("marks"), F.col("edited_marks")).alias("near_edited"),
        likeness(F.col("marks"), F.col("next_marks")).alias("near_next"),
    )
