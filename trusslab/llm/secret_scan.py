"""Secret scans with corpus-wide ownership frequency, in JVM expressions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trusslab.llm.shared import staged

# The three base patterns (kind, pattern, group of the value, least length of the value).
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
KINDS = (("assign", ASSIGN, 2, 8), ("access", r"AKIA[A-Z0-9]{12,}", 0, 16), ("hex", r"[0-9a-f]{32,}", 0, 32))
#: Long tokens of mixed letters and digits: secrets only if their spread over owners says so.
LOOSE = r"[A-Za-z0-9+/_=-]{20,}"
LOOSE_DIGITS, LOOSE_LETTERS = 4, 4
#: A value with so many owners is a copied example, not a credential.
COPIED_OWNERS = 3
BLOCK = 256
#: Tasks that the occurrences of one value are dealt over, so that a value in a third of all documents is not one task's.
SALTS = 32


def _let(value: Column, use) -> Column:
    """use(value) with value worked out once."""
    return F.transform(F.array(value), use)[0]


def _prefix_sums(lengths: Column) -> Column:
    """Exclusive prefix sums of an array of ints, in blocks, so that long arrays are not copied once an entry."""
    empty = F.array().cast("array<bigint>")

    def scan(numbers: Column, start: Column) -> Column:
        first = F.struct(start.cast("long").alias("sum"), empty.alias("sums"))
        return F.aggregate(numbers, first, lambda a, x: F.struct((a["sum"] + x).alias("sum"), F.concat(a["sums"], F.array(a["sum"])).alias("sums")), lambda a: a["sums"])

    cut = F.transform(F.sequence(F.lit(0), F.floor((F.greatest(F.size(lengths), F.lit(1)) - 1) / BLOCK).cast("int")), lambda b: F.slice(lengths, b * BLOCK + 1, F.lit(BLOCK)))
    return _let(
        cut,
        lambda blocks: _let(
            scan(F.transform(blocks, lambda x: F.aggregate(x, F.lit(0).cast("long"), lambda a, y: a + y)), F.lit(0)),
            lambda starts: F.flatten(F.zip_with(blocks, starts, lambda x, s: scan(x, s))),
        ),
    )


def found_spans(text: Column, pattern: str, group: int, least: int) -> Column:
    """array<struct<start, end, value>> of the leftmost non-overlapping matches whose value is long enough; code points, end exclusive.

    Offsets come from the pieces between the matches, which the same expression splits off.
    """
    none = F.array().cast("array<struct<start:bigint,end:bigint,value:string>>")

    def spans(hits: Column) -> Column:
        pieces = F.slice(F.split(text, pattern, -1), F.lit(1), F.size(hits))
        steps = F.zip_with(pieces, hits, lambda p, h: F.length(p) + F.length(h))
        values = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else hits
        rows = F.zip_with(F.zip_with(_prefix_sums(steps), pieces, lambda s, p: s + F.length(p)), F.zip_with(hits, values, lambda h, v: F.struct(h.alias("hit"), v.alias("value"))), lambda s, h: F.struct(s.cast("long").alias("start"), (s + F.length(h["hit"])).cast("long").alias("end"), h["value"].alias("value")))
        return F.filter(rows, lambda r: F.length(r["value"]) >= least)

    return F.when(text.rlike(pattern), _let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), spans)).otherwise(none)


def candidates(docs: DataFrame, repository: Column, owner: Column) -> DataFrame:
    """A staged row a document: row, doc_id, owner, repository, spans (kind order, kind, start, end, value, hash).

    Kinds 0 to 2 are the base patterns, kind 3 the loose tokens that lie in none of their spans.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(owner.cast("string"), F.lit("")).alias("owner"), F.coalesce(repository.cast("string"), F.lit("")).alias("repository"), text.alias("text"))
    kinds = [*KINDS, ("loose", LOOSE, 0, 20)]
    for name, pattern, group, least in kinds:
        read = read.withColumn(name, found_spans(F.col("text"), pattern, group, least))
    read = read.withColumn(
        "loose",
        F.filter("loose", lambda x: (F.regexp_count(x["value"], F.lit("[0-9]")) >= LOOSE_DIGITS) & (F.regexp_count(x["value"], F.lit("[A-Za-z]")) >= LOOSE_LETTERS) & ~F.exists(F.concat("assign", "access", "hex"), lambda b: (b["start"] < x["end"]) & (x["start"] < b["end"]))),
    )

    def tag(rank: int, name: str) -> Column:
        return F.transform(name, lambda x: F.struct(x["start"].alias("start"), F.lit(rank).alias("rank"), F.lit(name).alias("kind"), x["end"].alias("end"), F.sha2(x["value"], 256).alias("hash")))

    tagged = [tag(i, name) for i, (name, *_) in enumerate(kinds)]
    return staged(read.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.xxhash64("text").alias("text_key"), "owner", "repository", F.array_sort(F.concat(*tagged)).alias("spans")), "secret-spans")


def ownership(found: DataFrame) -> DataFrame:
    """hash, n_owners, n_repositories, n_seen of every candidate value. Copies in one owner's repository meet before the
    shuffle, so a value in a third of all documents is a row an owner and task."""
    seen = found.select("owner", "repository", F.explode("spans.hash").alias("hash")).groupBy("hash", "owner", "repository").agg(F.count(F.lit(1)).alias("n"))
    by_owner = seen.groupBy("hash", "owner").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("r"))
    return by_owner.groupBy("hash").agg(F.count(F.lit(1)).alias("n_owners"), F.sum("r").alias("n_repositories"), F.sum("n").alias("n_seen"))


def _told(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def scan(docs: DataFrame, repository: Column | None = None, owner: Column | None = None, copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """row, doc_id, text_key, n_assign, n_access, n_hex, n_live, n_copied, base (spans as text), spans (as text), marks (array of structs).

    Base spans stay whatever their frequency; `live` of a mark says that its value has fewer than
    copied_owners owners. Loose tokens become spans only if live. A repository is a source in one
    language and its owner the source, unless told otherwise; null ones count as one of their own.
    Null or empty text: no spans. Repeated rows give equal results. Empty table: empty result.
    """
    found = candidates(docs, repository if repository is not None else F.concat_ws("/", F.col("source"), F.col("lang")), owner if owner is not None else F.col("source"))
    spread = ownership(found).select("hash", "n_owners", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    each = found.select("row", F.explode("spans").alias("span")).withColumn("hash", F.col("span.hash")).withColumn("salt", F.pmod(F.xxhash64("row"), F.lit(SALTS)).cast("int"))
    judged = each.join(spread, ["hash", "salt"]).withColumn("live", F.col("n_owners") < copied_owners)
    kept = judged.filter((F.col("span.rank") < len(KINDS)) | F.col("live"))
    marks = kept.groupBy("row").agg(F.array_sort(F.collect_list(F.struct(F.col("span.start").alias("start"), F.col("span.rank").alias("rank"), F.col("span.kind").alias("kind"), F.col("span.end").alias("end"), F.col("live"), F.col("n_owners")))).alias("marks"))
    none = F.array().cast(dict(marks.dtypes)["marks"])
    told = found.select("row", "doc_id", "text_key").join(marks, "row", "left").withColumn("marks", F.coalesce("marks", none))
    base = F.filter("marks", lambda x: x["rank"] < len(KINDS))
    count = lambda rank: F.size(F.filter("marks", lambda x: x["rank"] == rank)).cast("long")
    return told.select(
        "row",
        "doc_id",
        "text_key",
        *[count(i).alias(f"n_{name}") for i, (name, *_) in enumerate(KINDS)],
        F.size(F.filter("marks", lambda x: x["live"])).cast("long").alias("n_live"),
        F.size(F.filter("marks", lambda x: ~x["live"])).cast("long").alias("n_copied"),
        _told(base).alias("base"),
        _told(F.col("marks")).alias("spans"),
        "marks",
    )


def _blanked(text: Column, marks: Column, mask: str) -> Column:
    start = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))

    def step(a: Column, m: Column) -> Column:
        gap = F.substring(text, (a["at"] + 1).cast("int"), (m["start"] - a["at"]).cast("int"))
        return F.struct(F.greatest(a["at"], m["end"]).alias("at"), F.when(m["start"] >= a["at"], F.concat(a["out"], gap, F.lit(mask))).otherwise(a["out"]).alias("out"))

    return F.aggregate(marks, start, step, lambda a: F.concat(a["out"], F.substring(text, (a["at"] + 1).cast("int"), F.length(text))))


def redact(docs: DataFrame, copied_owners: int = COPIED_OWNERS, mask: str = "[SECRET]") -> DataFrame:
    """docs with every live secret's span replaced by the mask; all documents and columns stay, widely copied examples too.

    Only documents in which a pattern occurs are shuffled to meet their marks, by doc_id and a hash
    of the text; all others pass. Rows that agree in both get the same result.
    """
    live = scan(docs, copied_owners=copied_owners).filter("n_live > 0")
    marks = live.groupBy(F.col("doc_id").alias("__tl_id"), F.col("text_key").alias("__tl_key")).agg(F.first(F.filter("marks", lambda x: x["live"])).alias("__tl_marks"))
    pattern = "|".join(f"(?:{p})" for _, p, _, _ in KINDS) + f"|{LOOSE}"
    hit = F.coalesce(F.col("text").rlike(pattern), F.lit(False))
    met = docs.filter(hit).join(marks, F.col("doc_id").cast("long").eqNullSafe(F.col("__tl_id")) & (F.xxhash64("text") == F.col("__tl_key")), "left")
    text = F.when(F.col("__tl_marks").isNull(), F.col("text")).otherwise(_blanked(F.col("text"), F.col("__tl_marks"), mask))
    return met.select(*[text.alias("text") if c == "text" else F.col(c) for c in docs.columns]).unionByName(docs.filter(~hit))
