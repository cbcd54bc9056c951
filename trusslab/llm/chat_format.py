"""Chat formatting in budgeted, turn-aligned windows, in JVM expressions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trusslab.llm.shared import prefix_within, staged, word_count

# The template's control strings, and the tails that follow an opener in any of them.
TURN, ROLE, TEXT, END = "<s>", "[INST] ", " [/INST]", "</s>"
OPENERS, TAILS = r"[<\[]", r"/?s>|/?INST\]|</?SYS>>"
#: Tokens of the markers of a turn.
TURN_TOKENS = 4
BUDGET, HISTORY = 1024, 256
#: Turns of a conversation in one cell of the prefix sums.
CELL_TURNS = 1 << 12


def escaped(text: Column) -> Column:
    """text with a backslash more after the opener of each control string; escaped ones get one more, so it is reversible."""
    return F.regexp_replace(text, rf"({OPENERS})(\\*)({TAILS})", r"$1\\$2$3")


def unescaped(text: Column) -> Column:
    return F.regexp_replace(text, rf"({OPENERS})\\(\\*)({TAILS})", "$1$2$3")


def spans(turns: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """A row for each turn of each window: conv_id, span, part, place, role, text.

    part 0: the system turn retained; 1: history repeated; 2: turns new to this window. A turn's
    window is its prefix sum of tokens divided by the stride (budget less history, and not below a
    quarter of the budget); windows are turn-aligned, so one ends with the turn that crosses its
    end. The turns of the window before that lie within `history` tokens before this window's first
    turn are repeated. A first turn of role system stands in front of every window.
    Null roles and texts count as empty; rows of one turn stand by role and text; a null conv_id is a
    conversation; repeated rows are turns of their own.
    """
    stride = max(budget - history, budget // 4, 1)
    history = min(history, stride)
    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.withColumn("tokens", word_count(F.col("text")) + TURN_TOKENS).withColumn("conv", F.coalesce(F.col("conv_id").cast("string"), F.lit("null"))).withColumn("cell", F.coalesce(F.floor(F.col("turn") / CELL_TURNS), F.lit(-1)))
    rows = staged(rows, "chat-turns")
    order = ["turn", "role", "text"]
    placed = prefix_within(rows, ["conv"], "cell", order, "tokens", "before").drop("cell", "tokens")
    placed = staged(placed.withColumn("span", F.floor(F.col("before") / stride)), "chat-spans")
    starts = placed.groupBy("conv", "span").agg(F.min("before").alias("start"))
    by_span = Window.partitionBy("conv").orderBy("span")
    starts = starts.withColumn("next_span", F.lead("span").over(by_span)).withColumn("next_start", F.lead("start").over(by_span))
    met = placed.join(starts, ["conv", "span"])
    own = F.struct(F.col("span"), F.lit(2).alias("part"))
    again = F.when((F.col("next_start") - F.col("before") <= history) & ~((F.col("before") == 0) & (F.col("role") == "system")), F.struct(F.col("next_span").alias("span"), F.lit(1).alias("part")))
    dealt = met.withColumn("to", F.explode(F.filter(F.array(own, again), lambda x: x.isNotNull())))
    dealt = dealt.select("conv", "conv_id", F.col("to.span").alias("span"), F.col("to.part").alias("part"), F.col("before").alias("place"), "role", "text")
    system = placed.filter((F.col("before") == 0) & (F.col("role") == "system")).select("conv", "conv_id", F.lit(0).alias("part"), F.col("before").alias("place"), "role", "text")
    later = starts.filter("span > 0").select("conv", "span")
    retained = later.join(system, "conv").select("conv", "conv_id", "span", "part", "place", "role", "text")
    return dealt.unionByName(retained)


def format_chats(turns: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """conv_id, span, formatted, n_repeated, loss (array<struct<start, end>>, code points) of each window of each conversation.

    formatted: each turn as <s>[INST] role [/INST]text</s> with role and text escaped. The first
    n_repeated turns are the retained system turn and the repeated history. loss covers the text of
    each assistant turn that is new to the window, so no target is trained on twice. A window holds
    about a budget of tokens, so it is gathered in one row; a conversation is not.
    """
    rendered = spans(turns, budget, history).withColumn("head", F.concat(F.lit(TURN + ROLE), escaped(F.col("role")), F.lit(TEXT))).withColumn("body", escaped(F.col("text")))
    turn = F.struct("part", "place", "role", "head", "body")
    windows = rendered.groupBy("conv", "span").agg(F.first("conv_id").alias("conv_id"), F.array_sort(F.collect_list(turn)).alias("turns"))
    size = lambda x: F.length(x["head"]) + F.length(x["body"]) + len(END)
    step = lambda a, x: F.struct(
        (a["at"] + size(x)).cast("long").alias("at"),
        F.when((x["part"] == 2) & (x["role"] == "assistant"), F.concat(a["loss"], F.array(F.struct((a["at"] + F.length(x["head"])).cast("long").alias("start"), (a["at"] + F.length(x["head"]) + F.length(x["body"])).cast("long").alias("end"))))).otherwise(a["loss"]).alias("loss"),
    )
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,end:bigint>>").alias("loss"))
    return windows.select(
        "conv_id",
        "span",
        F.array_join(F.transform("turns", lambda x: F.concat(x["head"], x["body"], F.lit(END))), "").alias("formatted"),
        F.size(F.filter("turns", lambda x: x["part"] < 2)).alias("n_repeated"),
        F.aggregate("turns", start, step, lambda a: a["loss"]).alias("loss"),
    )


def read_back(windows: DataFrame) -> DataFrame:
    """conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars of each conversation, parsed out of its windows."""
    parts = F.split("formatted", r"</s>", -1)
    parts = F.slice(parts, F.col("n_repeated") + 1, F.greatest(F.size(parts) - 1 - F.col("n_repeated"), F.lit(0)))
    head = rf"^<s>\[INST\] ((?s).*?) \[/INST\]((?s).*)$"
    turns = F.transform(parts, lambda x: F.concat(unescaped(F.regexp_extract(x, head, 1)), F.lit("\n"), unescaped(F.regexp_extract(x, head, 2)), F.lit("\n")))
    loss = F.transform("loss", lambda m: unescaped(F.substring("formatted", (m["start"] + 1).cast("int"), (m["end"] - m["start"]).cast("int"))))
    read = windows.select("conv_id", F.struct("span", F.size(parts).alias("n"), F.array_join(turns, "").alias("turns"), F.array_join(loss, "").alias("loss"), F.length("formatted").alias("chars")).alias("w"))
    whole = read.groupBy("conv_id").agg(F.array_sort(F.collect_list("w")).alias("w"))
    total = lambda name: F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + x[name])
    joined = lambda name: F.array_join(F.transform("w", lambda x: x[name]), "")
    return whole.select("conv_id", total("n").alias("n_turns"), F.sha2(joined("turns"), 256).alias("turns_sha256"), F.length(joined("loss")).cast("long").alias("loss_chars"), F.sha2(joined("loss"), 256).alias("loss_sha256"), total("chars").alias("formatted_chars"))
