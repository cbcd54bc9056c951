"""The row-credit kernel: each triangle is found once, from the upper triangle alone, and credited to its three edges at once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trusslab.graph.layout import to_rows
from trusslab.support.credits import credit, three_credits, with_zeros


def triangles(edges: DataFrame, sweep: str = "min") -> DataFrame:
    """(a < b < c) of every triangle, found at its least, middle or greatest vertex.

    Two edges at that vertex are joined to a wedge, and the third edge is an inner equi-join: a mask
    applied at once, so pairs that are no edge never leave the task. Wedges: the sum over vertices
    of pairs of neighbours on that side, which is what the choice of sweep changes.
    """
    e = edges.select("src", "dst")
    if sweep == "min":
        wedges = e.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(e.select(F.col("src").alias("a"), F.col("dst").alias("c")), "a").filter("b < c")
        mask = e.select(F.col("src").alias("b"), F.col("dst").alias("c"))
        found = wedges.join(mask, ["b", "c"])
    elif sweep == "max":
        wedges = e.select(F.col("src").alias("a"), F.col("dst").alias("c")).join(e.select(F.col("src").alias("b"), F.col("dst").alias("c")), "c").filter("a < b")
        mask = e.select(F.col("src").alias("a"), F.col("dst").alias("b"))
        found = wedges.join(mask, ["a", "b"])
    elif sweep == "mid":
        wedges = e.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(e.select(F.col("src").alias("b"), F.col("dst").alias("c")), "b")
        mask = e.select(F.col("src").alias("a"), F.col("dst").alias("c"))
        found = wedges.join(mask, ["a", "c"])
    else:
        raise ValueError(f"sweep is min, mid or max, not {sweep!r}")
    return found.select("a", "b", "c")


def triangles_by_degree(directed: DataFrame) -> DataFrame:
    """Triangles of edges directed by (degree, id), with their vertices in order of id: wedges at the end of least degree."""
    e = directed.select(F.col("src").alias("x"), F.col("dst").alias("y"))
    wedges = e.join(e.select("x", F.col("y").alias("z")), "x").filter("y < z")
    both = e.select(F.least("x", "y").alias("y"), F.greatest("x", "y").alias("z"))
    found = wedges.join(both, ["y", "z"])
    three = F.array_sort(F.array("x", "y", "z"))
    return found.select(three.alias("t")).select(F.col("t")[0].alias("a"), F.col("t")[1].alias("b"), F.col("t")[2].alias("c"))


def support_row_credit_join(edges: DataFrame, sweep: str = "min") -> DataFrame:
    """Relational form: bounded memory whatever the degrees."""
    return with_zeros(edges, three_credits(triangles(edges, sweep)))


def row_pairs(rows: DataFrame, early_end: bool = True) -> DataFrame:
    """(i, j, common): for each stored (i, j), what row i has after j and row j has too.

    early_end: pairs of lists whose ranges don't meet are dropped before they are intersected.
    """
    each = rows.select(F.col("src").alias("i"), "nbrs", F.posexplode("nbrs").alias("pos", "j"))
    tails = each.select("i", "j", F.slice("nbrs", F.col("pos") + 2, F.greatest(F.size("nbrs") - F.col("pos") - 1, F.lit(0))).alias("tail")).filter(F.size("tail") > 0)
    met = tails.join(rows.select(F.col("src").alias("j"), F.col("nbrs").alias("other")), "j")
    if early_end:
        met = met.filter((F.col("tail")[0] <= F.element_at("other", -1)) & (F.col("other")[0] <= F.element_at("tail", -1)))
    return met.select("i", "j", F.array_intersect("tail", "other").alias("common")).filter(F.size("common") > 0)


def support_row_credit(edges: DataFrame, sweep: str = "min", early_end: bool = True) -> DataFrame:
    """Array form, fused: one pass over the pairs of rows gives all three credits of each triangle.

    For a match l in rows i and j: high to (i, j), once with the number of matches; mid to (i, l); low
    to (j, l). sweep="max" is the dual on the lower triangle (columns for rows).
    """
    if sweep not in ("min", "max"):
        return support_row_credit_join(edges, sweep)
    own = edges.select("src", "dst") if sweep == "min" else edges.select((-F.col("dst")).alias("src"), (-F.col("src")).alias("dst"))
    i, j = F.col("i"), F.col("j")
    high = F.array(credit(i, j, F.size("common")))
    mid = F.transform("common", lambda x: credit(i, x))
    low = F.transform("common", lambda x: credit(j, x))
    given = row_pairs(to_rows(own), early_end).select(F.inline(F.concat(high, mid, low)))
    if sweep == "max":
        given = given.select((-F.col("dst")).alias("src"), (-F.col("src")).alias("dst"), "credit")
    return with_zeros(edges, given)


def support_row_credit_unfused(edges: DataFrame) -> DataFrame:
    """The two updates one after the other: the row's own (high and mid), and the rows' below (low); each reads the rows anew."""
    i, j = F.col("i"), F.col("j")
    row = row_pairs(to_rows(edges)).select(F.inline(F.concat(F.array(credit(i, j, F.size("common"))), F.transform("common", lambda x: credit(i, x)))))
    below = triangles(edges).select(F.col("b").alias("src"), F.col("c").alias("dst"), F.lit(1).cast("long").alias("credit"))
    return with_zeros(edges, row.unionByName(below))


def support_parts(edges: DataFrame) -> DataFrame:
    """(src, dst, low, mid, high): support by where the third vertex lies: before, between or after the ends."""
    a, b, c = F.col("a"), F.col("b"), F.col("c")
    part = lambda s, d, name: F.struct(s.alias("src"), d.alias("dst"), *[F.lit(int(name == n)).cast("long").alias(n) for n in ("low", "mid", "high")])
    given = triangles(edges).select(F.inline(F.array(part(a, b, "high"), part(a, c, "mid"), part(b, c, "low"))))
    summed = given.groupBy("src", "dst").agg(*[F.sum(n).alias(n) for n in ("low", "mid", "high")])
    return edges.select("src", "dst").join(summed, ["src", "dst"], "left").select("src", "dst", *[F.coalesce(n, F.lit(0)).cast("long").alias(n) for n in ("low", "mid", "high")])


def support_prefix(edges: DataFrame, r: int) -> DataFrame:
    """The state of the sweep before row r: rows below r are complete, the others hold what those rows gave them."""
    return with_zeros(edges, three_credits(triangles(edges).filter(F.col("a") < r)))
