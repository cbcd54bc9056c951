"""Queries of the methods, their variants, baselines and measures."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trusslab.graph.basket_blocks import basket_edges
from trusslab.graph.from_tables import GRAPHS, baskets_sent, user_10min_around
from trusslab.graph.layout import to_rows
from trusslab.graph.schema import RUNS
from trusslab.measure import counters, runs
from trusslab.peel.driver import Rounds, baseline_serial, k_truss
from trusslab.peel.filter import narrow_support, support_plus_two
from trusslab.plans.planner import wedge_counts
from trusslab.plans.staging import discard, staged
from trusslab.queries import sql
from trusslab.search.decompose import truss_decomposition, truss_groups, truss_profile
from trusslab.search.kmax import certify_kmax, find_kmax
from trusslab.sources.tables import read_table
from trusslab.support import baselines, blocked, local, masked, point, row_credit, striped
from trusslab.support.dispatch import kernel

Query = Callable[[SparkSession, str], DataFrame]
FOUND: dict[str, tuple[Query, str | None]] = {}


def add(name: str, query: Query, oracle: str | None = None) -> None:
    FOUND[name] = (query, oracle)


def _over(graph: str, use: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: use(striped.staged_graph(GRAPHS[graph](spark, sf_dir), graph))


SUPPORTS: dict[str, tuple[str, Callable[[DataFrame], DataFrame]]] = {
    "support_row_credit_copart": ("copart", row_credit.support_row_credit),
    "support_row_credit_copart_join": ("copart", row_credit.support_row_credit_join),
    "support_row_credit_copart_unfused": ("copart", row_credit.support_row_credit_unfused),
    "support_row_credit_copart_maxsweep": ("copart", lambda e: row_credit.support_row_credit(e, "max")),
    "support_row_credit_copart_midsweep": ("copart", lambda e: row_credit.support_row_credit(e, "mid")),
    "support_row_credit_copart_late_end": ("copart", lambda e: row_credit.support_row_credit(e, early_end=False)),
    "support_row_credit_user10_local": ("user_10min", lambda e: local.support_local(e, 128)),
    "support_row_credit_user10_local_1024": ("user_10min", lambda e: local.support_local(e, 1024)),
    "support_degree_order_tripartite": ("tripartite", kernel("row_credit_degree")),
    "support_masked_user10": ("user_10min", striped.support_striped),  # the masked product by blocks
    "support_product_mask_user10": ("user_10min", masked.support_product_then_mask),
    "support_blocked_tripartite": ("tripartite", lambda e: blocked.support_blocked(e, 3)),
    "support_blocked_copart": ("copart", lambda e: blocked.support_blocked(e, 3)),
    "support_incidence_page": ("page_nav", baselines.support_incidence),
    "support_vertex_messages_page": ("page_nav", baselines.support_vertex_messages),
}
for _name, (_graph, _use) in SUPPORTS.items():
    add(_name, _over(_graph, _use), sql.support(_graph))

add(
    "support_quadrants_copart",
    _over("copart", lambda e: blocked.support_quadrants(e, 1000)),
    sql.support("copart", "SELECT CASE WHEN dst < 1000 THEN 'TL' WHEN src >= 1000 THEN 'BR' ELSE 'TR' END AS quadrant, src, dst, support FROM s"),
)
add(
    "quadrant_terms_copart",
    _over("copart", lambda e: blocked.quadrant_terms(e, 1000).groupBy("quadrant", "term").agg(F.sum("credit").alias("credits"))),
    sql.support("copart", "SELECT CASE WHEN dst < 1000 THEN 'TL' WHEN src >= 1000 THEN 'BR' ELSE 'TR' END AS quadrant, CASE WHEN w < 1000 THEN 1 ELSE 2 END AS term, count(*)::BIGINT AS credits FROM (SELECT a AS src, b AS dst, c AS w FROM t UNION ALL SELECT a, c, b FROM t UNION ALL SELECT b, c, a FROM t) x GROUP BY 1, 2"),
)
add(
    "support_parts_copart",
    _over("copart", lambda e: striped.support_striped(e, parts=True)),
    sql.support(
        "copart",
        "SELECT e.src, e.dst, coalesce(low, 0)::BIGINT AS low, coalesce(mid, 0)::BIGINT AS mid, coalesce(high, 0)::BIGINT AS high FROM e LEFT JOIN (SELECT b AS src, c AS dst, count(*) AS low FROM t GROUP BY 1, 2) x USING (src, dst) LEFT JOIN (SELECT a AS src, c AS dst, count(*) AS mid FROM t GROUP BY 1, 2) y USING (src, dst) LEFT JOIN (SELECT a AS src, b AS dst, count(*) AS high FROM t GROUP BY 1, 2) z USING (src, dst)",
    ),
)
add("support_prefix_copart", _over("copart", lambda e: row_credit.support_prefix(e, 1000)), sql.support("copart", more=" WHERE x.src < 1000"))
add("support_plus_two_page", _over("page_nav", lambda e: support_plus_two(masked.support_masked(e))), sql.support("page_nav", "SELECT src, dst, support, support + 2 AS support_plus_two FROM s"))
add("support_narrow_page", _over("page_nav", lambda e: narrow_support(masked.support_masked(e), 8).withColumn("support", F.col("support").cast("long"))), sql.support("page_nav"))

PAIRS = ((0, 1), (3, 7), (10, 140), (25, 26), (60, 149), (0, 5000))


def _points(use: Callable[[DataFrame, int, int], DataFrame]) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = staged(user_10min_around(spark, sf_dir, sorted({v for pair in PAIRS for v in pair})), "around")
        out = use(e, *PAIRS[0])
        for u, v in PAIRS[1:]:
            out = out.unionByName(use(e, u, v))
        return out

    return query


_VALUES = ", ".join(f"({u}, {v})" for u, v in PAIRS)
add("edge_support_points", _points(point.edge_support), sql.support("user_10min", f"SELECT src, dst, support FROM s WHERE (src, dst) IN ({_VALUES})"))
add(
    "path2_points",
    _points(point.path2_count),
    f"WITH {sql.graph('user_10min')}, y AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e), q(u, v) AS (VALUES {_VALUES}) SELECT u::BIGINT AS u, v::BIGINT AS v, (SELECT count(*) FROM y a JOIN y b ON a.dst = b.dst WHERE a.src = q.u AND b.src = q.v)::BIGINT AS paths FROM q",
)


def _triangles(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = basket_edges(baskets_sent(spark, sf_dir))
    found = striped.triangles_striped(edges, bounds=edges.bounds)
    discard(edges)
    return found


add("triangles_doc", _triangles, f"WITH {sql.graph('doc_sent')} {sql.triangles('e')}")
TOTALS = ("cosupp", "user_10min", "page_nav", "page_nav1", "doc_sent", "embed_cos", "fk_star", "turns")


def _totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in TOTALS:
        one = counters.triangle_total(row_credit.support_row_credit_join(striped.staged_graph(GRAPHS[name](spark, sf_dir), name))).select(F.lit(name).alias("graph"), "edges", "triangles", "max_support")
        out = one if out is None else out.unionByName(one)
    return out


add("triangle_totals_all", _totals, " UNION ALL ".join(f"SELECT '{n}' AS graph, edges, triangles, max_support FROM ({sql.support(n, 'SELECT count(*)::BIGINT AS edges, (sum(support) // 3)::BIGINT AS triangles, max(support) AS max_support FROM s')}) x" for n in TOTALS))

for _name, _graph, _k in (
    ("ktruss3_embed", "embed_cos", 3),
    ("ktruss4_copart", "copart", 4),
    ("ktruss5_copart", "copart", 5),
    ("ktruss4_tripartite", "tripartite", 4),
    ("ktruss4_cosupp", "cosupp", 4),
    ("ktruss3_user_hour", "user_hour", 3),
    ("ktruss3_page", "page_nav", 3),
    ("ktruss5_page", "page_nav", 5),
    ("ktruss_kmax_page", "page_nav", 8),
    ("ktruss_kmax_page1", "page_nav1", 29),
    ("ktruss_kmax_doc", "doc_sent", 65),
    ("ktruss_kmax_user10", "user_10min", 43),
    ("ktruss_kmax_copart", "copart", 13),
    ("ktruss_kmax_tripartite", "tripartite", 8),
):
    _options = {"schedule": "frontier", "kernel": "auto"} if _name == "ktruss_kmax_tripartite" else {"kernel": "auto"}
    add(_name, _over(_graph, lambda e, k=_k, o=_options: k_truss(e, k, canonical=True, **o)), sql.peel(_graph, _k))
add("ktruss2_star", _over("fk_star", lambda e: k_truss(e, 2)), sql.support("fk_star"))
for _name, _options in {
    "jacobi_masked": {"kernel": "masked"},
    "in_place": {"schedule": "in_place", "slices": 2},
    "frontier": {"schedule": "frontier", "kernel": "auto"},
    "unpacked": {"packing": "none"},
    "core_prefilter": {"prefilter": "core"},
    "vertex_messages": {"kernel": "vertex_messages"},
}.items():
    add(f"ktruss4_{_name}_copart", _over("copart", lambda e, o=_options: k_truss(e, 4, canonical=True, **o)), sql.peel("copart", 4))
add("ktruss4_serial_cosupp", _over("cosupp", lambda e: baseline_serial(e, 4)), sql.peel("cosupp", 4))

CERTIFIED = {"page_nav": 8, "page_nav1": 29, "doc_sent": 65, "cosupp": 5, "embed_cos": 3}


def _certified(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, k in CERTIFIED.items():
        one = certify_kmax(GRAPHS[name](spark, sf_dir), k).select(F.lit(name).alias("graph"), "k", "edges_at_k", "edges_above")
        out = one if out is None else out.unionByName(one)
    return out


add("ktruss_kmax_certificates", _certified, " UNION ALL ".join(f"SELECT '{n}' AS graph, {k}::BIGINT AS k, a AS edges_at_k, b AS edges_above FROM ({sql.peel(n, k, 'SELECT count(*)::BIGINT AS a FROM g')}) x, ({sql.peel(n, k + 1, 'SELECT count(*)::BIGINT AS b FROM g')}) y" for n, k in CERTIFIED.items()))
for _name, _k in (("page", 9), ("doc", 66)):
    _graph = {"page": "page_nav", "doc": "doc_sent"}[_name]
    add(f"ktruss_empty_above_kmax_{_name}", _over(_graph, lambda e, g=_graph, k=_k: k_truss(e, k, kernel="auto", canonical=True).agg(F.count(F.lit(1)).alias("edges")).select(F.lit(g).alias("graph"), F.lit(k).cast("long").alias("k"), "edges")), sql.peel(_graph, _k, f"SELECT '{_graph}' AS graph, {_k}::BIGINT AS k, count(*)::BIGINT AS edges FROM g"))

_PAGE_LEVELS = " UNION ALL ".join(f"SELECT src, dst, {k}::BIGINT AS k FROM ({sql.peel('page_nav', k)}) x{k}" for k in range(3, 10))
_TRUSSNESS = f"SELECT src, dst, max(k)::BIGINT AS trussness FROM (SELECT src, dst, 2::BIGINT AS k FROM ({sql.GRAPHS['page_nav']}) x2 UNION ALL {_PAGE_LEVELS}) l GROUP BY 1, 2"
add("trussness_page", _over("page_nav", truss_decomposition), _TRUSSNESS)
add(
    "truss_profile_page",
    _over("page_nav", lambda e: truss_profile(staged(truss_decomposition(e), "trussness"))),
    f"WITH h AS ({_TRUSSNESS}), ks AS (SELECT unnest(range(2, 9)) AS k) SELECT k::BIGINT AS k, (SELECT count(*) FROM h WHERE trussness >= k)::BIGINT AS edges, (SELECT count(DISTINCT v) FROM (SELECT src AS v FROM h WHERE trussness >= k UNION ALL SELECT dst FROM h WHERE trussness >= k) z)::BIGINT AS vertices FROM ks",
)
SMALL = ("cosupp", "page_nav", "embed_cos", "turns")


def _kmaxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = [(n, find_kmax(GRAPHS[n](spark, sf_dir), "gallop" if n == "page_nav" else "ascend")) for n in SMALL]
    return spark.range(1).select(F.inline(F.array(*[F.struct(F.lit(n).alias("graph"), F.lit(k).cast("long").alias("kmax")) for n, k in found])))


add("kmax_all_small", _kmaxes, " UNION ALL ".join(f"SELECT '{n}' AS graph, max(k)::BIGINT AS kmax FROM (SELECT 2 AS k UNION ALL " + " UNION ALL ".join(f"SELECT CASE WHEN n > 0 THEN {k} ELSE 0 END FROM ({sql.peel(n, k, 'SELECT count(*) AS n FROM g')}) y{k}" for k in range(3, 10)) + ") z" for n in SMALL))
add(
    "truss_groups_doc",
    _over("doc_sent", lambda e: truss_groups(k_truss(e, 4))),
    sql.peel("doc_sent", 4, ", gs AS (SELECT src AS u, dst AS v FROM g UNION ALL SELECT dst, src FROM g), r(u, v) AS (SELECT DISTINCT u, u FROM gs UNION SELECT r.u, gs.v FROM r JOIN gs ON gs.u = r.v) SELECT u AS vertex, min(v) AS \"group\" FROM r GROUP BY 1"),
)
add("degree_hist", _over("tripartite", counters.degree_histogram), f"WITH {sql.graph('tripartite')} SELECT degree, count(*)::BIGINT AS n FROM (SELECT v, count(*)::BIGINT AS degree FROM (SELECT src AS v FROM e UNION ALL SELECT dst FROM e) x GROUP BY 1) y GROUP BY 1")
add(
    "max_degree_bound",
    _over("user_10min", lambda e: counters.triangle_total(striped.support_striped(e)).select("max_support").join(counters.degree_histogram(e).agg(F.max("degree").alias("max_degree"))).withColumn("within", F.col("max_support") <= F.col("max_degree") - 1)),
    sql.support("user_10min", "SELECT max_support, max_degree, max_support <= max_degree - 1 AS within FROM (SELECT max(support) AS max_support FROM s) a, (SELECT max(n)::BIGINT AS max_degree FROM (SELECT count(*) AS n FROM (SELECT src AS v FROM e UNION ALL SELECT dst FROM e) x GROUP BY v) y) b"),
)
add(
    "wedge_count",
    _over("tripartite", wedge_counts),
    f"WITH {sql.graph('tripartite')}, u AS (SELECT v, sum(up) AS up, sum(dn) AS dn FROM (SELECT src AS v, 1 AS up, 0 AS dn FROM e UNION ALL SELECT dst, 0, 1 FROM e) x GROUP BY v) SELECT sum(up * (up - 1) // 2)::BIGINT AS wedges_min, sum(dn * (dn - 1) // 2)::BIGINT AS wedges_max, sum(up * dn)::BIGINT AS wedges_mid FROM u",
)
add("replication_cost", _over("copart", baselines.replication_cost), f"WITH {sql.graph('copart')}, c AS (SELECT count(*) AS n FROM e) SELECT f AS format, (n * m)::BIGINT AS n_rows FROM c, (VALUES ('upper triangle', 1), ('adjacency', 2), ('incidence', 2), ('adjacency and incidence', 4)) v(f, m)")


def rounds_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rounds = Rounds()
    k_truss(GRAPHS["cosupp"](spark, sf_dir), 4, rounds=rounds)
    return states(rounds.table(spark))


def states(rounds: DataFrame) -> DataFrame:
    """(round, edges_in, removed) as the SQL has them: a row for each state with edges, and 0 removed in the last, also if its round
    leaves nothing, as that emits no state."""
    return rounds.filter("edges_in > 0").select("round", "edges_in", F.when(F.col("removed") < F.col("edges_in"), F.col("removed")).otherwise(F.lit(0)).alias("removed"))


ROUNDS_SQL = sql.peel("cosupp", 4, ", n AS (SELECT it, count(*)::BIGINT AS n FROM p GROUP BY it) SELECT (it + 1)::BIGINT AS round, n AS edges_in, (n - coalesce(lead(n) OVER (ORDER BY it), n))::BIGINT AS removed FROM n")
add("rounds_cosupp", rounds_table, ROUNDS_SQL)

#: Runs read off the events: a day is a graph, an event type a kernel, an hour a variant, a value a time; one in fifty did not finish.
#: The odd 0.0003 keeps rates away from halves of the last digit.
RUNS_SQL = "r AS (SELECT 'events' AS workload, strftime(ts, '%Y-%m-%d') AS graph, event_type AS kernel, strftime(ts, '%H') AS variant, 4::BIGINT AS k, (CASE user_id % 4 WHEN 0 THEN 1 WHEN 1 THEN 2 WHEN 2 THEN 4 ELSE 8 END)::BIGINT AS threads, 1::BIGINT AS rounds, (400 * (1 + user_id % 1500) * (1 + day(ts) % 3))::BIGINT AS edges, (400 * (1 + user_id % 1500) * (1 + day(ts) % 3) * (1 + event_id % 5))::BIGINT AS swept, CASE WHEN event_id % 50 <> 0 THEN value + 1.0003::DOUBLE END AS millis FROM events)"
_RUNS = RUNS_SQL


def event_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    at, user = F.col("ts").cast("timestamp"), F.col("user_id")
    edges = 400 * (1 + user % 1500) * (1 + F.day(at) % 3)
    found = {
        "workload": F.lit("events"), "graph": F.date_format(at, "yyyy-MM-dd"), "kernel": F.col("event_type"), "variant": F.date_format(at, "HH"),
        "k": F.lit(4), "threads": F.when(user % 4 == 0, 1).when(user % 4 == 1, 2).when(user % 4 == 2, 4).otherwise(8), "rounds": F.lit(1),
        "edges": edges, "swept": edges * (1 + F.col("event_id") % 5), "millis": F.when(F.col("event_id") % 50 != 0, F.col("value") + 1.0003),
    }
    types = {f.name: f.dataType for f in RUNS.fields}
    return read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type", "value"]).select(*[c.cast(types[n]).alias(n) for n, c in found.items()])


def _runs(use: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: use(event_runs(spark, sf_dir))


def _rounded(df: DataFrame) -> DataFrame:
    return df.select(*[F.round(c, 6).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


add(
    "speedup_summary",
    _runs(lambda r: _rounded(runs.speedups(r, "purchase", "click"))),
    f"WITH {_RUNS}, m AS (SELECT graph, min(millis) AS a, max(edges) AS edges FROM r WHERE kernel = 'purchase' GROUP BY 1), o AS (SELECT graph, min(millis) AS b FROM r WHERE kernel = 'click' GROUP BY 1), x AS (SELECT CASE WHEN edges > 1000000 THEN 'large' ELSE 'small' END AS size_class, (b / a)::DOUBLE AS q FROM m JOIN o USING (graph) WHERE a IS NOT NULL AND b IS NOT NULL) SELECT coalesce(size_class, 'all') AS size_class, count(*)::BIGINT AS graphs, round(avg(q), 6) AS mean, round(exp(avg(ln(q))), 6) AS geo_mean, round(max(q), 6) AS greatest, round(min(q), 6) AS least, sum(CASE WHEN q < 1 THEN 1 ELSE 0 END)::BIGINT AS lost FROM x GROUP BY ROLLUP (size_class)",
)
add(
    "metps_summary",
    _runs(lambda r: _rounded(runs.with_metps(r).select("graph", "kernel", "variant", "metps_graph", "metps_swept"))),
    f"WITH {_RUNS} SELECT graph, kernel, variant, round(edges / (millis::DOUBLE / 1000) / 1e6, 6) AS metps_graph, round(swept / (millis::DOUBLE / 1000) / 1e6, 6) AS metps_swept FROM r",
)
add("best_of_options", _runs(lambda r: runs.best_of(r).select("graph", "kernel", "variant")), f"WITH {_RUNS} SELECT graph, kernel, arg_min(variant, (coalesce(millis::DOUBLE, 1e18), variant)) AS variant FROM r GROUP BY 1, 2")
add("scaling_summary", _runs(lambda r: _rounded(runs.scaling(r))), f"WITH {_RUNS}, o AS (SELECT graph, kernel, min(millis) AS one FROM r WHERE threads = 1 GROUP BY 1, 2) SELECT graph, kernel, threads::BIGINT AS threads, round(max(one)::DOUBLE / min(millis)::DOUBLE, 6) AS speedup FROM r JOIN o USING (graph, kernel) GROUP BY 1, 2, 3")
add(
    "trend_summary",
    _runs(lambda r: _rounded(runs.trend(r, "purchase", "click"))),
    f"WITH {_RUNS}, q AS (SELECT graph, kernel, max(edges / (millis::DOUBLE / 1000) / 1e6) AS m FROM r WHERE millis IS NOT NULL GROUP BY 1, 2), j AS (SELECT a.m AS x, b.m AS y FROM q a JOIN q b ON a.graph = b.graph AND a.kernel = 'purchase' AND b.kernel = 'click'), k AS (SELECT *, rank() OVER (ORDER BY x) AS rx, rank() OVER (ORDER BY y) AS ry FROM j) SELECT count(*)::BIGINT AS graphs, round(corr(log10(y), log10(x)), 6) AS log_corr, round(corr(ry, rx), 6) AS rank_corr FROM k",
)


def _merge_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = to_rows(staged(GRAPHS["page_nav"](spark, sf_dir), "page_nav"))
    met = rows.select("src", F.explode("nbrs").alias("dst"), "nbrs").join(rows.select(F.col("src").alias("dst"), F.col("nbrs").alias("other")), "dst")
    return met.select("src", "dst", counters.merge_steps("nbrs", "other").alias("steps"))


add("udf_pandas_merge_steps", _merge_steps)
