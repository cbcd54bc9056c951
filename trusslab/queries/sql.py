"""DuckDB SQL of the graphs, of support and of peeling."""

from __future__ import annotations


def _basket(rows: str, keys: str, least: int = 1) -> str:
    using = ", ".join(keys.split())
    having = f" HAVING count(*) >= {least}" if least > 1 else ""
    return f"SELECT a.m AS src, b.m AS dst FROM (SELECT DISTINCT {using}, m FROM ({rows}) r0) a JOIN (SELECT DISTINCT {using}, m FROM ({rows}) r1) b USING ({using}) WHERE a.m < b.m GROUP BY 1, 2{having}"


SALES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
LINKS = "SELECT page_id AS m, unnest(regexp_extract_all(html, '<a href=\"(/[^\"]*)\"', 1)) AS t FROM pages"
GRAPHS = {
    "copart": _basket("SELECT l_orderkey AS k, l_partkey AS m FROM lineitem", "k"),
    "cosupp": _basket("SELECT l_orderkey AS k, l_suppkey AS m FROM lineitem", "k", 30),
    "tripartite": f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (SELECT 3 * o_custkey AS a, 3 * l_partkey + 1 AS b FROM {SALES} UNION ALL SELECT 3 * o_custkey, 3 * l_suppkey + 2 FROM {SALES} UNION ALL SELECT 3 * l_partkey + 1, 3 * l_suppkey + 2 FROM {SALES}) x",
    "user_10min": _basket("SELECT time_bucket(interval '10 minutes', ts) AS k, user_id AS m FROM events", "k"),
    "user_hour": _basket("SELECT date_trunc('hour', ts) AS k, event_type AS y, user_id AS m FROM events", "k y"),
    "page_nav": _basket(LINKS, "t", 2),
    "page_nav1": _basket(LINKS, "t"),
    "doc_sent": _basket("SELECT doc_id AS m, s AS k FROM (SELECT doc_id, unnest(string_split(text, '. ')) AS s FROM documents) x WHERE length(s) >= 20", "k"),
    "embed_cos": "SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS c FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id) x WHERE c >= 0.3",
    "fk_star": "SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (SELECT 3 * c_custkey AS a, 3 * c_nationkey::BIGINT + 1 AS b FROM customer UNION ALL SELECT 3 * s_suppkey + 2, 3 * s_nationkey::BIGINT + 1 FROM supplier) x",
    "turns": "SELECT DISTINCT 100 * a.conv_id + a.turn AS src, 100 * b.conv_id + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
}


def triangles(e: str, sweep: str = "max") -> str:
    if sweep == "max":
        return f"SELECT x.src AS a, y.src AS b, x.dst AS c FROM {e} x JOIN {e} y ON x.dst = y.dst AND x.src < y.src JOIN {e} z ON z.src = x.src AND z.dst = y.src"
    return f"SELECT x.src AS a, x.dst AS b, y.dst AS c FROM {e} x JOIN {e} y ON x.src = y.src AND x.dst < y.dst JOIN {e} z ON z.src = x.dst AND z.dst = y.dst"


CREDITS = "SELECT a AS src, b AS dst FROM {t} UNION ALL SELECT a, c FROM {t} UNION ALL SELECT b, c FROM {t}"


def graph(name: str) -> str:
    return f"e AS MATERIALIZED ({GRAPHS[name]})"


def support(name: str, tail: str = "SELECT src, dst, support FROM s", more: str = "") -> str:
    """WITH e, t (triangles) and s (support) of a graph, then `tail`."""
    return f"WITH {graph(name)}, t AS MATERIALIZED ({triangles('e')}{more}), c AS ({CREDITS.format(t='t')}), s AS (SELECT e.src, e.dst, count(c.src)::BIGINT AS support FROM e LEFT JOIN c ON e.src = c.src AND e.dst = c.dst GROUP BY 1, 2) {tail}"


def peel(name: str, k: int, tail: str = "SELECT src, dst, support FROM g") -> str:
    """WITH p (state before each round) and g (the truss: one filter more, as a round that removes everything emits nothing)."""
    return f"""WITH RECURSIVE {graph(name)}, p(it, src, dst) AS (
  SELECT 0, src, dst FROM e
  UNION ALL
  SELECT it, src, dst FROM (
    WITH t AS MATERIALIZED ({triangles('p')}), c AS ({CREDITS.format(t='t')}),
    kept AS (SELECT (SELECT max(it) FROM p) + 1 AS it, src, dst FROM c GROUP BY src, dst HAVING count(*) >= {k - 2})
    SELECT * FROM kept WHERE (SELECT count(*) FROM kept) < (SELECT count(*) FROM p)) r
), l AS MATERIALIZED (SELECT src, dst FROM p WHERE it = (SELECT max(it) FROM p)),
lt AS MATERIALIZED ({triangles('l')}), lc AS ({CREDITS.format(t='lt')}),
g AS (SELECT src, dst, count(*)::BIGINT AS support FROM lc GROUP BY 1, 2 HAVING count(*) >= {k - 2}) {tail}"""
