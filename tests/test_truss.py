"""Peeling: fixpoint, maximality, nesting, schedules, certificates; graph preparation; plans; streams."""

import random

import pytest
from pyspark.sql import functions as F

from trusslab.graph import canonical, generators as g, layout
from trusslab.graph.reorder import directed_by
from trusslab.measure import counters, runs
from trusslab.peel.driver import Rounds, baseline_serial, k_core, k_truss
from trusslab.peel.filter import keep_mask, narrow_support, pack
from trusslab.plans.planner import choose_kernel, graph_stats
from trusslab.plans.staging import staged
from trusslab.search.decompose import truss_decomposition, truss_groups, truss_profile
from trusslab.search.groups import components
from trusslab.search.kmax import certify_kmax, find_kmax
from trusslab.support.masked import support_masked
from trusslab.support.row_credit import support_row_credit_join
from tests.test_support import brute, random_edges, rows


def truth(pairs, k):
    left = set(pairs)
    while True:
        kept = {(a, b) for a, b, s in brute(left) if s >= k - 2}
        if kept == left:
            return brute(left)
        left = kept


@pytest.fixture(scope="module")
def dense(spark):
    pairs = random_edges(16, 85, 3)
    return pairs, staged(g.inline(spark, pairs), "dense")


@pytest.mark.parametrize("options", [{}, {"schedule": "in_place", "slices": 3}, {"schedule": "frontier"}, {"packing": "none"}, {"prefilter": "core"}, {"kernel": "masked"}])
def test_schedules_agree(dense, options):
    pairs, e = dense
    for k in (2, 5, 7):
        assert rows(k_truss(e, k, **options)) == truth(pairs, k)


def test_serial_baseline(dense):
    pairs, e = dense
    assert rows(baseline_serial(e, 6)) == truth(pairs, 6)


def test_kmax_and_certificate(dense):
    pairs, e = dense
    best = max(k for k in range(2, 14) if truth(pairs, k))
    assert find_kmax(e) == find_kmax(e, "gallop") == best
    assert certify_kmax(e, best).first()["certified"]
    assert not certify_kmax(e, best + 1).first()["certified"]


def test_decomposition_nests(dense):
    pairs, e = dense
    levels = staged(truss_decomposition(e), "levels")
    got = {(a, b): t for a, b, t in rows(levels)}
    for k in range(2, 9):
        assert sorted(p for p, t in got.items() if t >= k) == [(a, b) for a, b, _ in truth(pairs, k)]
    for k, n, v in rows(truss_profile(levels)):
        left = truth(pairs, k)
        assert (n, v) == (len(left), len({x for a, b, _ in left for x in (a, b)}))


def test_two_cliques_sharing_an_edge(spark):
    one = [(a, b) for a in range(5) for b in range(a + 1, 5)]
    two = [(a, b) for a in (0, 1, 5, 6, 7) for b in (0, 1, 5, 6, 7) if a < b]
    e = g.inline(spark, sorted(set(one + two)))
    s = {(a, b): n for a, b, n in rows(support_masked(e))}
    assert s.pop((0, 1)) == 6 and set(s.values()) == {3}
    assert find_kmax(e) == 5


def test_strip_peels_from_its_ends(spark):
    rounds = Rounds()
    e = g.strip(spark, 9)
    assert k_truss(e, 4, rounds=rounds).count() == 0
    assert len(rounds.rows) > 2 and rounds.rows[0][2] < rounds.rows[0][1]
    assert k_truss(e, 3).count() == e.count()


def test_edge_cases(spark):
    assert k_truss(g.inline(spark, []), 3).count() == 0
    assert rows(k_truss(g.inline(spark, [(1, 2)]), 2)) == [(1, 2, 0)]
    assert find_kmax(g.inline(spark, [])) == 0
    for k in (1, 0, -3, 2.5, True):
        with pytest.raises(ValueError):
            k_truss(g.inline(spark, [(1, 2)]), k)
    for bad in ({"schedule": "x"}, {"packing": "x"}, {"prefilter": "x"}, {"kernel": "x"}):
        with pytest.raises(ValueError):
            k_truss(g.inline(spark, [(1, 2)]), 3, **bad)


def test_canonical(spark):
    dirty = spark.createDataFrame([(2, 1), (1, 2), (3, 3), (None, 4), (0, -1)], "a long, b long")
    assert rows(canonical.canonical_edges(dirty, "a", "b")) == [(-1, 0), (1, 2)]
    with pytest.raises(Exception, match="canonical edge"):
        canonical.canonical_edges(dirty, "a", "b", strict=True).collect()
    with pytest.raises(Exception, match="repeated"):
        canonical.canonical_edges(g.inline(spark, [(1, 2), (1, 2)]), strict=True).collect()
    assert rows(canonical.canonical_edges(g.inline(spark, [(1, 2)]), strict=True)) == [(1, 2)]
    with pytest.raises(ValueError):
        canonical.canonical_edges(dirty, "a", "nope")


def test_layouts_round_trip(dense):
    pairs, e = dense
    assert rows(layout.from_rows(layout.to_rows(e))) == sorted(pairs)
    packed = e.select(layout.pack_edge(F.col("src"), F.col("dst")).alias("p"))
    assert rows(packed.select(*layout.unpack_edge(F.col("p")))) == sorted(pairs)
    with pytest.raises(Exception, match="31 bits"):
        g.inline(e.sparkSession, [(-1, 2)]).select(layout.pack_edge(F.col("src"), F.col("dst"))).collect()
    with pytest.raises(Exception, match="32 bits"):
        layout.narrow_ids(g.inline(e.sparkSession, [(1, 1 << 40)])).collect()
    with pytest.raises(ValueError):
        layout.to_layout(e, "odd")


def test_degree_order_bounds_rows(spark):
    e = staged(g.skewed(spark, 60, 3), "skewed")
    most = directed_by(e).groupBy("src").count().agg(F.max("count")).first()[0]
    assert most <= (2 * e.count()) ** 0.5 + 1


def test_narrow_support_refuses_overflow(spark):
    s = spark.createDataFrame([(1, 2, 300)], "src long, dst long, support long")
    assert dict(narrow_support(s, 301).dtypes)["support"] == "smallint"
    with pytest.raises(Exception, match="tinyint"):
        narrow_support(s, 100).collect()


def test_mask_and_pack(dense):
    pairs, e = dense
    s = support_masked(e)
    assert rows(pack(s, 6)) == [(a, b) for a, b, n in brute(pairs) if n >= 4]
    assert keep_mask(s, 6).filter("keep").count() == pack(s, 6).count()


def test_core(spark):
    e = g.inline(spark, [(0, 1), (1, 2), (0, 2), (2, 3)])
    assert rows(k_core(e, 2)) == [(0, 1), (0, 2), (1, 2)]


def test_components(spark):
    r = random.Random(5)
    pairs = [(i, i + 1) for i in range(40)] + [(100, 200), (200, 150)] + [(300, 301 + i) for i in range(20)]
    r.shuffle(pairs)
    found = dict(rows(components(g.inline(spark, pairs))))
    assert {found[i] for i in range(41)} == {0} and found[150] == 100 and found[320] == 300
    assert rows(components(g.inline(spark, []))) == []
    assert len(rows(truss_groups(g.complete(spark, 4)))) == 4


def test_planner(spark):
    star = graph_stats(g.star(spark, 500))
    assert star.wedges_max == 0 and choose_kernel(star) == "row_credit_max"
    assert choose_kernel(graph_stats(g.inline(spark, []))) == "row_credit_join"


def test_plans(spark):
    e = staged(g.complete(spark, 8), "plan")
    plan = support_row_credit_join(e)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner") == 2 and "Cartesian" not in plan
    table = layout.save_rows(e, "plan_rows", 4)
    physical = table.groupBy("src").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in physical


def test_measures(spark):
    edges = staged(g.complete(spark, 6), "timed")
    millis, rounds = runs.timed(edges, lambda e, r: k_truss(e, 4, rounds=r))
    assert millis > 0 and rounds.swept == 15
    assert runs.same_edges(edges, edges) and not runs.same_edges(edges, edges.limit(3))
    assert counters.layout_bytes(edges, "t") > 0
    steps = spark.createDataFrame([([1, 3, 5], [2, 3, 9]), ([], [1])], "a array<long>, b array<long>").select(counters.merge_steps("a", "b").alias("n")).collect()
    assert [r["n"] for r in steps] == [4, 0]


def test_streams_equal_batches(spark, tmp_path):
    from trusslab.streaming import edges as st

    rows_ = [(u, f"2024-01-01 00:{m:02d}:00") for m, u in [(0, 1), (1, 2), (2, 3), (11, 1), (12, 2), (25, 4), (26, 5), (58, 9)]]
    events = spark.createDataFrame(rows_, "user_id long, t string").select("user_id", F.to_timestamp("t").alias("ts"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    got = []
    st.stream_edges(stream, lambda df, i: got.extend((r["src"], r["dst"]) for r in df.collect()), "10 minutes", watermark="1 minute", checkpoint=str(tmp_path / "c")).awaitTermination()
    batch = [(r["src"], r["dst"]) for r in st.window_edges(st.windowed(events, "10 minutes")).collect()]
    assert sorted(got) == sorted(batch) == [(1, 2), (1, 2), (1, 3), (2, 3), (4, 5)]
    trusses = []
    st.stream_windowed_truss(stream, 3, lambda df, i: trusses.extend(map(tuple, df.drop("start").collect())), "10 minutes", "1 minute", str(tmp_path / "d")).awaitTermination()
    assert sorted(trusses) == [(1, 2, 1), (1, 3, 1), (2, 3, 1)]


def test_windows_are_peeled_apart(spark):
    from trusslab.streaming import edges as st

    rows_ = [("a", 1, 2), ("a", 2, 3), ("b", 1, 3), ("b", 5, 6), ("c", 1, 2), ("c", 2, 3), ("c", 1, 3), ("c", 3, 4)]
    got = st.window_trusses(spark.createDataFrame(rows_, "start string, src long, dst long"), 3).collect()
    assert sorted(map(tuple, got)) == [("c", 1, 2, 1), ("c", 1, 3, 1), ("c", 2, 3, 1)]


def test_time_limit_gives_a_dash(spark):
    from trusslab.measure.runs import timed

    slow = F.udf(lambda x: __import__("time").sleep(5) or x, "long")
    edges = spark.createDataFrame([(1, 2)], "src long, dst long")
    assert timed(edges, lambda e, rounds: e.withColumn("x", slow("src")), timeout_s=1)[0] is None


def test_approximate_degrees_are_near(spark):
    from trusslab.operators import graph_ops

    pairs = spark.range(30_000).select((F.col("id") % 3).alias("a"), F.floor(F.col("id") / 7).alias("b"))
    exact = {r["a"]: r["n"] for r in pairs.groupBy("a").agg(F.countDistinct("b").alias("n")).collect()}
    got = {r["a"]: r["degree"] for r in graph_ops.approx_degree(pairs, "a", "b", 0.02).collect()}
    assert got.keys() == exact.keys() and all(abs(got[a] - n) <= 4 * 0.02 * n for a, n in exact.items())


def test_sql_surface(spark):
    from trusslab.plans import sql_surface

    sql_surface.register_graphs(spark, "/root/testdata/sf0.001", ["page_nav"])
    sql_surface.register_truss(spark, "page_nav", 3, "page_truss")
    n = sql_surface.truss_sql(spark, "SELECT count(*) FROM page_truss t JOIN page_nav g ON t.src = g.src AND t.dst = g.dst").first()[0]
    assert n == spark.table("page_truss").count()
    with pytest.raises(ValueError):
        sql_surface.register_graphs(spark, "/root/testdata/sf0.001", ["nope"])


def test_dedupe_and_running_degree(spark, tmp_path):
    from trusslab.streaming import edges as st

    rows_ = [(1, 7, "2024-01-01 00:00:00"), (1, 7, "2024-01-01 00:01:00"), (2, 7, "2024-01-01 00:02:00"), (3, 8, "2024-01-01 00:03:00")]
    events = spark.createDataFrame(rows_, "event_id long, user_id long, t string").select("event_id", "user_id", F.to_timestamp("t").alias("ts"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    once = []
    st.dedupe_within(stream, "event_id").writeStream.trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).foreachBatch(lambda df, i: once.extend(r["event_id"] for r in df.collect())).start().awaitTermination()
    assert sorted(once) == [1, 2, 3]
    key = "spark.sql.streaming.stateStore.providerClass"
    old = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        seen = []
        st.running_degree(stream).writeStream.outputMode("update").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "d")).foreachBatch(lambda df, i: seen.extend(map(tuple, df.collect()))).start().awaitTermination()
    finally:
        spark.conf.set(key, old)
    assert sorted(seen) == [(7, 3), (8, 1)]


def test_states_of_rounds_without_edges(spark):
    from trusslab.queries.truss import states

    none = Rounds()
    k_truss(g.inline(spark, []), 4, rounds=none)
    assert rows(states(none.table(spark))) == []
    gone = Rounds()
    k_truss(g.strip(spark, 5), 4, rounds=gone)
    found = rows(states(gone.table(spark)))
    assert [r[0] for r in found] == list(range(1, len(found) + 1)) and found[0][1] == 7 and found[-1][2] == 0
    assert all(a[1] - a[2] == b[1] for a, b in zip(found, found[1:])) and found[-1][1] > 0


def test_running_removed_without_edges(spark, monkeypatch):
    from trusslab.queries import operators, truss

    monkeypatch.setitem(truss.GRAPHS, "cosupp", lambda spark, sf_dir: g.inline(spark, []))
    assert operators.op_win_running_removed(spark, "").collect() == []


def test_round_map_without_rounds(spark):
    from trusslab.operators import graph_ops

    assert rows(graph_ops.round_map(Rounds().table(spark))) == [(None, None)]


def test_pivot_of_rounds_has_the_columns_of_its_sql(spark, monkeypatch):
    from trusslab.queries import operators, truss

    for pairs, n in (([], [None] * 8), ([(i, i + s) for i in range(24) for s in (1, 2) if i + s < 24], None)):
        monkeypatch.setitem(truss.GRAPHS, "cosupp", lambda spark, sf_dir, pairs=pairs: g.inline(spark, pairs))
        found = operators.op_agg_pivot_rounds(spark, "")
        assert found.columns == [f"round_{i}" for i in range(1, 9)]
        got = [tuple(r) for r in found.collect()]
        assert len(got) == 1 and (n is None or list(got[0]) == n)


@pytest.mark.parametrize("options", [{}, {"schedule": "frontier"}, {"schedule": "frontier", "kernel": "striped"}])
def test_rounds_leave_only_the_truss(spark, tmp_path, options, monkeypatch):
    from trusslab.plans import staging

    monkeypatch.setattr(staging, "shared_dir", lambda spark: f"file://{tmp_path}")
    pairs = [(i, i + s) for i in range(12) for s in (1, 2)] + [(a, b) for a in range(100, 106) for b in range(a + 1, 106)]
    rounds = Rounds()
    assert rows(k_truss(g.inline(spark, pairs), 4, rounds=rounds, **options)) == truth(pairs, 4)
    assert len(rounds.rows) > 2
    assert sorted({p.relative_to(tmp_path).parts[1].split("-")[0] for p in tmp_path.rglob("*.parquet")}) == ["peel", "truss"]
    assert len([p for p in (tmp_path / "trusslab").iterdir() if p.name.startswith("peel")]) == 1


def test_planner_takes_stripes_for_wedges(spark):
    assert choose_kernel(graph_stats(g.complete(spark, 30))) == "striped"


def test_pairs_around_members_are_all_their_edges(spark):
    from trusslab.graph.from_tables import pairs_around, shared_pairs

    seen = spark.createDataFrame([(b, m) for b, m in [(1, 1), (1, 2), (1, 3), (2, 2), (2, 4), (3, 3), (3, 4), (1, 1), (4, None), (4, 2)]], "b long, u long")
    whole = [r for r in rows(shared_pairs(seen, ["b"], "u")) if 2 in r or 1 in r]
    assert rows(pairs_around(seen, ["b"], "u", [1, 2])) == whole and len(whole) == 4


def test_run_summaries_read_a_table(spark):
    from trusslab.queries import registry

    for name in ("best_of_options", "metps_summary", "op_udaf_geo_mean", "scaling_summary", "speedup_summary", "trend_summary"):
        assert [f for f in registry.queries()[name](spark, "/root/testdata/sf0.001").inputFiles() if "events" in f]
        assert "FROM events" in registry.oracle_sql()[name]


def _baskets(seed, members, n):
    pick = random.Random(seed)
    found = [(f"b{pick.randrange(n)}", pick.randrange(members) * 3 - 20) for _ in range(6 * members)]
    return found, {(a, b) for k, a in found for j, b in found if k == j and a < b}


@pytest.mark.parametrize("look", [1e-9, 60, 1e9])
def test_basket_blocks_by_bits_and_lists(monkeypatch, look):
    import numpy as np
    import pyarrow as pa
    from trusslab.graph import basket_blocks as blocks

    monkeypatch.setattr(blocks, "LOOK_NS", look)
    monkeypatch.setattr(blocks, "BITMAP", 400)  # several pieces
    monkeypatch.setattr(blocks, "STEP", 400)
    (one, pairs), (two, _) = _baskets(5, 90, 40), _baskets(6, 90, 60)
    tables = [[pa.table({"k": pa.array([k for k, m in x if ok(m)], pa.string()), "m": pa.array([m for k, m in x if ok(m)], pa.int64())}) for x in (one, two)] for ok in (lambda m: m < 100, lambda m: m >= 100)]
    us, vs = (np.unique(np.concatenate([t["m"].to_numpy() for t in side])) for side in tables)
    got = set()
    for users, low, held in blocks.met([blocks.Side(a, b, us, vs) for a, b in zip(*tables)], us, vs):
        h = held[0]
        u, v = np.nonzero(np.unpackbits(h.view(np.uint8), axis=1, bitorder="little")) if h.ndim == 2 else np.divmod(h, len(vs))
        new = set(zip(us[users[u]].tolist(), vs[v + low].tolist()))
        assert not got & new
        got |= new
    assert got == {(a, b) for a, b in pairs if a < 100 <= b}


def test_degree_range_writes_no_edges(spark, monkeypatch):
    """No table of pairs is staged, and stripes of a few rows give what one stripe gives."""
    from trusslab.graph import basket_blocks, from_tables
    from trusslab.queries import operators

    found, pairs = _baskets(5, 110, 14)
    frame = spark.createDataFrame([*found, (None, 4), ("b0", None)], "k string, m long")
    degree = {v: sum(v in pair for pair in pairs) for pair in pairs for v in pair}
    for size in (150, 10_000):
        assert rows(basket_blocks.basket_degrees(frame, size)) == sorted(degree.items())
    assert rows(basket_blocks.basket_degrees(frame.filter("k = 'none'"))) == []
    called = []
    monkeypatch.setattr(from_tables, "shared_pairs", lambda *a, **b: called.append(a))
    monkeypatch.setattr(operators, "baskets_10min", lambda spark, sf_dir: frame)
    kept = sorted((a, b) for a, b in pairs if 90 <= degree[a] <= 100 and 90 <= degree[b] <= 100)
    assert kept and rows(operators.op_degree_range(spark, "")) == kept and not called


def test_set_sizes_write_no_edges(spark):
    from trusslab.graph import basket_blocks
    from trusslab.operators import graph_ops

    (one, a), (two, b) = _baskets(5, 70, 40), _baskets(6, 90, 60)
    frames = [spark.createDataFrame(x, "k string, m long") for x in (one, two)]
    for size in (150, 10_000):
        found = dict(rows(graph_ops.set_ops_of(basket_blocks.basket_set_sizes(*frames, size))))
        assert found == {"union": len(a | b), "intersect": len(a & b), "a_minus_b": len(a - b), "b_minus_a": len(b - a)}
    none = frames[0].filter("k = 'none'")
    assert dict(rows(graph_ops.set_ops_of(basket_blocks.basket_set_sizes(none, none)))) == {"union": 0, "intersect": 0, "a_minus_b": 0, "b_minus_a": 0}
