"""Kernels against each other, against closed forms and against the identities of the sweep."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from trusslab.graph import generators as g
from trusslab.plans.staging import staged
from trusslab.support import blocked, masked, point, row_credit
from trusslab.support.dispatch import KERNELS, kernel
from trusslab.operators.block_kernel import support_block_arrow


def rows(df):
    return sorted(map(tuple, df.collect()))


def brute(edges):
    e = set(edges)
    near = {}
    for a, b in e:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    return sorted((a, b, len(near[a] & near[b])) for a, b in e)


def random_edges(n, m, seed):
    r = random.Random(seed)
    return sorted(r.sample(list(itertools.combinations(range(n), 2)), m))


@pytest.fixture(scope="module")
def random_graph(spark):
    pairs = random_edges(18, 80, 1)
    return pairs, staged(g.inline(spark, pairs), "random")


@pytest.mark.parametrize("name", sorted(KERNELS))
def test_kernels_agree(random_graph, name):
    pairs, e = random_graph
    assert rows(KERNELS[name](e)) == brute(pairs)


def test_block_kernel_agrees(random_graph):
    pairs, e = random_graph
    assert rows(support_block_arrow(e, 3)) == brute(pairs)


def test_kernels_on_empty(spark):
    e = g.inline(spark, [])
    for name in ("row_credit", "row_credit_join", "masked", "incidence", "blocked", "local"):
        assert rows(KERNELS[name](e)) == []


def test_unknown_kernel():
    with pytest.raises(ValueError):
        kernel("none")


@pytest.mark.parametrize("sweep", ["min", "max", "mid"])
def test_sweeps_find_the_same_triangles(random_graph, sweep):
    _, e = random_graph
    assert rows(row_credit.triangles(e, sweep)) == rows(row_credit.triangles(e))


def test_parts_sum_to_support_and_each_total_is_the_triangles(random_graph):
    pairs, e = random_graph
    parts = rows(row_credit.support_parts(e))
    assert [(a, b, low + mid + high) for a, b, low, mid, high in parts] == brute(pairs)
    total = len(rows(row_credit.triangles(e)))
    assert [sum(p[i] for p in parts) for i in (2, 3, 4)] == [total] * 3


@pytest.mark.parametrize("split", [0, 7, 99])
def test_quadrant_terms_sum_to_the_product(random_graph, split):
    pairs, e = random_graph
    assert rows(blocked.support_quadrants(e, split).drop("quadrant")) == brute(pairs)


@pytest.mark.parametrize("r", [0, 6, 18])
def test_prefix_state(random_graph, r):
    pairs, e = random_graph
    state = {(a, b): s for a, b, s in rows(row_credit.support_prefix(e, r))}
    parts = {(a, b): (low, s) for a, b, low, mid, high in rows(row_credit.support_parts(e)) for s in (low + mid + high,)}
    for (a, b), (low, whole) in parts.items():
        if a < r:
            assert state[a, b] == whole
        else:
            assert state[a, b] <= low
    assert r < 18 or state == {k: v for k, (_, v) in parts.items()}


def test_points(random_graph):
    pairs, e = random_graph
    want = {(a, b): s for a, b, s in brute(pairs)}
    for a, b in pairs[:4]:
        assert rows(point.edge_support(e, b, a)) == [(a, b, want[a, b])]
        assert point.path2_count(e, b, a).first()["paths"] == want[a, b]
    free = next(p for p in itertools.combinations(range(18), 2) if p not in want)
    assert rows(point.edge_support(e, *free)) == []
    near = lambda v: {x for p in pairs for x in p if v in p} - {v}
    assert point.path2_count(e, *free).first()["paths"] == len(near(free[0]) & near(free[1]))


@pytest.mark.parametrize(
    "make, expected",
    [
        (lambda s: g.complete(s, 6), {4: 15}),
        (lambda s: g.cycle(s, 6), {0: 6}),
        (lambda s: g.path(s, 5), {0: 4}),
        (lambda s: g.star(s, 5), {0: 5}),
        (lambda s: g.bipartite(s, 3, 4), {0: 12}),
        (lambda s: g.wheel(s, 5), {2: 5, 1: 5}),
    ],
)
def test_closed_forms(spark, make, expected):
    found = masked.support_masked(make(spark)).groupBy("support").agg(F.count(F.lit(1)).alias("n")).collect()
    assert {r["support"]: r["n"] for r in found} == expected


def test_any_ids(spark):
    big = [(-5, 0), (0, 1 << 40), (-5, 1 << 40), (1 << 40, (1 << 40) + 1)]
    assert rows(row_credit.support_row_credit(g.inline(spark, big))) == brute(big)
    assert rows(row_credit.support_row_credit(g.inline(spark, big), "max")) == brute(big)


@pytest.mark.parametrize("ends", [7, 40, 10_000])
@pytest.mark.parametrize("way", ["_by_bits", "_by_lists", None])
def test_stripes_agree(spark, random_graph, ends, way, monkeypatch):
    from trusslab.support import striped

    if way is not None:
        u, v = np.array([p for p, _ in random_graph[0]]), np.array([q for _, q in random_graph[0]])
        monkeypatch.setattr(striped, "BYTE_NS", 0 if way == "_by_bits" else 1e9)
        monkeypatch.setattr(striped, "BITMAP", 64)
        monkeypatch.setattr(striped, "STEP", 64)
        both = (np.concatenate([u, v]), np.concatenate([v, u]))
        assert sorted(zip(u, v, striped.common(u, v, both, both))) == brute(random_graph[0])
        return
    pairs, e = random_graph
    assert rows(striped.support_striped(e, ends)) == brute(pairs)
    assert rows(striped.support_striped(e, ends, parts=True)) == rows(row_credit.support_parts(e))


def test_stripes_with_a_hub_and_great_ids(spark):
    from trusslab.support import striped

    pairs = [(-5, b) for b in range(30)] + [(b, b + 1) for b in range(29)] + [(3, 1 << 50)]
    assert rows(striped.support_striped(g.inline(spark, pairs), 10)) == brute(pairs)
    assert rows(striped.support_striped(g.inline(spark, []))) == []


def test_striped_support_has_no_wedge_shuffle(spark, random_graph):
    from trusslab.support import striped

    assert "Exchange" not in striped.support_striped(random_graph[1], 40)._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("ends", [40, 1_000_000])
def test_combined_messages_shuffle_no_lists(spark, random_graph, ends):
    """The lists of neighbours are read by block, so the plan of the counts has no exchange."""
    from trusslab.support import striped

    pairs, e = random_graph
    found = striped.support_messages(e, ends)
    assert rows(found) == brute(pairs)
    assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()
    plan = KERNELS["vertex_messages"](e)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


@pytest.mark.parametrize("ends", [7, 40, 10_000])
def test_triangles_by_stripes(spark, random_graph, ends):
    from trusslab.support import striped

    pairs, e = random_graph
    found = striped.triangles_striped(e, ends)
    assert rows(found) == rows(row_credit.triangles(e))
    assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()
    near = striped.triangles_striped(e, ends, bounds=[4, 5, 11])
    assert rows(near) == rows(row_credit.triangles(e))
    assert rows(striped.triangles_striped(g.inline(spark, []))) == []


@pytest.mark.parametrize("way", ["_listed_by_bits", "_listed_by_lists"])
def test_listed_columns(random_graph, way, monkeypatch):
    from trusslab.support import striped

    u, v = np.array([p for p, _ in random_graph[0]]), np.array([q for _, q in random_graph[0]])
    monkeypatch.setattr(striped, "BYTE_NS", 0 if way == "_listed_by_bits" else 1e9)
    for name, value in (("BITMAP", 64), ("STEP", 64), ("LISTED", 64)):
        monkeypatch.setattr(striped, name, value)
    both = (np.concatenate([u, v]), np.concatenate([v, u]))
    found = [(int(u[p]), int(v[p]), int(c)) for pair, column in striped.common_columns(u, v, both, both, np.unique(both[1])) for p, c in zip(pair, column)]
    near = {x: {b if a == x else a for a, b in random_graph[0] if x in (a, b)} for x in range(18)}
    assert sorted(found) == sorted((a, b, c) for a, b in random_graph[0] for c in near[a] & near[b])


def test_triangles_doc_shuffles_no_wedges(spark):
    import __spark_entry__

    found = __spark_entry__.queries()["triangles_doc"](spark, "/root/testdata/sf0.001")
    assert found.count() == 563 and found.columns == ["a", "b", "c"]
    assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()
