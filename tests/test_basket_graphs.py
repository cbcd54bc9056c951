"""Graphs of pages and documents from blocks of members."""

import random

import pytest

from trusslab.graph.basket_blocks import basket_edges
from trusslab.graph.from_tables import GRAPHS, shared_pairs
from trusslab.support.striped import staged_graph, support_striped


def _support(edges):
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    return {(a, b): len(near[a] & near[b]) for a, b in edges}


@pytest.mark.parametrize("size, pairs", [(500_000, 2_000_000), (40, 100)])
@pytest.mark.parametrize("least", [1, 2, 3])
def test_edges_of_several_baskets(spark, least, size, pairs):
    rng = random.Random(least)
    rows = [(f"b{rng.randrange(25)}", rng.randrange(50)) for _ in range(300)] + [(None, 1), ("b1", None)]
    df = spark.createDataFrame(rows, "k string, m long")
    want = {tuple(r) for r in shared_pairs(df, ["k"], "m", least).collect()}
    got = [tuple(r) for r in basket_edges(df, size, least, pairs).collect()]
    assert len(got) == len(set(got)) and set(got) == want


@pytest.mark.parametrize("name", ["page_nav", "page_nav1", "doc_sent"])
def test_graphs_of_baskets_are_written_by_block(spark, name):
    found = GRAPHS[name](spark, "/root/testdata/sf0.001")
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan
    graph = staged_graph(found, name)
    edges = {tuple(r) for r in graph.collect()}
    for _ in range(2):  # a kernel reads the blocks and leaves them
        assert {(r.src, r.dst): r.support for r in support_striped(graph).collect()} == _support(edges)
