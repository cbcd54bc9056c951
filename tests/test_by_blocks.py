"""Peel rounds in blocks of edges."""

import random
from itertools import combinations

import pytest
from trusslab.peel import by_blocks, driver
from trusslab.peel.driver import Rounds, k_truss
from trusslab.support import striped


def _edges(seed, n, p, far=1):
    rng = random.Random(seed)
    return [(a * far, b * far) for a, b in combinations(range(n), 2) if rng.random() < p]


def _support(edges):
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    return {(a, b): len(near[a] & near[b]) for a, b in edges}


def _peel(edges, k):
    rounds = []
    while True:
        found = _support(edges)
        left = [e for e in edges if found[e] >= k - 2]
        rounds.append((len(edges), len(edges) - len(left), sum(found.values())))
        if len(left) == len(edges):
            return {(*e, found[e]) for e in edges}, rounds
        edges = left


@pytest.mark.parametrize("kernel, schedule", [("striped", "jacobi"), ("striped", "frontier"), ("vertex_messages", "jacobi")])
@pytest.mark.parametrize("far, p, often", [(1, 0.2, 8), (10**9, 0.2, 1), (7, 0.05, 8)])
def test_rounds_stay_in_blocks(spark, monkeypatch, kernel, schedule, far, p, often):
    def tables(*_):
        raise AssertionError("a round made tables of its own")

    monkeypatch.setattr(driver, "_round", tables)
    monkeypatch.setattr(by_blocks, "ENDS", 200)
    monkeypatch.setattr(by_blocks, "OFTEN", often)
    edges = _edges(3, 60, p, far)
    rounds = Rounds()
    got = k_truss(spark.createDataFrame(edges, "src long, dst long"), 5, kernel=kernel, schedule=schedule, canonical=True, rounds=rounds)
    want, each = _peel(edges, 5)
    assert {tuple(r) for r in got.collect()} == want
    assert [r[1:4] for r in rounds.rows] == each


def test_no_edges(spark):
    assert k_truss(spark.createDataFrame([], "src long, dst long"), 4, kernel="striped", canonical=True).collect() == []


def test_stripes_follow_degrees(spark):
    edges = spark.createDataFrame(_edges(5, 80, 0.3), "src long, dst long")
    bounds = striped._bounds(striped.side_degrees(edges), 300)
    ends = [v for r in edges.collect() for v in r]
    sizes = [sum(a <= v < b for v in ends) for a, b in zip([-1, *bounds], [*bounds, 10**9], strict=True)]
    assert len(bounds) > 3 and max(sizes) <= 2 * 300
