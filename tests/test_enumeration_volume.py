"""Enumeration drops the copies of a clique where they are found, and sends small graphs' lists instead of partial cliques."""

from __future__ import annotations

from itertools import combinations

import pytest

from kcds.operators import cliques

EDGES = [(a, b) for a, b in combinations(range(9), 2) if (a * b) % 4 != 3]


def wanted(k: int) -> set[tuple[int, ...]]:
    near = set(EDGES)
    return {c for c in combinations(range(9), k) if all(p in near for p in combinations(c, 2))}


@pytest.mark.parametrize("k", [3, 4, 5])
@pytest.mark.parametrize("bound", [0, 2_000_000])
def test_unordered_once_each(spark, monkeypatch, k, bound):
    monkeypatch.setattr(cliques, "BROADCAST_ARCS", bound, raising=False)
    edges = spark.createDataFrame(EDGES, "src long, dst long")
    for how in ({"order": "none"}, {"order": "none", "flush": False}, {"flush": False}):
        got = [tuple(r.members) for r in cliques.enumerate_cliques(edges, k, **how).collect()]
        assert len(got) == len(set(got)) and set(got) == wanted(k)


def test_no_shuffle_of_orderings(spark):
    """Neither partial cliques nor the orderings of whole ones cross the network on a small graph."""
    edges = spark.createDataFrame(EDGES, "src long, dst long")
    plan = cliques.enumerate_cliques(edges, 4, order="none", flush=False)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" not in plan.lower() and plan.count("Exchange RoundRobinPartitioning") <= 1


@pytest.mark.parametrize("k", [3, 4, 5])
@pytest.mark.parametrize("bound", [0, 2_000_000])
def test_join_chain(spark, monkeypatch, k, bound):
    """Few arcs are broadcast to every join of the chain: wedges and open partial cliques do not cross the network."""
    monkeypatch.setattr(cliques, "BROADCAST_ARCS", bound)
    found = cliques.enumerate_cliques(spark.createDataFrame(EDGES, "src long, dst long"), k, "join")
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert ("hashpartitioning" in plan) == (bound == 0)
    got = [tuple(r.members) for r in found.collect()]
    assert len(got) == len(set(got)) and set(got) == wanted(k)
