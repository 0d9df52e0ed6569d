"""Counting over classes of vertices with equal closed neighbourhoods, against all subsets of small graphs."""

from __future__ import annotations

import random
from itertools import combinations, permutations
from math import comb

import pytest

from kcds import queries
from kcds.operators import cliques, metrics, twins
from kcds.plans import pipeline


def blown_up(seed: int) -> list[tuple[int, int]]:
    """A random graph some of whose vertices became complete groups."""
    rng = random.Random(seed)
    group = {}
    for g in range(5):
        for _ in range(rng.randint(1, 4)):
            group[len(group) * 3 + 1] = g
    near = {(a, b) for a, b in combinations(range(5), 2) if rng.random() < 0.6}
    return [(u, v) for u, v in combinations(sorted(group), 2) if group[u] == group[v] or (group[u], group[v]) in near]


@pytest.mark.parametrize("seed", range(2))
def test_counts_degrees_and_levels(edges, seed):
    pairs = blown_up(seed)
    has, vs = set(pairs), sorted({v for p in pairs for v in p})
    clique = lambda c: all((min(p), max(p)) in has for p in combinations(c, 2))
    e = edges(pairs)
    assert e.count() and twins.twin_classes(e).where("w > 1").count()
    for k in (3, 4):
        found = [c for c in combinations(vs, k) if clique(c)]
        assert cliques.count_cliques(e, k, "degree").first()[0] == len(found)
        assert {r.v: r.cdeg for r in cliques.degree_only(e, k, "degree").collect()} == {v: n for v in vs if (n := sum(v in c for c in found))}
    rows = {}
    for level in (1, 2, 3):
        able = [c for c in combinations(vs, level) if clique(c) and sum(clique((*c, x)) for x in vs if x not in c) >= 4 - level]
        rows[level] = len(able) * len(list(permutations(range(level))))
    assert {r.level: r.n_rows for r in cliques.level_rows(e, 4, "none").collect()} == rows


def test_a_complete_graph_is_counted_not_listed(spark, edges, monkeypatch):
    """C(60, 5) is 5,461,512; only one class is left of the graph."""
    e = edges(list(combinations(range(60), 2)))
    monkeypatch.setattr(cliques, "_finish", lambda partials: pytest.fail("cliques are written"))
    assert cliques.count_cliques(e, 5, "degree").first()[0] == comb(60, 5)
    t = comb(60, 3)
    assert tuple(metrics.footprint_of_degrees(cliques.degree_only(e, 3, "degree"), 3).first()) == (60, t, t * 3, t * 12, 62 + t, 120 + 6 * t)


def test_only_vertices_in_a_clique_have_a_degree(edges):
    """A 4-clique, and triangles that no fourth vertex completes."""
    e = edges("0-1 0-2 0-3 1-2 1-3 2-3 3-4 2-4 4-5 3-5 5-6 4-6")
    assert {r.v: r.cdeg for r in cliques.degree_only(e, 4, "degree").collect()} == dict.fromkeys(range(4), 1)


def test_no_edges(spark):
    none = spark.createDataFrame([], "src long, dst long")
    assert cliques.count_cliques(none, 3, "degree").first()[0] == 0
    assert cliques.degree_only(none, 3, "degree").count() == 0
    assert [tuple(r) for r in cliques.level_rows(none, 3, "none").orderBy("level").collect()] == [(1, 0), (2, 0)]


def test_complete_components_are_settled(spark, edges, monkeypatch):
    """Two complete components of equal size, a smaller one and a path of triangles: with and without closed form, and never listed."""
    groups = [range(0, 9), range(20, 29), range(40, 46)]
    pairs = [p for g in groups for p in combinations(g, 2)] + [(60, 61), (60, 62), (61, 62), (62, 63), (61, 63)]
    e = edges(pairs)
    plain = pipeline.densest(e, 3)
    monkeypatch.setattr(twins, "LISTED", 30)  # C(9, 3) = 84 cliques are settled, C(6, 3) = 20 are listed
    r = pipeline.densest(e, 3)
    assert (r.num, r.den) == (plain.num, plain.den) == (28, 3)
    assert {x.v for x in r.members.collect()} == {x.v for x in plain.members.collect()} == {*groups[0], *groups[1]}
    assert r.counts["n_cliques"] == plain.counts["n_cliques"] == 84 + 84 + 20 + 2
    whole, rest = twins.split_complete(e, 3)
    assert whole.count() == 18 and rest.count() == 15 + 5
    same = lambda df: sorted(map(tuple, df.collect()))
    settled = same(queries.stats_of_graph(e, 3))
    monkeypatch.setattr(twins, "LISTED", 10**6)
    assert settled == same(queries.stats_of_graph(e, 3))


def test_answer_of_a_complete_graph(edges):
    """C(60, 5) cliques are not listed; the whole graph is the answer of the pipeline and of every variant of a search."""
    e = edges(list(combinations(range(60), 2)))
    r = pipeline.densest(e, 5)
    assert r.num * 60 == comb(60, 5) * r.den and r.members.count() == 60
    traced = metrics.search_trace(e, 5, queries.ABLATIONS["search"]).collect()
    assert [(x.variant, x.num, x.den) for x in traced] == [("newton", r.num, r.den), ("bisect", r.num, r.den)]


@pytest.mark.parametrize("wide", [0, 512])
@pytest.mark.parametrize("k", [3, 4, 5, 6])
def test_levels_of_wide_classes(edges, monkeypatch, k, wide):
    """Classes of several members, one matrix product for the last two members or one step at a time."""
    monkeypatch.setattr(twins, "WIDE_VERTICES", wide)
    pairs = blown_up(3)
    has, vs = set(pairs), sorted({v for p in pairs for v in p})
    clique = lambda c: all((min(p), max(p)) in has for p in combinations(c, 2))
    rows = {}
    for level in range(1, k):
        able = [c for c in combinations(vs, level) if clique(c) and sum(clique((*c, x)) for x in vs if x not in c) >= k - level]
        rows[level] = len(able) * len(list(permutations(range(level))))
    assert {r.level: r.n_rows for r in cliques.level_rows(edges(pairs), k, "none").collect()} == rows
