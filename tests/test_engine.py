"""The table operators and the pipeline on hand-made and random graphs."""

from __future__ import annotations

import os
import random
from fractions import Fraction
from itertools import combinations
from math import comb

import pytest

import small
from conftest import FIG2, TOY15, TRAP8, UB2, pairs
from kcds.operators import cliques, components, core, graph, metrics, verify
from kcds.operators.flow_bsp import solve_giant
from kcds.operators.search import SearchOptions
from kcds.plans import pipeline, planner
from kcds.plans.planner import Options


def answer(edges, k, o=Options()):
    r = pipeline.densest(edges, k, o)
    return Fraction(r.num, r.den), {x.v for x in r.members.collect()}, r


def test_toy_facts(edges):
    e = edges(TOY15)
    assert e.count() == 28
    value, chosen, _ = answer(e, 2)
    assert value == Fraction(19, 10) and chosen == set(range(1, 11))
    value, chosen, r = answer(e, 3)
    assert value == 1 and chosen == {12, 13, 14, 15} and r.counts["n_cliques"] == 11
    found = core.with_ids(cliques.enumerate_cliques(e, 3))
    assert {x.v: x.kappa for x in core.clique_core(found).collect()} == {**dict.fromkeys(range(1, 12), 1), **dict.fromkeys(range(12, 16), 3)}
    kept = {(x.src, x.dst) for x in core.prune_edges(e, found).collect()}
    assert set(pairs(TOY15)) - kept >= {(2, 5), (3, 6)}
    comp = {x.v: x.comp for x in components.of_cliques(found).collect()}
    assert {v for v, c in comp.items() if c == 1} == set(range(1, 10)) and {v for v, c in comp.items() if c == 10} == set(range(10, 16))


@pytest.mark.parametrize("text, value, chosen", [(FIG2, 1, {0, 1, 2, 3, 4}), (TRAP8, Fraction(5, 6), {1, 2, 3, 4, 5, 7}), (UB2, 1, None)])
def test_traps(edges, text, value, chosen):
    got, members, _ = answer(edges(text), 3)
    assert got == value and (chosen is None or members == chosen)


def test_ties_and_two_equal_components(edges):
    both = [e for base in (0, 10) for e in ((base + a, base + b) for a, b in combinations(range(4), 2))]
    assert answer(edges(both), 3)[1] == {0, 1, 2, 3, 10, 11, 12, 13}
    assert len(answer(edges(both), 3, Options(search=SearchOptions(tie="any")))[1]) == 4


def test_dirty_input_and_no_cliques(spark, edges):
    rows = [(2**62, 1), (1, 2**62), (1, 1), (1, 2), (2, 2**62), (None, 3), (2, 1), (1, 2)]
    e = graph.canonical_edges(spark.createDataFrame(rows, "src long, dst long"))
    assert e.count() == 3 and answer(e, 3)[:2] == (Fraction(1, 3), {1, 2, 2**62})
    star = edges([(0, i) for i in range(1, 6)])
    value, members, r = answer(star, 3)
    assert r.status == "NO_CLIQUE" and value == 0 and not members
    empty = edges([])
    assert answer(empty, 2)[2].status == "NO_CLIQUE"


@pytest.mark.parametrize("seed", range(2))
def test_methods_agree_on_random_graphs(edges, seed):
    rng = random.Random(seed)
    raw = [e for e in combinations(range(14), 2) if rng.random() < 0.5]
    e = edges(raw)
    for k in (3, 4):
        want = set(small.cliques(raw, k))
        for method, order in (("expand", "core"), ("expand", "degree"), ("expand", "none"), ("join", "core"), ("ego", "core")):
            got = [tuple(x.members) for x in cliques.enumerate_cliques(e, k, method, order).collect()]
            assert len(got) == len(set(got)) and set(got) == want, (method, order)
        assert cliques.count_cliques(e, k).first()[0] == len(want)
        found = core.with_ids(cliques.enumerate_cliques(e, k))
        values = small.core_values(list(want))
        for method in ("hindex", "peel"):
            assert {x.v: x.kappa for x in core.clique_core(found, method).collect()} == values
        assert {x.v: x.cdeg for x in cliques.degree_only(e, k).collect()} == {x.v: x.cdeg for x in core.clique_degree(found).collect()}
    ordinary = small.core_values([tuple(x) for x in raw])
    assert all({x.v: x.core for x in graph.kcore(e, m).collect()} == ordinary for m in ("hindex", "peel"))


def test_components_agree_on_long_chains(edges):
    chain = edges([(i, i + 1) for i in range(40) if i != 20] + [(100, 50), (50, 75)])
    want = {**dict.fromkeys(range(21), 0), **dict.fromkeys(range(21, 41), 21), 50: 50, 75: 50, 100: 50}
    for f in (components.star_contract, components.label_propagation, components.bfs):
        assert {x.v: x.comp for x in f(chain).collect()} == want
    assert components.star_contract(edges([])).count() == 0


def test_options_keep_the_answer(edges):
    e = edges(TOY15)
    for o in (Options(reduce=False), Options(divide=False), Options(prefilter=False), Options(schedule="serial"), Options(components="lp"), Options(enumerate="ego", core="peel")):
        assert answer(e, 3, o)[0] == 1


@pytest.mark.skipif(not os.environ.get("KCDS_SLOW"), reason="minutes of small jobs; set KCDS_SLOW=1")
def test_table_solver_matches_local(spark):
    e = spark.createDataFrame(pairs("0-1 0-2 1-2 1-3 2-3"), "src long, dst long")
    placed = pipeline.divide(core.with_ids(cliques.enumerate_cliques(e, 3)), Options())
    row = solve_giant(placed, 3).first()
    assert (row.num, row.den, set(row.members)) == (1, 2, {0, 1, 2, 3})


def test_certificate_and_closed_form(edges):
    k5 = edges(list(combinations(range(5), 2)))
    r = pipeline.densest(k5, 3)
    assert Fraction(r.num, r.den) == Fraction(comb(5, 3), 5)
    placed = pipeline.divide(core.with_ids(cliques.enumerate_cliques(k5, 3)), Options())
    assert tuple(verify.certificate(placed, r.num, r.den, 3).first()) == (True, True)
    inside = verify.recount(placed, r.members).first()
    assert (inside.n_cliques, inside.size) == (10, 5)


def test_footprint_and_plan_text():
    assert metrics.footprint(9, 9, 3)["flat_slots"] == 27
    text = planner.explain(3, Options())
    assert "R1" in text and "R3" in text and "R8" not in text
    assert "R8" in planner.explain(2, Options())


def test_expansion_has_no_cartesian_product(edges):
    e = edges(TOY15)
    plan = cliques.count_cliques(e, 4, "degree")._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "Python" not in plan


def test_weak_components_are_skipped_without_a_flow(edges):
    k5 = " ".join(f"{a}-{b}" for a, b in combinations(range(5), 2))
    k4 = " ".join(f"{a}-{b}" for a, b in combinations(range(10, 14), 2))
    value, chosen, r = answer(edges(f"{k5} {k4}"), 3)
    assert value == 2 and chosen == set(range(5))
    status = {min(x.members): (x.status, x.flows) for x in r.solved.collect()}
    assert status[0][0] == "OPTIMAL" and status[10] == ("SKIPPED", 0)


def test_edge_prune_decides_how_components_hang_together(edges):
    bridged = edges("0-1 0-2 1-2 2-3 3-4 3-5 4-5")
    with_it, without = (answer(bridged, 3, Options(edge_prune=on)) for on in (True, False))
    assert with_it[:2] == without[:2] == (Fraction(1, 3), set(range(6)))
    assert (with_it[2].counts["n_components"], without[2].counts["n_components"]) == (2, 1)


@pytest.mark.parametrize("order", ["id", "none"])
def test_rows_between_levels(edges, order):
    from itertools import permutations

    plain = pairs(TOY15)
    near = {}
    for a, b in plain:
        near.setdefault(a, set()).add(b)
        if order == "none":
            near.setdefault(b, set()).add(a)
    want, partials = {}, [((v,), near[v]) for v in near]
    for level in (1, 2, 3):
        partials = [p for p in partials if len(p[1]) >= 4 - level]
        want[level] = len(partials)
        partials = [((*m, w), cand & near.get(w, set())) for m, cand in partials for w in cand]
    assert {r.level: r.n_rows for r in cliques.level_rows(edges(TOY15), 4, order).collect()} == want
    assert len(partials) == len(small.cliques(plain, 4)) * (len(list(permutations(range(4)))) if order == "none" else 1)


def test_enumeration_and_systems_side_by_side(edges):
    from kcds import queries

    e = edges(FIG2)
    traced = {r.variant: (r.n_cliques, r.n_rows) for r in metrics.enumeration_trace(e, 3, {"ordered": {}, "unordered": {"order": "none"}, "ego": {"method": "ego"}}).collect()}
    assert {n for n, _ in traced.values()} == {5} and traced["unordered"][1] > traced["ordered"][1] and traced["ego"][1] is None
    rows = metrics.overall(queries.systems(e, 3)).collect()
    assert len(rows) == 4 and {(r.num, r.den, r.size, r.status) for r in rows} == {(1, 1, 5, "OPTIMAL")} and rows[0].speedup == 1.0


def test_bounds_of_the_whole_graph(edges):
    from kcds.operators import bounds

    found = core.with_ids(cliques.enumerate_cliques(edges("0-1 0-2 1-2 3-4 3-5 4-5"), 3))
    stats = pipeline.component_stats(found, core.clique_core(found), 3)
    whole = bounds.global_stats(stats).first()
    assert (whole.comp, whole.n, whole.t, whole.kappa_max, whole.d_max, int(whole.sum_d2)) == (-1, 6, 2, 1, 1, 6)
    assert bounds.scaling(stats).count() == bounds.dominance(stats).count() == 2
