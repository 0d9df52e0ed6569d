"""The flow kernels and the search against all subsets of small graphs."""

from __future__ import annotations

import random
from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

import small
from conftest import FIG2, TOY15, TRAP8, UB1, UB2, pairs
from kcds.operators import bounds
from kcds.operators.flow import FlowOptions, Network, PushRelabel, augmenting, cut_value
from kcds.operators.search import SearchOptions, local_core_values, solve_component

FLOWS = [FlowOptions(**{k: v}) for k, vs in {"admissible": ("relaxed", "classic"), "target": ("first",), "height_cap": ("classic",), "relabel": ("bfs", "none"), "scan": ("edge",), "verdict": ("cut",), "relabel_every": (1,)}.items() for v in vs]
SEARCHES = [SearchOptions(flow_options=f) for f in FLOWS] + [SearchOptions(search="bisect"), SearchOptions(flow="augmenting"), SearchOptions(ub="sound", lb="core"), SearchOptions(search="bisect", ub="min3"), SearchOptions(search="bisect", ub="moment"), SearchOptions(tie="any")]


@pytest.mark.parametrize("seed", range(12))
def test_search_matches_all_subsets(seed):
    rng = random.Random(seed)
    n = rng.randrange(4, 9)
    edges = [e for e in combinations(range(n), 2) if rng.random() < rng.choice([0.5, 0.7, 0.9])]
    for k in (2, 3, 4):
        found = small.cliques(edges, k)
        if not found:
            continue
        ids, at = small.positions(found)
        best, union = small.densest(found)
        for o in SEARCHES:
            value, chosen, _, status = solve_component(at, len(ids), o)
            assert value == best and status == "OPTIMAL", (o, edges, k)
            if o.tie == "maximal":
                assert {ids[i] for i in np.flatnonzero(chosen)} == union


@settings(max_examples=30, deadline=None)
@given(st.sets(st.tuples(st.integers(0, 6), st.integers(0, 6)).filter(lambda e: e[0] < e[1]), min_size=3), st.integers(1, 12), st.integers(1, 6))
def test_cut_identity_and_verdicts(edges, p, q):
    found = small.cliques(edges, 3)
    if not found:
        return
    ids, at = small.positions(found)
    net = Network(at, len(ids))
    for r in range(len(ids) + 1):
        for s in combinations(range(len(ids)), r):
            chosen = np.isin(np.arange(len(ids)), s)
            assert cut_value(net, chosen, p, q) == 3 * (q * (net.t - net.cliques_inside(chosen)) + p * r)
    denser = small.densest(found)[0] > Fraction(p, q)
    assert (PushRelabel(net).solve(p, q) is not None) == denser == (augmenting(net, p, q)[0] is not None)


def test_bounds_on_traps():
    def table(text):
        ids, at = small.positions(found := small.cliques(pairs(text), 3))
        kappa = local_core_values(at, len(ids))
        assert dict(zip(ids, kappa.tolist())) == small.core_values(found)
        deg = np.bincount(at.reshape(-1))
        return bounds.upper_bounds(len(ids), len(found), 3, int(kappa.max()), int(deg.max()), int((deg**2).sum())), small.densest(found)[0] if len(ids) < 12 else None

    b, best = table(FIG2)
    assert (b["closed"], b["ratio"], b["sound"], b["maxcore"], best) == (2, 1, 1, 3, 1) and round(float(b["moment"]), 4) == 1.1333
    b, best = table(UB1)
    assert b["ratio"] < best == 2 == b["sound"] and round(float(b["closed"]), 4) == 3.3333  # the ratio form is no bound
    b, _ = table(UB2)
    assert b["moment"] < 1 and b["sound"] == 2  # the moment form is no bound
    ids, at = small.positions(small.cliques(pairs(UB2), 3))
    for o in (SearchOptions(), SearchOptions(search="bisect")):
        assert solve_component(at, len(ids), o)[0] == 1  # certification repairs it


def test_core_trap_and_complete_graphs():
    ids, at = small.positions(small.cliques(pairs(TRAP8), 3))
    value, chosen, _, _ = solve_component(at, len(ids), SearchOptions(lb="core"))
    assert value == Fraction(5, 6) and {ids[i] for i in np.flatnonzero(chosen)} == {1, 2, 3, 4, 5, 7}
    for n in (4, 6, 9):
        found = small.cliques(list(combinations(range(n), 2)), 3)
        _, at = small.positions(found)
        assert solve_component(at, n, SearchOptions())[0] == Fraction(len(found), n)


def test_network_size():
    _, at = small.positions(small.cliques(pairs(TOY15), 3))
    assert Network(at, 15).sizes()["nodes"] == 15 + 11 + 2


def test_larger_random_components_agree():
    rng = random.Random(3)
    edges = [e for e in combinations(range(60), 2) if rng.random() < 0.25]
    ids, at = small.positions(small.cliques(edges, 3))
    answers = {solve_component(at, len(ids), o)[0] for o in (SearchOptions(), SearchOptions(flow="augmenting"), SearchOptions(search="bisect"))}
    assert len(answers) == 1


@pytest.mark.parametrize("search", ["newton", "bisect"])
def test_warm_and_cold_starts_agree(search):
    rng, rounds = random.Random(11), {True: 0, False: 0}
    for _ in range(40):
        n = rng.randint(5, 8)
        found = small.cliques([p for p in combinations(range(n), 2) if rng.random() < 0.6], 3)
        if not found:
            continue
        ids, at = small.positions(found)
        value, union = small.densest(found)
        for warm in (True, False):
            got, chosen, work, _ = solve_component(at, len(ids), SearchOptions(search=search, flow_options=FlowOptions(warm=warm)))
            rounds[warm] += work.rounds
            assert got == value and {ids[i] for i in np.flatnonzero(chosen)} == union
    assert rounds[True] <= rounds[False]


def test_a_warm_start_is_a_valid_pre_flow_in_both_directions():
    ids, at = small.positions(small.cliques(list(combinations(range(5), 2)) + [(4, 5), (3, 5), (5, 6), (4, 6)], 3))
    state = PushRelabel(Network(at, len(ids)))
    for p, q in ((1, 3), (7, 4), (2, 1), (13, 7), (3, 1), (1, 2)):
        warm = state.solve(p, q)
        cold = PushRelabel(Network(at, len(ids)), FlowOptions(warm=False)).solve(p, q)
        assert (warm is None) == (cold is None) and (warm is None or (warm == cold).all())
        assert (state.x <= q).all() and (state.ec >= 0).all() and (state.ev >= 0).all() and (state.room >= 0).all()
