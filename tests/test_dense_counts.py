"""Counts on graphs without twins: packed lists, small parts, bit matrices or none."""

from __future__ import annotations

import numpy as np
import pytest

from kcds.operators import cliques, components, twins


def drawn(n: int, share: float, seed: int) -> np.ndarray:
    return np.triu(np.random.default_rng(seed).random((n, n)) < share, 1)


def counted(near: np.ndarray, k: int) -> int:
    def grow(cand, left):
        return len(cand) if left == 1 else sum(grow([y for y in cand if near[x, y]], left - 1) for x in cand)

    return grow(list(range(len(near))), k)


@pytest.mark.parametrize("bits", [0, 4096])
@pytest.mark.parametrize("k", [3, 4, 5])
def test_csr(monkeypatch, bits, k):
    monkeypatch.setattr(twins, "BIT_VERTICES", bits)
    near = drawn(70, 0.4, k)
    tail, flat = np.nonzero(near)
    start = np.concatenate([[0], np.cumsum(np.bincount(tail, minlength=70))])
    assert twins._cliques_of(start, flat.astype(np.int32), range(70), k) == counted(near, k)


def test_lists_are_lent_packed(spark, monkeypatch):
    """Several parts, ids far apart; the lists of a dense graph take about a byte an entry."""
    near = drawn(90, 0.5, 1)
    edges = spark.createDataFrame([(int(a) * 10**12 - 5, int(b) * 10**12 - 5) for a, b in zip(*np.nonzero(near))], "src long, dst long")
    monkeypatch.setattr(twins, "PACKED_ARCS", 100, raising=False)
    for k in (3, 4):
        assert twins.count_cliques(edges, k).first()[0] == counted(near, k)
    ids = np.flatnonzero(np.random.default_rng(2).random(100_000) < 0.1)
    assert len(twins.pack(ids)) < 1.1 * len(ids) and np.array_equal(twins.unpack(twins.pack(ids)), ids)


def test_triangle_components_are_counted(spark, monkeypatch):
    """Components and triangles without a list of triangles: several parts, twins, edges in no triangle, and no triangle at all."""
    near = np.zeros((140, 140), bool)
    near[:50, :50], near[50:90, 50:90], near[90:95, 90:95] = drawn(50, 0.3, 3), drawn(40, 0.5, 4), drawn(5, 1.0, 5)
    near[10, 60] = near[95, 96] = near[96, 97] = near[97, 98] = True
    edges = spark.createDataFrame([(int(a) * 10**12 - 5, int(b) * 10**12 - 5) for a, b in zip(*np.nonzero(near))], "src long, dst long")
    monkeypatch.setattr(twins, "PACKED_ARCS", 60)
    found = cliques.enumerate_cliques(edges, 3)
    comp = components.of_cliques(found)
    sizes = {r.comp: r["count"] for r in components.assign_cliques(found, comp).groupBy("comp").count().collect()}
    vertices = {r.comp: r["count"] for r in comp.groupBy("comp").count().collect()}
    monkeypatch.setattr(cliques, "enumerate_cliques", None)
    got = {r.comp: (r.k, r.n, r.t) for r in twins.triangle_components(edges).collect()}
    assert got == {c: (3, vertices[c], t) for c, t in sizes.items()} and len(got) > 2
    assert twins.triangle_components(edges.where("src < 0 AND dst < 20 * 1000000000000 AND dst > 1000000000000")).count() == 0


def test_queries_on_vectors_write_no_triangle(spark, monkeypatch):
    """At 1 GB the list of triangles took more disk than there is."""
    from kcds import queries

    near = drawn(30, 0.4, 7)
    edges = spark.createDataFrame([(int(a), int(b)) for a, b in zip(*np.nonzero(near))], "src long, dst long")
    for module in (queries.cliques, queries.core):
        monkeypatch.setattr(module, "enumerate_cliques" if module is queries.cliques else "with_ids", lambda *a, **b: pytest.fail("triangles are listed"))
    monkeypatch.setattr(queries, "edges", lambda g: lambda spark, d: edges)
    (size,) = queries.Q["cc_clique_sizes3_emb_30"](spark, "").collect()
    (scaled,) = queries.Q["bound_scaling3_emb_30"](spark, "").collect()
    assert size.n_cliques == scaled.t == counted(near, 3)
