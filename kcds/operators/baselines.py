"""What the exact search is compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds import schema
from kcds.operators import core
from kcds.operators.search import SearchOptions, solve_components
from kcds.plans.pipeline import Result, densest
from kcds.plans.planner import Options


def serial_exact(edges: DataFrame, k: int, ub: str = "maxcore") -> Result:
    """The serial reference: components one after another, augmenting paths, one upper bound.

    ``ub='maxcore'`` is the first serial variant, ``ub='certified'`` the one with the combined bounds.
    """
    search = SearchOptions(search="bisect", flow="augmenting", ub=ub, lb="core")
    return densest(edges, k, Options(schedule="serial", core="peel", components="bfs", search=search))


def parallel_exact(edges: DataFrame, k: int) -> Result:
    """Components and enumeration in parallel, augmenting paths inside each."""
    return densest(edges, k, Options(enumerate="ego", search=SearchOptions(search="bisect", flow="augmenting", ub="maxcore", lb="core")))


def hash_cliques(edges: DataFrame, k: int) -> DataFrame:
    """(members, n_slots): recursive enumeration with hash sets in one task, each clique kept once with every member.

    The storage model of the serial reference; for graphs that fit one task only, so it refuses larger ones.
    """
    if edges.count() > 2_000_000:
        raise ValueError("the hash-based store is a single-task baseline")

    def run(table: pa.Table) -> pa.Table:
        later: dict[int, set[int]] = {}
        for a, b in zip(table.column("src").to_pylist(), table.column("dst").to_pylist()):
            later.setdefault(a, set()).add(b)
        found: dict[frozenset, int] = {}

        def grow(chosen: tuple, cand: set) -> None:
            if len(chosen) == k:
                found[frozenset(chosen)] = k * k
                return
            for v in sorted(cand):
                grow((*chosen, v), cand & later.get(v, set()))

        for v, outs in later.items():
            grow((v,), outs)
        return pa.table({"members": pa.array([sorted(c) for c in found], pa.list_(pa.int64())), "n_slots": pa.array(list(found.values()), pa.int64())})

    return edges.groupBy(F.lit(0).alias("one")).applyInArrow(run, "members array<long>, n_slots long")


def brute_force(cliques: DataFrame) -> DataFrame:
    """One row in layout schema.SOLVED over all vertex subsets; at most 20 vertices."""

    def run(table: pa.Table) -> pa.Table:
        raw = np.array(table.column("members").to_pylist())
        ids, at = np.unique(raw, return_inverse=True)
        n = len(ids)
        if n > 20:
            raise ValueError("brute force takes at most 20 vertices")
        masks = np.zeros(len(raw), np.int64)
        for column in at.reshape(raw.shape).T:
            masks |= np.int64(1) << column
        sets = np.arange(1, 1 << n)
        inside = np.zeros(len(sets), np.int64)
        for m in masks:
            inside += (sets & m) == m
        size = np.bitwise_count(sets).astype(np.int64)
        best = 0
        for i in range(1, len(sets)):
            left, right = inside[i] * size[best], inside[best] * size[i]
            if left > right or (left == right and size[i] > size[best]):
                best = i
        chosen = ids[[bool(int(sets[best]) >> j & 1) for j in range(n)]].tolist()
        from math import gcd

        g = gcd(int(inside[best]), int(size[best]))
        cols = [[0], [int(inside[best]) // g], [int(size[best]) // g], [chosen], [0], [0], [0], [0], [0.0], ["OPTIMAL"]]
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), *[pa.int64()] * 4, pa.float64(), pa.string()]
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["comp", "num", "den", "members", "flows", "rounds", "pushes", "relabels", "seconds", "status"])

    return cliques.select("members").groupBy(F.lit(0).alias("one")).applyInArrow(run, schema.SOLVED)


def greedy_peel(cliques: DataFrame) -> DataFrame:
    """One row (tau, n_cliques, size): the best clique core, at least 1/k of the optimum."""
    return core.densest_core(cliques, core.clique_core(cliques, "peel"))


def edge_centric(cliques: DataFrame) -> DataFrame:
    """solve_components with flows that look at every arc in every round."""
    from kcds.operators.flow import FlowOptions

    return solve_components(cliques, SearchOptions(flow_options=FlowOptions(scan="edge")))


