"""Exact search for the densest set of each component, and over all components."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds import schema
from kcds.operators import bounds as B
from kcds.operators.flow import FlowOptions, Network, PushRelabel, Stats, augmenting


@dataclass(frozen=True)
class SearchOptions:
    search: str = "newton"  # newton: jump to the density of the witness | bisect: halve the interval
    flow: str = "push_relabel"  # | augmenting
    ub: str = "certified"  # certified: min3 checked by one flow | a mode of bounds.MODES
    lb: str = "density"  # where the search starts: density of the whole component | core: its densest clique core
    tie: str = "maximal"  # maximal: the union of all optimal sets | any: the first found
    flow_options: FlowOptions = field(default_factory=FlowOptions)
    deadline_s: float = 0.0  # seconds after which a component answers with its best set so far; 0: none


class _Tester:
    def __init__(self, net: Network, o: SearchOptions, stats: Stats):
        self.net, self.o, self.stats = net, o, stats
        self.state = PushRelabel(net, o.flow_options, stats)

    def __call__(self, at: Fraction) -> tuple[np.ndarray | None, np.ndarray]:
        """(a set denser than ``at`` or None, the largest minimum-cut side)."""
        if self.o.flow == "augmenting":
            return augmenting(self.net, at.numerator, at.denominator, self.stats)
        found = self.state.solve(at.numerator, at.denominator)
        return found, self.state.tight


def local_core_values(members: np.ndarray, n: int) -> np.ndarray:
    """Clique-core value of every vertex by peeling, for one component in memory."""
    t, k = members.shape
    alive = np.ones(t, bool)
    kappa = np.zeros(n, np.int64)
    present = np.ones(n, bool)
    level = 0
    while present.any():
        deg = np.bincount(members[alive].reshape(-1), minlength=n)
        level = max(level, int(deg[present].min()))
        gone = present & (deg <= level)
        kappa[gone] = level
        present &= ~gone
        alive &= ~gone[members].any(axis=1)
    return kappa


def _density(net: Network, chosen: np.ndarray) -> Fraction:
    return Fraction(net.cliques_inside(chosen), int(chosen.sum()))


def _start(net: Network, o: SearchOptions, kappa: np.ndarray) -> tuple[Fraction, np.ndarray]:
    """A stored witness to start from, never a bare bound: the whole component, or its densest clique core."""
    best = np.ones(net.n, bool)
    value = _density(net, best)
    if o.lb == "core":
        for tau in np.unique(kappa):
            core = kappa >= tau
            d = _density(net, core)
            if d > value:
                value, best = d, core
    return value, best


def solve_component(members: np.ndarray, n: int, o: SearchOptions, floor: Fraction | None = None) -> tuple[Fraction, np.ndarray, Stats, str]:
    """(density, chosen, work, status) of the densest set of one component.

    ``floor``: a density reached elsewhere; a component that cannot exceed it (or reach it, for the
    maximal answer) is left with its starting set and status SKIPPED.
    """
    net, stats = Network(members, n), Stats()
    began = time.monotonic()
    kappa = local_core_values(members, n)
    low, best = _start(net, o, kappa)
    table = B.upper_bounds(n, net.t, net.k, int(kappa.max()), int(net.degree.max()), int((net.degree.astype(object) ** 2).sum()))
    if floor is not None and B.upper(table, "sound") < floor:  # decided without a flow
        return low, best, stats, "SKIPPED"
    test = _Tester(net, o, stats)
    tight = None
    if o.ub == "certified":
        high = B.upper(table, "min3")
        if not B.upper(table, "sound") <= high:  # a bound that may fail decides: let one flow confirm it
            high = max(high, low)
            found, tight = test(high)
            if found is not None:
                low, best = _density(net, found), found
                high = B.upper(table, "sound")
    else:
        high = B.upper(table, o.ub)
    if floor is not None and (high < floor or (high == floor and o.tie == "any")):
        return low, best, stats, "SKIPPED"
    status = "OPTIMAL"
    gap = Fraction(1, n * (n - 1)) if n > 1 else Fraction(1)
    closed_at = high if tight is not None and o.ub == "certified" else None
    while True:
        if o.deadline_s and time.monotonic() - began > o.deadline_s:
            status = "TIMEOUT"
            break
        if o.search == "newton":
            found, side = test(low)
            if found is None:
                tight = side
                break
            low, best = _density(net, found), found
        else:
            if high - low < gap:
                break
            middle = (low + high) / 2
            grid = 4 * n * max(1, n - 1)
            middle = Fraction(int(middle * grid), grid) if low < Fraction(int(middle * grid), grid) < high else middle
            found, _ = test(middle)
            if found is None:
                high = middle
            else:
                low, best = max(low, _density(net, found)), found
    if o.tie == "maximal" and status == "OPTIMAL":
        if o.search != "newton" or closed_at is not None and tight is None:
            found, tight = test(low)
            if found is not None:  # only after an upper bound that does not hold
                return solve_component(members, n, SearchOptions(search="newton", flow=o.flow, ub="sound", tie=o.tie, flow_options=o.flow_options))
        if tight is not None and tight.any() and _density(net, tight) == low:
            best = tight
    return low, best, stats, status


def _group_solver(o: SearchOptions, floor: Fraction | None):
    def run(table: pa.Table) -> pa.Table:
        comp = table.column("comp")[0].as_py()
        flat = table.column("members").combine_chunks()
        raw = np.asarray(flat.flatten()).reshape(len(flat), -1)
        ids, at = np.unique(raw, return_inverse=True)
        began = time.monotonic()
        value, chosen, st, status = solve_component(at.reshape(raw.shape), len(ids), o, floor)
        cols = [[comp], [value.numerator], [value.denominator], [ids[chosen].tolist()], [st.flows], [st.rounds], [st.pushes], [st.relabels], [time.monotonic() - began], [status]]
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), *[pa.int64()] * 4, pa.float64(), pa.string()]
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["comp", "num", "den", "members", "flows", "rounds", "pushes", "relabels", "seconds", "status"])

    return run


def solve_components(cliques: DataFrame, o: SearchOptions = SearchOptions(), floor: Fraction | None = None) -> DataFrame:
    """One row per component of cliques (members, comp), solved in one task each; layout schema.SOLVED."""
    return cliques.select("comp", "members").groupBy("comp").applyInArrow(_group_solver(o, floor), schema.SOLVED)


def solve_serially(cliques: DataFrame, order: list[int], o: SearchOptions = SearchOptions()) -> DataFrame:
    """The components one after another in the given order, each starting from the best density so far."""
    best: Fraction | None = None
    out = None
    for comp in order:
        row = solve_components(cliques.where(F.col("comp") == comp), o, best)
        rows = row.collect()  # one row
        fresh = cliques.sparkSession.createDataFrame(rows, schema.SOLVED)
        for r in rows:
            d = Fraction(r.num, r.den)
            best = d if best is None or d > best else best
        out = fresh if out is None else out.union(fresh)
    return out if out is not None else cliques.sparkSession.createDataFrame([], schema.SOLVED)


def best_over_components(solved: DataFrame, tie: str = "maximal") -> DataFrame:
    """(v, num, den): the densest set over all components; with ``maximal`` the union of equally dense ones."""
    ratio = F.col("num").cast("double") / F.col("den").cast("double")
    near = solved.agg(F.max(ratio)).first()[0]
    if near is None:
        return solved.select(F.explode("members").alias("v"), "num", "den")
    # the few distinct fractions that doubles cannot tell from the largest are compared exactly
    top = solved.where(ratio >= near * (1 - 1e-12)).select("num", "den").distinct().collect()
    best = max(Fraction(r.num, r.den) for r in top)
    rows = solved.where((F.col("num") == best.numerator) & (F.col("den") == best.denominator))
    if tie == "any":
        rows = rows.orderBy("comp").limit(1)
    return rows.select(F.explode("members").alias("v"), "num", "den")
