"""Bounds whose numerators exceed 64 bits."""

from __future__ import annotations

from fractions import Fraction
from math import comb

from kcds import queries
from kcds.operators import bounds, metrics

STATS = "comp long, k int, n long, t long, kappa_max long, d_max long, sum_d2 decimal(38,0)"


def complete(spark, *sizes: int, k: int = 4):
    rows = spark.createDataFrame([(i, w) for i, w in enumerate(sizes)], "rep long, w long")
    from kcds.operators import twins

    return twins.complete_stats(rows, k).to(spark.createDataFrame([], STATS).schema)


def test_moment_of_large_complete_components(spark, monkeypatch):
    """Complete hosts of thousands of pages: the sum of squares over them has 24 digits."""
    sizes = [2171, 2180, 2203]
    stats = bounds.global_stats(complete(spark, *sizes))
    t, d2 = sum(comb(n, 4) for n in sizes), sum(n * comb(n - 1, 3) ** 2 for n in sizes)
    assert Fraction(d2, 16 * t).numerator > 2**63
    table = {r.bound: Fraction(int(r.num), int(r.den)) for r in bounds.bound_table(stats).collect()}
    assert table["ub_moment"] == Fraction(d2, 16 * t) and table["lb_density"] == Fraction(t, sum(sizes))
    monkeypatch.setattr(queries, "stats_of_graph", lambda e, k: complete(spark, *sizes))
    (row,) = queries.whole_bounds(None, 4).collect()
    assert abs(row.ub_moment / float(Fraction(d2, 16 * t)) - 1) < 1e-12


def test_tightness_takes_decimals(spark):
    solved = spark.createDataFrame([(0, comb(2203, 4), 2203)], "comp long, num long, den long")
    rows = {r.bound: r for r in metrics.tightness(bounds.bound_table(complete(spark, 2203)), solved).collect()}
    assert rows["ub_complete"].ratio == rows["lb_density"].ratio == 1.0 and not any(r.violated for r in rows.values())
