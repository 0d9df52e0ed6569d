"""Lower and upper bounds on the optimal density of each component, as fractions.

Input is the component table of ``component_stats``: comp, n (vertices), t (cliques), k,
kappa_max, d_max, sum_d2 (sum of squared clique degrees).  Two of the bounds described for this
problem are not upper bounds in general (``ub_ratio`` and ``ub_moment``); they are reported, and
``upper`` uses them only in modes that say so.
"""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction
from math import comb

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: (name, whether it holds in general)
UPPER = {"complete": True, "maxcore": True, "closed": True, "ratio": False, "sound": True, "moment": False, "maxdeg": True}
#: What ``upper`` takes the least of in each mode.
MODES = {
    "min3": ("maxcore", "ratio", "moment"),
    "maxcore": ("maxcore",),
    "comb": ("closed",),
    "comb_ratio": ("ratio",),
    "comb_sound": ("sound",),
    "moment": ("moment",),
    "complete": ("complete",),
    "maxdeg": ("maxdeg",),
    "sound": ("complete", "maxcore", "sound", "maxdeg"),
}


def component_stats(cliques: DataFrame, kappa: DataFrame, comp: DataFrame, k: int) -> DataFrame:
    """(comp, k, n, t, kappa_max, d_max, sum_d2) from cliques (members) and (v, kappa), (v, comp)."""
    deg = cliques.select(F.explode("members").alias("v")).groupBy("v").agg(F.count("*").alias("cdeg"))
    rows = comp.join(deg, "v").join(kappa, "v")
    per = rows.groupBy("comp").agg(
        F.count("*").alias("n"),
        F.sum("cdeg").alias("kt"),
        F.max("kappa").alias("kappa_max"),
        F.max("cdeg").alias("d_max"),
        F.sum(F.col("cdeg").cast("decimal(38,0)") * F.col("cdeg")).cast("decimal(38,0)").alias("sum_d2"),
    )
    return per.select("comp", F.lit(k).alias("k"), "n", (F.col("kt") / k).cast("long").alias("t"), "kappa_max", "d_max", "sum_d2")


def global_stats(stats: DataFrame) -> DataFrame:
    """The component table as one row for the whole graph (comp -1): the scope in which no component is told apart."""
    whole = stats.groupBy(F.lit(-1).cast("long").alias("comp"), "k").agg(
        F.sum("n").alias("n"), F.sum("t").alias("t"), F.max("kappa_max").alias("kappa_max"), F.max("d_max").alias("d_max"), F.sum("sum_d2").cast("decimal(38,0)").alias("sum_d2")
    )
    return whole.select("comp", "k", "n", "t", "kappa_max", "d_max", "sum_d2")


def fewest_vertices(t: int, k: int) -> int:
    """The smallest x with C(x, k) >= t, by bisection."""
    low, high = k, k
    while comb(high, k) < t:
        low, high = high, high * 2
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if comb(mid, k) >= t else (mid + 1, high)
    return low


def upper_bounds(n: int, t: int, k: int, kappa_max: int, d_max: int, sum_d2: int) -> dict[str, Fraction]:
    """All upper bounds of one component."""
    x = fewest_vertices(t, k)
    below = Fraction(comb(x - 1, k), x - 1) if x > 1 else Fraction(0)
    return {
        "complete": Fraction(comb(n, k), n),
        "maxcore": Fraction(kappa_max),
        "closed": Fraction(comb(x, k), x),  # as many cliques as x vertices can hold
        "ratio": Fraction(t, x),
        "sound": max(Fraction(t, x), below),  # x vertices hold t at most, fewer hold C(x-1, k) at most
        "moment": Fraction(int(sum_d2), k * k * t) if t else Fraction(0),  # collision mass of the degree distribution
        "maxdeg": Fraction(d_max, k),  # the mean clique degree inside a set is k times its density
    }


def lower_bounds(n: int, t: int, k: int, kappa_max: int) -> dict[str, Fraction]:
    return {"density": Fraction(t, n), "core": Fraction(kappa_max, k)}


def upper(bounds: dict[str, Fraction], mode: str = "sound") -> Fraction:
    return min(bounds[b] for b in MODES[mode])


def bound_table(stats: DataFrame) -> DataFrame:
    """Long table (comp, bound, kind, num, den, always): every bound of every component, ``always`` telling whether it holds in general.

    Numerators and denominators are decimals: a sum of squared clique degrees soon exceeds 64 bits.
    """

    def run(batches):
        for b in batches:
            out: list[tuple] = []
            for r in b.to_pylist():
                args = {c: int(r[c]) for c in ("n", "t", "k", "kappa_max")}
                for name, v in lower_bounds(**args).items():
                    out.append((r["comp"], f"lb_{name}", "lower", v.numerator, v.denominator, True))
                for name, v in upper_bounds(**args, d_max=int(r["d_max"]), sum_d2=int(r["sum_d2"])).items():
                    out.append((r["comp"], f"ub_{name}", "upper", v.numerator, v.denominator, UPPER[name]))
            cols = list(zip(*out)) if out else [[] for _ in range(6)]
            cols[3:5] = [[Decimal(x) for x in c] for c in cols[3:5]]
            kinds = (pa.int64(), pa.string(), pa.string(), pa.decimal128(38, 0), pa.decimal128(38, 0), pa.bool_())
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, kinds)], names=["comp", "bound", "kind", "num", "den", "always"])

    return stats.mapInArrow(run, "comp long, bound string, kind string, num decimal(38,0), den decimal(38,0), always boolean")


def participation(cliques: DataFrame, comp: DataFrame, k: int) -> DataFrame:
    """(comp, collision, collision_entropy, effective_support) of the share each vertex has in its component's clique slots."""
    deg = cliques.select(F.explode("members").alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    mass = comp.join(deg, "v").groupBy("comp").agg(F.sum("d").alias("kt"), F.sum(F.col("d").cast("decimal(38,0)") * F.col("d")).cast("double").alias("d2"))
    p2 = F.col("d2") / (F.col("kt").cast("double") * F.col("kt"))
    return mass.select("comp", p2.alias("collision"), (-F.log(p2)).alias("collision_entropy"), (1 / p2).alias("effective_support"))


def dominance(stats: DataFrame) -> DataFrame:
    """(comp, moment_below_ratio, moment_below_maxcore): which bound is tighter, by the closed tests.

    The moment bound undercuts the ratio bound exactly if the collision mass is below 1/x, and is
    certain to undercut the core bound if the largest clique degree is below k times the largest core value.
    """
    fewest = F.udf(lambda t, k: fewest_vertices(t, k), "long", useArrow=True)
    x = fewest("t", "k")
    wide = "decimal(38,0)"
    below = F.col("sum_d2") * x.cast("decimal(19,0)") < (F.col("t") * F.col("k")).cast(wide) * (F.col("t") * F.col("k"))
    return stats.select("comp", below.alias("moment_below_ratio"), (F.col("d_max") < F.col("k") * F.col("kappa_max")).alias("moment_below_maxcore"))


def scaling(stats: DataFrame) -> DataFrame:
    """(comp, t, growth, share): the order of growth of the combinatorial bound, t^((k-1)/k), and the bound's share of it.

    The share tends to 1 / (k!)^(1/k) as t grows.
    """
    closed = F.udf(lambda t, k: float(Fraction(comb(x := fewest_vertices(t, k), k), x)), "double", useArrow=True)
    growth = F.pow(F.col("t").cast("double"), (F.col("k") - 1) / F.col("k"))
    return stats.select("comp", "t", growth.alias("growth"), (closed("t", "k") / growth).alias("share"))
