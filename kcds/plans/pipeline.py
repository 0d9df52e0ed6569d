"""From an edge table to the densest set: reduce, divide, solve."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from fractions import Fraction
from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds import schema
from kcds.operators import bounds, cliques, components, core, graph, twins
from kcds.operators.flow_bsp import solve_giant
from kcds.operators.search import SearchOptions, best_over_components, solve_components, solve_serially
from kcds.plans.planner import Options, choose_tier
from kcds.session import durable


@dataclass
class Result:
    """The answer and everything measured on the way; ``members`` has columns v, num, den."""

    k: int
    status: str
    members: DataFrame
    solved: DataFrame
    num: int = 0
    den: int = 1
    counts: dict[str, int] = field(default_factory=dict)
    seconds: dict[str, float] = field(default_factory=dict)

    def summary(self) -> DataFrame:
        """One row: k, status, num, den, density, size and the counts of the reduction."""
        spark = self.members.sparkSession
        row = (self.k, self.status, self.num, self.den, round(self.num / self.den, 9), self.members.count(), *[int(self.counts.get(c, 0)) for c in COUNTS])
        return spark.createDataFrame([row], "k long, status string, num long, den long, density double, size long, " + ", ".join(f"{c} long" for c in COUNTS))


COUNTS = ("edges_in", "edges_kept", "n_cliques", "cliques_kept", "vertices_in_cliques", "vertices_kept", "n_components", "flows", "rounds")


class _Clock:
    def __init__(self, seconds: dict[str, float]):
        self.seconds, self.at = seconds, time.monotonic()

    def lap(self, name: str) -> None:
        now = time.monotonic()
        self.seconds[name] = round(now - self.at, 3)
        self.at = now


def reduce_graph(edges: DataFrame, k: int, o: Options, counts: dict[str, int] | None = None, clock: _Clock | None = None) -> tuple[DataFrame, DataFrame | None]:
    """(cliques (cid, members) that can matter, (v, kappa) or None)."""
    counts = {} if counts is None else counts
    if o.prefilter and k > 2:
        edges = durable(graph.dense_enough(edges, k))
        counts["edges_kept"] = edges.count()
    found = core.with_ids(cliques.enumerate_cliques(edges, k, o.enumerate, o.order, o.flush))
    counts["n_cliques"] = found.count()
    if clock:
        clock.lap("enumerate")
    if not counts["n_cliques"] or not o.reduce:
        return found, None
    kappa = core.clique_core(found, o.core)
    counts["vertices_in_cliques"] = kappa.count()
    top = core.densest_core(found, kappa).first()
    counts["core_cliques"], counts["core_size"] = top.n_cliques, top.size
    keep = durable(core.prune_vertices(kappa, top.n_cliques, top.size))
    counts["vertices_kept"] = keep.count()
    if counts["vertices_kept"] < counts["vertices_in_cliques"]:
        found = durable(core.prune_cliques(found, keep))
    counts["cliques_kept"] = found.count()
    if clock:
        clock.lap("core")
    return found, kappa


def divide(found: DataFrame, o: Options, edges: DataFrame | None = None) -> DataFrame:
    """Cliques with their component; without division all of them are one.

    With ``edge_prune`` components hang together by edges that lie in a clique; without it, and with
    ``edges`` given, by every edge between vertices of the cliques, so components are fewer and larger.
    """
    if not o.divide:
        return found.withColumn("comp", F.lit(0).cast("long"))
    unpruned = not o.edge_prune and edges is not None
    if o.components == "cliques" and not unpruned:
        comp = components.of_cliques(found)
    else:
        kept = found.select(F.explode("members").alias("v")).distinct()
        pairs = durable(graph.induced(edges, kept)) if unpruned else core.clique_pairs(found)
        comp = {"cliques": components.star_contract, "lp": components.label_propagation, "star": components.star_contract, "bfs": components.bfs}[o.components](pairs)
    return durable(components.assign_cliques(found, comp))


def densest(edges: DataFrame, k: int, options: Options = Options()) -> Result:
    """The vertex set with the most k-cliques a vertex, exactly; canonically the largest such set.

    A graph without k-cliques has density 0 and an empty answer (status NO_CLIQUE).
    """
    spark = edges.sparkSession
    counts: dict[str, int] = {}
    seconds: dict[str, float] = {}
    clock = _Clock(seconds)
    edges = durable(edges)
    counts["edges_in"] = counts["edges_kept"] = edges.count()
    whole, edges = twins.split_complete(edges, k)
    clock.lap("edges")
    found, _ = reduce_graph(edges, k, options, counts, clock)
    if whole is not None:
        return _with_complete(whole, found, k, options, counts, clock, edges)
    if not counts["n_cliques"]:
        none = spark.createDataFrame([], "v long, num long, den long")
        return Result(k, "NO_CLIQUE", none, spark.createDataFrame([], schema.SOLVED), 0, 1, counts, seconds)
    return _concluded(_solved(found, edges, k, options, counts, clock), k, options, counts, clock)


def _with_complete(whole: DataFrame, found: DataFrame, k: int, options: Options, counts: dict[str, int], clock: _Clock, edges: DataFrame) -> Result:
    """The answer where some components are complete: these are settled, the others solved, none that lies below the settled ones."""
    done = durable(twins.settled(whole, k))
    top = max(Fraction(r.num, r.den) for r in done.select("num", "den").distinct().collect())  # as many as there are sizes
    listed = counts["n_cliques"]
    solved = done.union(_solved(found, edges, k, options, counts, clock, top)) if listed else done
    n = done.select(F.size("members").cast("long").alias("n"))
    per = {r.n: r.c for r in n.groupBy("n").agg(F.count("*").alias("c")).collect()}
    counts["n_cliques"] = listed + sum(c * comb(x, k) for x, c in per.items())
    counts["cliques_kept"] = counts.get("cliques_kept", listed) + counts["n_cliques"] - listed
    for name in ("vertices_in_cliques", "vertices_kept"):
        counts[name] = counts.get(name, 0) + sum(c * x for x, c in per.items())
    counts["edges_kept"] += sum(c * comb(x, 2) for x, c in per.items())
    counts["n_components"] = counts.get("n_components", 0) + sum(per.values())
    return _concluded(durable(solved), k, options, counts, clock)


def _solved(found: DataFrame, edges: DataFrame, k: int, options: Options, counts: dict[str, int], clock: _Clock, witness: Fraction | None = None) -> DataFrame:
    """Every component of the cliques with its optimum."""
    placed = divide(found, options, edges)
    sizes = durable(placed.groupBy("comp").agg(F.count("*").alias("t")))
    counts["n_components"] = sizes.count()
    clock.lap("divide")
    largest = sizes.agg(F.max("t")).first()[0]
    # the densest core is a witness: a component whose bound is below it is skipped; a tie must stay for the maximal answer
    floor = Fraction(counts["core_cliques"], counts["core_size"]) if "core_size" in counts and options.search.tie == "maximal" else None
    if floor is not None and witness is not None:
        floor = max(floor, witness)
    if options.schedule == "serial":
        order = [r.comp for r in sizes.orderBy(F.desc("t"), "comp").collect()]
        solved = durable(solve_serially(placed, order, options.search))
    elif choose_tier(largest * k, options) == "local":
        solved = durable(solve_components(placed, options.search, floor))
    else:
        giant = sizes.where(F.lit(options.tier == "bsp") | (F.col("t") * k > _limit(options)))
        small = placed.join(giant, "comp", "left_anti")
        solved = durable(solve_components(small, options.search, floor))
        for r in giant.collect():  # as many as exceed one task's memory
            solved = solved.union(solve_giant(placed.where(F.col("comp") == r.comp), k))
        solved = durable(solved)
    return solved


def _concluded(solved: DataFrame, k: int, options: Options, counts: dict[str, int], clock: _Clock) -> Result:
    members = durable(best_over_components(solved, options.search.tie))
    head = members.first()
    best = Fraction(head.num, head.den)
    totals = solved.agg(F.sum("flows"), F.sum("rounds"), F.count_if(F.col("status") == "TIMEOUT")).first()
    counts["flows"], counts["rounds"] = totals[0], totals[1]
    clock.lap("search")
    return Result(k, "TIMEOUT" if totals[2] else "OPTIMAL", members, solved, best.numerator, best.denominator, counts, clock.seconds)


def _limit(o: Options) -> int:
    from kcds.plans.planner import LOCAL_SLOTS

    return LOCAL_SLOTS


def sweep(edges: DataFrame, ks: tuple[int, ...] = (2, 3, 4, 5, 6), options: Options = Options()) -> DataFrame:
    """Summaries for several k."""
    edges = durable(edges)
    out = None
    for k in ks:
        row = densest(edges, k, options).summary()
        out = row if out is None else out.union(row)
    return out


def component_bounds(edges: DataFrame, k: int, options: Options = Options()) -> DataFrame:
    """All bounds of every component that survives the reduction, as bounds.bound_table."""
    found, kappa = reduce_graph(durable(edges), k, options)
    if found.isEmpty():
        return edges.sparkSession.createDataFrame([], "comp long, bound string, kind string, num decimal(38,0), den decimal(38,0), always boolean")
    return bounds.bound_table(component_stats(found, kappa, k))


def component_stats(found: DataFrame, kappa: DataFrame, k: int) -> DataFrame:
    comp = components.of_cliques(found)
    return durable(bounds.component_stats(found, kappa, comp, k))


DEFAULT_SEARCH = SearchOptions()
