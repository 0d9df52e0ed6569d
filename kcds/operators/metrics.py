"""Cost, accuracy and imbalance measures of runs and graphs."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kcds.operators import cliques, core, twins
from kcds.session import durable, release


def footprint(n: int, t: int, k: int) -> dict[str, int]:
    """Slots of the flat clique store and of a hash-based one, and the size of the flow network."""
    return {"flat_slots": t * k, "hash_slots": t * k * k + t * k, "nodes": n + t + 2, "forward_arcs": 2 * n + 2 * k * t, "residual_arcs": 4 * n + 4 * k * t}


def footprint_table(found: DataFrame, k: int) -> DataFrame:
    """The model of ``footprint`` over the cliques (members) as one row."""
    return footprint_of_degrees(core.clique_degree(found), k)


def footprint_of_degrees(degrees: DataFrame, k: int) -> DataFrame:
    """The same from clique degrees (v, cdeg), which need no cliques written."""
    per = degrees.agg(F.expr(f"coalesce(sum(cdeg), 0) div {k}").alias("t"), F.count("*").alias("n"))
    return per.select("n", "t", (F.col("t") * k).alias("flat_slots"), (F.col("t") * k * k + F.col("t") * k).alias("hash_slots"), (F.col("n") + F.col("t") + 2).alias("nodes"), (2 * F.col("n") + 2 * k * F.col("t")).alias("forward_arcs"))


def degree_histogram(found: DataFrame) -> DataFrame:
    """(cdeg, n_vertices): how many vertices lie in how many cliques."""
    return core.clique_degree(found).groupBy("cdeg").agg(F.count("*").alias("n_vertices"))


def task_histogram(edges: DataFrame, order: str = "core") -> DataFrame:
    """(task_size, n_tasks): imbalance of the work behind each root."""
    return cliques.task_sizes(edges, order).groupBy("task_size").agg(F.count("*").alias("n_tasks"))


def gini(histogram: DataFrame, value: str, count: str) -> DataFrame:
    """One row (total, mass, gini) from a histogram: running sums over distinct values, so rows stay few.  Of no values total is 0, mass and gini are null."""
    h = histogram.select(F.col(value).cast("double").alias("x"), F.col(count).cast("double").alias("c"))
    h = h.withColumn("mass", F.sum(F.col("x") * F.col("c")).over(Window.orderBy("x").rowsBetween(Window.unboundedPreceding, 0)))
    total = h.agg(F.sum("c").alias("n"), F.sum(F.col("x") * F.col("c")).alias("s"), F.sum(F.col("c") * (2 * F.col("mass") - F.col("x") * F.col("c"))).alias("area"))
    return total.select(F.coalesce("n", F.lit(0)).cast("long").alias("total"), F.col("s").cast("long").alias("mass"), F.round(1 - F.col("area") / (F.col("n") * F.col("s")), 6).alias("gini"))


def tightness(bounds: DataFrame, solved: DataFrame) -> DataFrame:
    """(comp, bound, kind, ratio, violated): each bound against the component's optimum."""
    best = solved.select(F.col("comp").alias("comp2"), F.col("num").alias("n2"), F.col("den").alias("d2"))
    big = "decimal(38,0)"
    left, right = F.col("num").cast(big) * F.col("d2"), F.col("n2").cast(big) * F.col("den")
    wrong = F.when(F.col("kind") == "upper", left < right).otherwise(left > right)
    return bounds.join(best, F.col("comp") == F.col("comp2")).select("comp", "bound", "kind", F.round(left.cast("double") / right.cast("double"), 9).alias("ratio"), wrong.alias("violated"))


def search_trace(edges: DataFrame, k: int, variants: dict[str, object]) -> DataFrame:
    """(variant, num, den, flows, rounds, pushes, relabels, seconds) of each variant's search on the same reduced cliques."""
    from kcds.operators.search import solve_components
    from kcds.plans.pipeline import divide, reduce_graph
    from kcds.plans.planner import Options

    whole, edges = twins.split_complete(edges, k)
    found, _ = reduce_graph(edges, k, Options())
    done = durable(twins.settled(whole, k)) if whole is not None else None
    placed = None if done is not None and found.isEmpty() else divide(found, Options())
    out = None
    for name, search in variants.items():
        solved = done if placed is None else solve_components(placed, search) if done is None else solve_components(placed, search).union(done)
        density = F.max_by(F.struct("num", "den"), F.col("num").cast("double") / F.col("den"))
        row = solved.agg(density.alias("best"), *[F.sum(c).alias(c) for c in ("flows", "rounds", "pushes", "relabels", "seconds")])
        row = row.select(F.lit(name).alias("variant"), "best.num", "best.den", "flows", "rounds", "pushes", "relabels", "seconds")
        out = row if out is None else out.union(row)
    return out


def enumeration_trace(edges: DataFrame, k: int, variants: dict[str, dict]) -> DataFrame:
    """(variant, n_cliques, n_rows, seconds): cliques, partial cliques carried between levels, and time until the cliques are written.

    ``variants`` maps a name to arguments of cliques.enumerate_cliques; n_rows is null where a method has no levels.
    """
    out = None
    for name, how in variants.items():
        began = time.monotonic()
        n = durable(cliques.enumerate_cliques(edges, k, **how)).count()
        seconds = round(time.monotonic() - began, 3)
        levels = how.get("method", "expand") == "expand"
        release()  # the cliques written are counted and no longer needed
        rows = cliques.level_rows(edges, k, how.get("order", "core")).agg(F.sum("n_rows")).first()[0] if levels else None
        release()
        row = edges.sparkSession.createDataFrame([(name, n, rows, seconds)], "variant string, n_cliques long, n_rows long, seconds double")
        out = row if out is None else out.union(row)
    return out


def overall(runs: dict[str, object]) -> DataFrame:
    """(system, k, status, num, den, size, seconds, speedup): the results of several systems side by side, the first one as the measure of speed.

    ``runs`` maps a name to a function without arguments that gives a pipeline.Result.
    """
    out, first = None, None
    for name, run in runs.items():
        began = time.monotonic()
        r = run()
        seconds = time.monotonic() - began
        first = first or seconds
        row = r.summary().select(F.lit(name).alias("system"), "k", "status", "num", "den", "size", F.lit(round(seconds, 3)).alias("seconds"), F.lit(round(first / seconds, 3)).alias("speedup"))
        out = row if out is None else out.union(row)
    return out
