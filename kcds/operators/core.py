"""Clique degrees, clique-core values, the densest core, and the pruning that follows from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kcds.operators.graph import h_indices
from kcds.session import durable


def clique_degree(cliques: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """(v, cdeg): cliques through each vertex; with ``vertices`` those in none appear with 0."""
    deg = cliques.select(F.explode("members").alias("v")).groupBy("v").agg(F.count("*").alias("cdeg"))
    if vertices is None:
        return deg
    return vertices.select("v").join(deg, "v", "left").select("v", F.coalesce("cdeg", F.lit(0)).cast("long").alias("cdeg"))


def with_ids(cliques: DataFrame) -> DataFrame:
    """Cliques numbered; the numbering is fixed by the checkpoint."""
    return durable(cliques.select(F.monotonically_increasing_id().alias("cid"), "members"))


def _drop(cliques: DataFrame, gone: DataFrame) -> DataFrame:
    """Cliques without a member among gone (v); a clique dies once, however many of its members leave together."""
    dead = cliques.select("cid", F.explode("members").alias("v")).join(gone, "v", "left_semi").select("cid").distinct()
    return cliques.join(dead, "cid", "left_anti")


def tau_core(cliques: DataFrame, tau: int) -> DataFrame:
    """(v): the largest vertex set in which every vertex lies in at least tau of the cliques inside it."""
    live = with_ids(cliques)
    while True:
        deg = clique_degree(live)
        weak = durable(deg.where(F.col("cdeg") < tau).select("v"))
        if weak.isEmpty():
            return deg.select("v")
        live = durable(_drop(live, weak))


def clique_core(cliques: DataFrame, method: str = "hindex") -> DataFrame:
    """(v, kappa) for every vertex in a clique.

    ``peel`` jumps from level to level: the smallest remaining clique degree sets the level,
    its vertices leave together with their cliques.  ``hindex`` starts from clique degrees and
    replaces each value by the h-index of its cliques' smallest other value until nothing moves;
    it needs far fewer rounds and reaches the same values.
    """
    live = with_ids(cliques)
    if method == "hindex":
        incidence = durable(live.select("cid", F.explode("members").alias("v")))
        state = durable(clique_degree(live).withColumnRenamed("cdeg", "kappa"))
        while True:
            valued = incidence.join(state, "v")
            # smallest and second smallest value of each clique give everyone the smallest among the others
            two = valued.groupBy("cid").agg(F.slice(F.sort_array(F.collect_list(F.struct("kappa", "v"))), 1, 2).alias("two"))
            other = valued.join(two, "cid").select("v", "kappa", F.when(F.col("two")[0]["v"] == F.col("v"), F.col("two")[1]["kappa"]).otherwise(F.col("two")[0]["kappa"]).alias("low"))
            fresh = h_indices(other, "v", "low").join(state, "v")
            merged = durable(fresh.select("v", F.least("kappa", "h").alias("kappa"), (F.col("h") < F.col("kappa")).alias("moved")))
            state = merged.select("v", "kappa")
            if merged.where("moved").isEmpty():
                return state
    done, level = None, 0
    deg = durable(clique_degree(live))
    while True:
        least = deg.agg(F.min("cdeg")).first()[0]
        if least is None:
            return done if done is not None else deg.select("v", F.col("cdeg").alias("kappa"))
        level = max(level, least)
        gone = deg.where(F.col("cdeg") <= level).select("v")
        live = durable(_drop(live, gone))
        left = durable(clique_degree(live))
        fresh = deg.select("v").join(left.select("v"), "v", "left_anti").withColumn("kappa", F.lit(level).cast("long"))
        done = durable(fresh if done is None else done.union(fresh))
        deg = left


def core_table(cliques: DataFrame, kappa: DataFrame) -> DataFrame:
    """(tau, n_cliques, size): every core of the nest, from running sums over descending levels."""
    level = clique_levels(cliques, kappa).groupBy("level").agg(F.count("*").alias("n"))
    sizes = kappa.groupBy("kappa").agg(F.count("*").alias("m"))
    both = sizes.join(level, F.col("kappa") == F.col("level"), "left").select(F.col("kappa").alias("tau"), F.coalesce("n", F.lit(0)).alias("n"), "m")
    down = Window.orderBy(F.desc("tau")).rowsBetween(Window.unboundedPreceding, 0)  # one row per distinct value
    return both.select("tau", F.sum("n").over(down).alias("n_cliques"), F.sum("m").over(down).alias("size"))


def clique_levels(cliques: DataFrame, kappa: DataFrame) -> DataFrame:
    """Cliques with level, the smallest core value among their members."""
    numbered = cliques if "cid" in cliques.columns else with_ids(cliques)
    low = numbered.select("cid", F.explode("members").alias("v")).join(kappa, "v").groupBy("cid").agg(F.min("kappa").alias("level"))
    return numbered.join(low, "cid")


def densest_core(cliques: DataFrame, kappa: DataFrame) -> DataFrame:
    """One row (tau, n_cliques, size) of the core with the most cliques a vertex; the larger core on ties."""
    table = core_table(cliques, kappa)
    density = F.col("n_cliques").cast("double") / F.col("size")
    return table.orderBy(density.desc(), F.col("size").desc()).limit(1)


def prune_vertices(kappa: DataFrame, num: int, den: int) -> DataFrame:
    """(v) that can belong to a set of density num/den or more: kappa >= num/den, compared in whole numbers."""
    big = "decimal(38,0)"
    return kappa.where(F.col("kappa").cast(big) * F.lit(den).cast(big) >= F.lit(num).cast(big)).select("v")


def prune_cliques(cliques: DataFrame, keep: DataFrame) -> DataFrame:
    """Cliques all of whose members are kept."""
    numbered = cliques if "cid" in cliques.columns else with_ids(cliques)
    inside = numbered.select("cid", F.explode("members").alias("v")).join(keep, "v", "left_semi").groupBy("cid").agg(F.count("*").alias("n_in"))
    return numbered.join(inside, "cid").where(F.col("n_in") == F.size("members")).drop("n_in")


def clique_pairs(cliques: DataFrame) -> DataFrame:
    """(src, dst): all member pairs of all cliques, each once."""
    pairs = F.flatten(F.transform("members", lambda a: F.transform(F.filter("members", lambda b: b > a), lambda b: F.struct(a.alias("src"), b.alias("dst")))))
    return cliques.select(F.explode(pairs).alias("p")).select("p.src", "p.dst").distinct()


def prune_edges(edges: DataFrame, cliques: DataFrame) -> DataFrame:
    """Edges that lie in at least one of the cliques."""
    return edges.join(clique_pairs(cliques), ["src", "dst"], "left_semi")
