"""Connected components: label propagation, star contraction, breadth-first search, and over cliques directly."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds.session import durable, release

#: Edges that one partition of an iteration holds; smaller graphs run in fewer partitions, tiny ones without any shuffle.
PARTITION_EDGES = 200_000


def both_ways(edges: DataFrame) -> DataFrame:
    """Every edge in both directions, made in place: a frame in one partition stays in one and needs no shuffle."""
    ways = F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return edges.select(F.explode(ways).alias("e")).select("e.src", "e.dst")


def star_contract(edges: DataFrame) -> DataFrame:
    """(v, comp) for every end of an edge (src, dst); comp is the smallest id of the component.

    Alternates large-star and small-star steps until the edge set no longer changes: every
    step hangs neighbours on the smallest one nearby, so even long chains collapse in a number
    of rounds that grows with the square of the logarithm of their length.  Each step groups
    and joins on one vertex; no neighbour list is ever gathered in a task.
    """
    pairs = durable(edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct())
    parts = -(-pairs.count() // PARTITION_EDGES) or 1
    pairs = pairs.coalesce(parts)
    seen = None
    while True:
        arcs = both_ways(pairs)
        low = arcs.groupBy("src").agg(F.min("dst").alias("near")).select(F.col("src").alias("u"), F.least("src", "near").alias("low"))
        # large star: larger neighbours of u hang on the smallest vertex around u
        large = arcs.where("dst > src").join(low, F.col("src") == F.col("u")).select(F.col("low").alias("src"), "dst").where("src <> dst").distinct()
        # small star: u and its smaller neighbours hang on the smallest of them
        low2 = large.groupBy("dst").agg(F.min("src").alias("low")).withColumnRenamed("dst", "u")
        joined = large.join(low2, F.col("dst") == F.col("u"))
        small = joined.select(F.col("low").alias("to"), F.explode(F.array("src", "dst")).alias("dst")).withColumnRenamed("to", "src")
        pairs = durable(small.where("src <> dst").distinct()).coalesce(parts)
        state = tuple(pairs.agg(F.count("*"), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)"))).first())
        if state == seen:
            break
        seen = state
        if parts > 1:  # a graph in one partition leaves no shuffle files behind
            release()
    roots = pairs.groupBy("dst").agg(F.min("src").alias("comp")).select(F.col("dst").alias("v"), "comp")
    return roots.select(F.explode(F.array("v", "comp")).alias("v"), "comp").distinct()


def label_propagation(edges: DataFrame) -> DataFrame:
    """(v, comp): every vertex takes the smallest label around it until none changes; rounds grow with the diameter."""
    arcs = durable(both_ways(edges.where("src <> dst")).distinct())
    labels = durable(arcs.select(F.col("src").alias("v")).distinct().withColumn("comp", F.col("v")))
    while True:
        offered = arcs.join(labels, F.col("src") == F.col("v")).groupBy(F.col("dst").alias("u")).agg(F.min("comp").alias("offer"))
        merged = labels.join(offered, F.col("v") == F.col("u"), "left").select("v", F.least("comp", F.coalesce("offer", "comp")).alias("comp"), (F.col("offer") < F.col("comp")).alias("moved"))
        merged = durable(merged)
        labels = merged.select("v", "comp")
        if merged.where("moved").isEmpty():
            return labels


def bfs(edges: DataFrame) -> DataFrame:
    """(v, comp) by growing every component from its smallest vertex: only vertices whose label just changed are expanded."""
    arcs = durable(both_ways(edges.where("src <> dst")).distinct())
    labels = durable(arcs.select(F.col("src").alias("v")).distinct().withColumn("comp", F.col("v")))
    frontier = labels
    while not frontier.isEmpty():
        offered = arcs.join(frontier, F.col("src") == F.col("v")).groupBy(F.col("dst").alias("u")).agg(F.min("comp").alias("offer"))
        better = labels.join(offered, (F.col("v") == F.col("u")) & (F.col("offer") < F.col("comp")))
        frontier = durable(better.select("v", F.col("offer").alias("comp")))
        labels = durable(labels.join(frontier.select(F.col("v").alias("f"), F.col("comp").alias("fresh")), F.col("v") == F.col("f"), "left").select("v", F.coalesce("fresh", "comp").alias("comp")))
    return labels


def of_cliques(cliques: DataFrame) -> DataFrame:
    """(v, comp) straight from cliques (members array): the chain through each clique's members has the same components."""
    chain = cliques.select(F.explode(F.arrays_zip(F.slice("members", 1, F.size("members") - 1).alias("src"), F.slice("members", 2, F.size("members") - 1).alias("dst"))).alias("e"))
    return star_contract(chain.select("e.src", "e.dst"))


def assign_cliques(cliques: DataFrame, comp: DataFrame) -> DataFrame:
    """Cliques with the component of their members."""
    return cliques.join(comp, F.element_at("members", 1) == F.col("v")).drop("v")
