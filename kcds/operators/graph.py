"""Simple undirected graphs as edge tables (src < dst, distinct), and what is derived from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kcds.operators.components import both_ways
from kcds.session import durable


def canonical_edges(df: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Edges without loops, duplicates, directions or null ends."""
    a, b = F.col(src).cast("long"), F.col(dst).cast("long")
    return df.where(a.isNotNull() & b.isNotNull() & (a != b)).select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).distinct()


def encode_ids(df: DataFrame, src: str, dst: str) -> tuple[DataFrame, DataFrame]:
    """(edges over dense ids, dictionary (id, key)) for keys of any type; ids follow the order of the keys.

    Ranks come from a range partitioning and per-partition counts, not from one global window.
    """
    keys = df.select(F.col(src).alias("key")).union(df.select(F.col(dst).alias("key"))).where("key IS NOT NULL").distinct()
    ranged = durable(keys.repartitionByRange("key").withColumn("slot", F.spark_partition_id()))
    sizes = ranged.groupBy("slot").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select("slot", before.alias("offset"))  # one row a partition
    place = F.row_number().over(Window.partitionBy("slot").orderBy("key")) - 1
    dictionary = durable(ranged.withColumn("place", place).join(offsets, "slot").select((F.col("offset") + F.col("place")).cast("long").alias("id"), "key"))
    a, b = (dictionary.select(F.col("id").alias(f"{n}_id"), F.col("key").alias(f"{n}_id_key")) for n in ("src", "dst"))
    keyed = df.select(F.col(src).alias("src_key"), F.col(dst).alias("dst_key"))
    pairs = keyed.join(a, F.col("src_key") == F.col("src_id_key")).join(b, F.col("dst_key") == F.col("dst_id_key"))
    return canonical_edges(pairs.select("src_id", "dst_id"), "src_id", "dst_id"), dictionary


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("v")).union(edges.select(F.col("dst").alias("v"))).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    return both_ways(edges).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))


def adjacency(edges: DataFrame) -> DataFrame:
    """(v, nbrs sorted, deg)."""
    return both_ways(edges).groupBy(F.col("src").alias("v")).agg(F.sort_array(F.collect_list("dst")).alias("nbrs"), F.count("*").alias("deg"))


def induced(edges: DataFrame, members: DataFrame) -> DataFrame:
    """Edges with both ends among the members (column v)."""
    m = members.select("v").distinct()
    half = edges.join(m.withColumnRenamed("v", "src"), "src", "left_semi")
    return half.join(m.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst")


def h_index(values: Column) -> Column:
    """The largest h such that h of the array's values are at least h."""
    ordered = F.sort_array(values, asc=False)
    return F.size(F.filter(F.transform(ordered, lambda x, i: x > i), lambda ok: ok)).cast("long")


def h_indices(values: DataFrame, by: str, value: str) -> DataFrame:
    """(by, h): the largest h such that h of a group's values are at least h.

    Values are counted before they meet, and the running count goes over the distinct values of
    a group only, so a hub's values are never gathered in one row.
    """
    counted = values.groupBy(by, value).agg(F.count("*").alias("n"))
    down = Window.partitionBy(by).orderBy(F.desc(value)).rowsBetween(Window.unboundedPreceding, 0)
    return counted.withColumn("upto", F.sum("n").over(down)).groupBy(by).agg(F.max(F.least(F.col(value), F.col("upto"))).cast("long").alias("h"))


def kcore(edges: DataFrame, method: str = "hindex") -> DataFrame:
    """(v, core): the ordinary core value, by a fixpoint of h-indices or by peeling levels."""
    arcs = durable(both_ways(edges))
    if method == "hindex":
        state = durable(arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("core")))
        while True:
            offered = h_indices(arcs.join(state, F.col("dst") == F.col("v")).withColumnRenamed("src", "u"), "u", "core")
            merged = durable(state.join(offered, F.col("v") == F.col("u")).select("v", F.least("core", "h").alias("core"), (F.col("h") < F.col("core")).alias("moved")))
            state = merged.select("v", "core")
            if merged.where("moved").isEmpty():
                return state
    done, level = None, 0
    while True:
        deg = durable(arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg")))
        least = deg.agg(F.min("deg")).first()[0]
        if least is None:
            return done if done is not None else deg.select("v", F.col("deg").alias("core"))
        level = max(level, least)
        gone = deg.where(F.col("deg") <= level).select("v")
        peeled = gone.withColumn("core", F.lit(level).cast("long"))
        # neighbours that lose their last arc leave at the same level
        left = arcs.join(gone.withColumnRenamed("v", "src"), "src", "left_anti").join(gone.withColumnRenamed("v", "dst"), "dst", "left_anti").select("src", "dst")
        left = durable(left)
        bare = deg.select("v").join(gone, "v", "left_anti").join(left.select(F.col("src").alias("v")).distinct(), "v", "left_anti").withColumn("core", F.lit(level).cast("long"))
        fresh = durable(peeled.union(bare))
        done = fresh if done is None else durable(done.union(fresh))
        arcs = left


def orient(edges: DataFrame, order: str = "core", core: DataFrame | None = None) -> DataFrame:
    """(u, v): each edge directed from its lower to its higher end in the total order (core or degree, then id).

    Equal core values are told apart by id, so no edge is lost and out-degrees stay within the degeneracy.
    """
    if order == "id":
        return edges.select(F.col("src").alias("u"), F.col("dst").alias("v"))
    rank = degrees(edges).select("v", F.col("deg").alias("r")) if order == "degree" else (core if core is not None else kcore(edges)).select("v", F.col("core").alias("r"))
    a, b = rank.select(F.col("v").alias("src"), F.col("r").alias("ra")), rank.select(F.col("v").alias("dst"), F.col("r").alias("rb"))
    ranked = edges.join(a, "src").join(b, "dst")
    up = (F.col("ra") < F.col("rb")) | ((F.col("ra") == F.col("rb")) & (F.col("src") < F.col("dst")))
    return ranked.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("u"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("v"))


def out_adjacency(arcs: DataFrame) -> DataFrame:
    """(u, outs): out-neighbours of every vertex that has any, sorted."""
    return arcs.groupBy("u").agg(F.sort_array(F.collect_list("v")).alias("outs"))


def dense_enough(edges: DataFrame, k: int) -> DataFrame:
    """Edges that can lie in a k-clique by cheap tests: both ends of degree k - 1 at least, and k - 2 common neighbours at least.

    Repeated until nothing changes for the degrees; the common neighbours are counted once.
    """
    edges = durable(edges)
    while True:
        n = edges.count()
        keep = degrees(edges).where(F.col("deg") >= k - 1).select("v")
        edges = durable(induced(edges, keep))
        if edges.count() == n:
            break
    if k < 3:
        return edges
    arcs = orient(edges, "degree")
    wedge = arcs.select("u", F.col("v").alias("a")).join(arcs.select("u", F.col("v").alias("b")), "u").where("a < b")
    triangles = wedge.join(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"])
    sides = [(F.least("u", "a"), F.greatest("u", "a")), (F.least("u", "b"), F.greatest("u", "b")), (F.col("a"), F.col("b"))]
    per_edge = triangles.select(F.explode(F.array(*[F.struct(x.alias("src"), y.alias("dst")) for x, y in sides])).alias("e")).groupBy("e.src", "e.dst").agg(F.count("*").alias("n"))
    return per_edge.where(F.col("n") >= k - 2).select("src", "dst")


def profile(edges: DataFrame) -> DataFrame:
    """One row: vertices, edges, largest degree."""
    return degrees(edges).agg(F.count("*").alias("n_vertices"), (F.coalesce(F.sum("deg"), F.lit(0)) / 2).cast("long").alias("n_edges"), F.coalesce(F.max("deg"), F.lit(0)).alias("max_degree"))
