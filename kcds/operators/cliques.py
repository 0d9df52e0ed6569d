"""Enumeration of k-cliques over an oriented graph: level-wise expansion, join chain, per-root bitsets, and an unordered variant.

Every method returns (members array<long> sorted), each clique once.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds.operators import graph, twins
from kcds.session import durable

#: Entries of all out-neighbour lists up to which these are sent whole to every executor; beyond it partial cliques and lists meet by a shuffle.
BROADCAST_ARCS = 2_000_000


def _lists(arcs: DataFrame) -> DataFrame:
    """The out-neighbours of every vertex, marked for broadcast while their counted entries stay within BROADCAST_ARCS."""
    outs = durable(graph.out_adjacency(arcs))
    return F.broadcast(outs) if (outs.agg(F.sum(F.size("outs"))).first()[0] or 0) <= BROADCAST_ARCS else outs


def _seed(outs: DataFrame, k: int) -> DataFrame:
    """(members, cand): every vertex with its out-neighbours as candidates, where these suffice; dealt evenly, as few lists can stand for much work."""
    n = int(outs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return outs.repartition(n).where(F.size("outs") >= k - 1).select(F.array("u").alias("members"), F.col("outs").alias("cand"))


def _expand_level(partials: DataFrame, outs: DataFrame, left: int) -> DataFrame:
    """One member more: a candidate joins and only its own out-neighbours stay candidates; ``left`` members are still missing after it."""
    grown = partials.select("members", "cand", F.explode("cand").alias("w")).join(outs, F.col("w") == F.col("u"))
    grown = grown.select(F.concat("members", F.array("w")).alias("members"), F.array_intersect("cand", "outs").alias("cand"))
    return grown.where(F.size("cand") >= left)


def _finish(partials: DataFrame, every_ordering: bool = False) -> DataFrame:
    """The last member is any candidate left; of all orderings of a clique, which are found once each, the ascending one stays."""
    if every_ordering:
        found = partials.select(F.explode("cand").alias("w"), "members").select(F.concat("members", F.array("w")).alias("members"))
        return found.where(F.col("members") == F.sort_array("members"))
    return partials.select(F.explode("cand").alias("w"), "members").select(F.sort_array(F.concat("members", F.array("w"))).alias("members"))


def _flush(partials: DataFrame) -> DataFrame:
    """Even out partial cliques between levels: rows are dealt round robin and cut off from their lineage."""
    n = int(partials.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return durable(partials.repartition(n))


def enumerate_cliques(edges: DataFrame, k: int, method: str = "expand", order: str = "core", flush: bool = True) -> DataFrame:
    """All k-cliques; with ``order='none'`` every ordering of a clique is found and all but one are dropped at the end."""
    if k < 2:
        raise ValueError("k must be at least 2")
    if k == 2:
        return edges.select(F.array("src", "dst").alias("members"))
    if order == "none":
        arcs = edges.select(F.col("src").alias("u"), F.col("dst").alias("v")).union(edges.select(F.col("dst").alias("u"), F.col("src").alias("v")))
        return _expanded(_lists(arcs), k, flush, every_ordering=True)
    arcs = graph.orient(edges, order)
    if method == "join":
        return _join_chain(arcs, k)
    if method == "ego":
        return _ego(durable(graph.out_adjacency(arcs)), arcs, k)
    return _expanded(_lists(arcs), k, flush)


def _expanded(outs: DataFrame, k: int, flush: bool, every_ordering: bool = False) -> DataFrame:
    partials = _seed(outs, k)
    for left in range(k - 2, 0, -1):
        partials = _expand_level(partials, outs, left)
        if flush and left > 1:
            partials = _flush(partials)
    return _finish(partials, every_ordering)


def _join_chain(arcs: DataFrame, k: int) -> DataFrame:
    """k(k-1)/2 equi-joins of the arc table with itself; Catalyst picks the joins, few arcs are broadcast to partial cliques that stay where they are."""
    arcs = durable(arcs)
    found = arcs.select(F.col("u").alias("c1"), F.col("v").alias("c2"))
    if arcs.count() * sum(range(2, k)) <= BROADCAST_ARCS:  # a copy for each join
        n = int(arcs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        found, arcs = found.repartition(n), F.broadcast(arcs)
    for i in range(3, k + 1):
        step = arcs.select(F.col("u").alias("c1"), F.col("v").alias(f"c{i}"))
        found = found.join(step, "c1")
        for j in range(2, i):
            close = arcs.select(F.col("u").alias(f"c{j}"), F.col("v").alias(f"c{i}"))
            found = found.join(close, [f"c{j}", f"c{i}"], "left_semi")
    return found.select(F.sort_array(F.array(*[f"c{i}" for i in range(1, k + 1)])).alias("members"))


def bitset_cliques(n: int, rows: list[int], k: int) -> list[tuple[int, ...]]:
    """All k-subsets of 0..n-1 that are pairwise adjacent; rows[i] has a bit for every later neighbour of i.

    Candidates of a partial clique are one integer; its valid candidates after a choice are one AND.
    """
    out: list[tuple[int, ...]] = []
    stack = [((), (1 << n) - 1)]
    while stack:
        chosen, cand = stack.pop()
        need = k - len(chosen)
        if need == 0:
            out.append(chosen)
            continue
        if cand.bit_count() < need:
            continue
        while cand:
            low = cand & -cand
            i = low.bit_length() - 1
            cand ^= low
            if need == 1 or (cand & rows[i]).bit_count() >= need - 1:
                stack.append((chosen + (i,), cand & rows[i]))
    return out


def _ego(outs: DataFrame, arcs: DataFrame, k: int) -> DataFrame:
    """Each root is a task with the arcs among its out-neighbours; its (k-1)-cliques there are found with bitsets."""
    pairs = outs.select("u", F.explode("outs").alias("a"), "outs").join(arcs.select(F.col("u").alias("a"), F.col("v").alias("b")), "a")
    inner = pairs.where(F.array_contains("outs", F.col("b"))).select(F.col("u").alias("root"), "a", "b")

    def run(table: pa.Table) -> pa.Table:
        root = table.column("root")[0].as_py()
        a, b = table.column("a").to_numpy(), table.column("b").to_numpy()
        ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        x, y = at[: len(a)], at[len(a) :]
        rows = [0] * len(ids)
        for i, j in zip(x.tolist(), y.tolist()):
            rows[min(i, j)] |= 1 << max(i, j)
        found = [sorted([root, *ids[list(c)].tolist()]) for c in bitset_cliques(len(ids), rows, k - 1)]
        return pa.table({"members": pa.array(found, pa.list_(pa.int64()))})

    return inner.groupBy("root").applyInArrow(run, "members array<long>")


def count_cliques(edges: DataFrame, k: int, order: str = "core") -> DataFrame:
    """One row with the number of k-cliques; cliques are counted, never written."""
    if k == 2:
        return edges.agg(F.count("*").alias("n_cliques"))
    return twins.count_cliques(edges, k, order)


def level_rows(edges: DataFrame, k: int, order: str = "core") -> DataFrame:
    """(level, n_rows): partial cliques with so many members that enumeration by expansion carries on."""
    if k < 3:
        raise ValueError("levels exist from k = 3 on")
    if order == "none":
        return twins.ordered_levels(edges, k)
    outs = _lists(graph.orient(edges, order))
    partials = _seed(outs, k)
    out = None
    for level in range(1, k):
        if level > 1:
            partials = durable(_expand_level(partials, outs, k - level))
        row = partials.agg(F.lit(level).cast("long").alias("level"), F.count("*").alias("n_rows"))
        out = row if out is None else out.union(row)
    return out


def degree_only(edges: DataFrame, k: int, order: str = "core") -> DataFrame:
    """(v, cdeg) without writing cliques."""
    if k == 2:
        return graph.degrees(edges).withColumnRenamed("deg", "cdeg")
    return twins.clique_degrees(edges, k, order)


def task_sizes(edges: DataFrame, order: str = "core") -> DataFrame:
    """(root, n_candidates, n_valid, task_size): work behind each root, its candidates and the arcs among them."""
    arcs = graph.orient(edges, order)
    outs = durable(graph.out_adjacency(arcs))
    deeper = outs.select(F.col("u").alias("root"), F.col("outs").alias("cand"), F.explode("outs").alias("w")).join(outs, F.col("w") == F.col("u"), "left")
    valid = F.coalesce(F.size(F.array_intersect("cand", "outs")), F.lit(0))
    sized = deeper.groupBy("root").agg(F.count("*").alias("n_candidates"), F.sum(F.when(F.col("outs").isNull(), 0).otherwise(valid)).cast("long").alias("n_valid"))
    return sized.withColumn("task_size", F.col("n_candidates") + F.col("n_valid"))
