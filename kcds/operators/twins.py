"""Vertices with equal closed neighbourhoods count as one of a weight; cliques are counted over them without being written.

Such twins are adjacent and can stand for each other in every clique, so a graph of large complete
parts shrinks to a few classes.  Where there are none, every class has weight 1.
"""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction
from math import comb, factorial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds import schema
from kcds.operators import graph
from kcds.operators.components import both_ways, star_contract
from kcds.packing import entries, pack, ranges, unpack
from kcds.session import durable, release

#: Arcs of the roots that one task counts.
PART_ARCS = 200_000
#: Parts that a small graph is dealt over all the same.
LEAST_PARTS = 12
#: Complete components of more cliques than this are settled in closed form; smaller ones take the common way.
LISTED = 10_000
#: Arcs of the roots that one task counts in a graph without twins, whose lists travel packed.
PACKED_ARCS = 4_000_000
#: Vertices up to which their degrees are broadcast.
BROADCAST_VERTICES = 200_000
#: Vertices up to which triangles are counted by a bit matrix.
BIT_VERTICES = 4096
#: Vertices up to which the last two members of a sequence are chosen by one matrix product.
WIDE_VERTICES = 512


def _signed(edges: DataFrame) -> DataFrame:
    """(v, n, h0, h1): the size of every closed neighbourhood and 128 bits of hashes of it."""
    others = [F.bit_xor(F.xxhash64("dst", F.lit(s))).alias(f"o{s}") for s in (0, 1)]
    around = both_ways(edges).groupBy(F.col("src").alias("v")).agg((F.count("*") + 1).alias("n"), *others)
    return durable(around.select("v", "n", *[F.col(f"o{s}").bitwiseXOR(F.xxhash64("v", F.lit(s))).alias(f"h{s}") for s in (0, 1)]))


def _alike(signed: DataFrame) -> DataFrame:
    groups = signed.groupBy("n", "h0", "h1").agg(F.min("v").alias("rep"), F.count("*").alias("w"))
    return durable(signed.join(groups, ["n", "h0", "h1"]).select("v", "rep", "w", "n"))


def twin_classes(edges: DataFrame) -> DataFrame:
    """(v, rep, w, n): the smallest vertex with the same closed neighbourhood, how many have it, and its size.

    Neighbourhoods are compared by their sizes and 128 bits of hashes.
    """
    return _alike(_signed(edges))


def quotient(edges: DataFrame, classes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(edges among representatives, (rep, w))."""
    weights = durable(classes.where("v = rep").select("rep", "w"))
    reps = _ranked(weights.select(F.col("rep").alias("src")))
    few = edges.join(reps, "src", "left_semi").join(reps.withColumnRenamed("src", "dst"), "dst", "left_semi")
    return durable(few.select("src", "dst")), weights


def _dealt(arcs: DataFrame, weights: DataFrame) -> DataFrame:
    """(part, u, w, root, outs, ws): every part has its roots and the out-neighbours of each of their out-neighbours.

    A vertex's list goes once to each part that asks for it, however many of its roots do.
    """
    n = arcs.count()
    parts = max(LEAST_PARTS, -(-n // PART_ARCS))
    heads = arcs.join(weights.select(F.col("rep").alias("v"), F.col("w").alias("wv")), "v").groupBy("u").agg(F.sort_array(F.collect_list(F.struct("v", "wv"))).alias("o"))
    lists = durable(weights.join(heads, F.col("rep") == F.col("u"), "left").select(F.col("rep").alias("u"), "w", F.coalesce(F.col("o.v"), F.array().cast("array<long>")).alias("outs"), F.coalesce(F.col("o.wv"), F.array().cast("array<long>")).alias("ws")))
    part = F.pmod(F.xxhash64("u"), F.lit(parts))
    asked = lists.select(part.alias("part"), F.explode("outs").alias("u")).distinct()
    lent = asked.join(lists.where(F.size("outs") > 0), "u").select("part", "u", "w", F.lit(False).alias("root"), "outs", "ws")
    return lists.select(part.alias("part"), "u", "w", F.lit(True).alias("root"), "outs", "ws").union(lent)


def _local(table: pa.Table) -> tuple[list[int], dict[int, set[int]], dict[int, int]]:
    """Roots, out-neighbours and weights of a part's vertices."""
    u, w, outs = table.column("u").to_pylist(), table.column("w").to_pylist(), table.column("outs").combine_chunks()
    flat, ends = outs.flatten().to_numpy(zero_copy_only=False), np.cumsum(outs.value_lengths().to_numpy(zero_copy_only=False)).tolist()
    ids = np.unique(flat)
    pool = ids.tolist()  # one object a vertex, shared by all sets
    named = [pool[i] for i in np.searchsorted(ids, flat).tolist()]
    near, start = {}, 0
    for x, end in zip(u, ends):
        near[x] = set(named[start:end])
        start = end
    weight = dict(zip(flat.tolist(), table.column("ws").combine_chunks().flatten().to_pylist()))
    weight.update(zip(u, w))
    return [x for x, r in zip(u, table.column("root").to_pylist()) if r], near, weight


_NONE: set[int] = set()


def _ways(cand: set[int], left: int, near: dict, weight: dict) -> int:
    """Ways to choose ``left`` more vertices among candidate classes and those behind them."""
    if left == 1:
        return sum(map(weight.__getitem__, cand))
    total = 0
    for x in cand:
        w = weight[x]
        inner = cand & near.get(x, _NONE)
        for p in range(1, min(w, left) + 1):
            if p == left:
                total += comb(w, p)
            elif inner:
                total += comb(w, p) * _ways(inner, left - p, near, weight)
    return total


def _shares(cand: set[int], left: int, near: dict, weight: dict, mult: int, out: dict) -> int:
    """_ways times ``mult``; adds to ``out``, a class, the cliques times the members they have in it."""
    total = 0
    for x in cand:
        w = weight[x]
        inner = cand & near.get(x, _NONE) if left > 1 else _NONE
        for p in range(1, min(w, left) + 1):
            if p == left:
                n = mult * comb(w, p)
            elif inner:
                n = _shares(inner, left - p, near, weight, mult * comb(w, p), out)
            else:
                continue
            if n:
                total += n
                out[x] = out.get(x, 0) + n * p
    return total


def _weighted(edges: DataFrame, order: str, classes: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Arcs among representatives, their weights, and all classes."""
    classes = twin_classes(edges) if classes is None else classes
    few, weights = quotient(edges, classes)
    return durable(graph.orient(few, order)), weights, classes


def _triangles(start: np.ndarray, flat: np.ndarray) -> int:
    """Triangles of a small graph: common out-neighbours of the ends of every arc, by bits."""
    n = len(start) - 1
    tail = np.repeat(np.arange(n), np.diff(start))
    near = np.zeros((n, -(-n // 64) * 64), np.uint8)
    near[tail, flat] = 1
    rows = np.packbits(near, axis=1).view(np.uint64)
    step = max(1, (8 << 20) // (8 * rows.shape[1]))
    return sum(int(np.bitwise_count(rows[tail[i : i + step]] & rows[flat[i : i + step]]).sum(dtype=np.int64)) for i in range(0, len(tail), step))


def _cliques_of(start: np.ndarray, flat: np.ndarray, roots, k: int) -> int:
    """k-cliques that begin at ``roots``; vertex i has the out-neighbours flat[start[i] : start[i + 1]]."""
    if k == 2:
        return int(sum(start[r + 1] - start[r] for r in roots))
    total, place = 0, np.full(len(start) - 1, -1, np.int32)
    for r in roots:
        near = flat[start[r] : start[r + 1]]
        if len(near) < k - 1:
            continue
        place[near] = np.arange(len(near), dtype=np.int32)
        sizes = start[near + 1] - start[near]
        to = place[flat[ranges(start[near], sizes)]]
        inside = to >= 0
        if k == 3:
            total += int(np.count_nonzero(inside))
        else:
            held = np.bincount(np.repeat(np.arange(len(near)), sizes)[inside], minlength=len(near))
            within = np.concatenate([[0], np.cumsum(held)])
            if k == 4 and len(near) <= BIT_VERTICES:
                total += _triangles(within, to[inside])
            else:
                total += _cliques_of(within, to[inside], range(len(near)), k - 1)
        place[near] = -1
    return total


def _packed_lists(batches):
    """(u, outs): each vertex's out-neighbours as differences, compressed."""
    for b in batches:
        packed = [pack(np.sort(x.values.to_numpy())) for x in b.column("outs")]
        yield pa.RecordBatch.from_arrays([b.column("u"), pa.array(packed, pa.binary())], names=["u", "outs"])


def _asked(table: pa.Table) -> pa.Table:
    """(part, u): the vertices whose lists a part needs besides its own."""
    need = np.unique(np.concatenate([unpack(x) for x in table.column("outs").to_pylist()]))
    return pa.table({"part": pa.array(np.full(len(need), table.column("part")[0].as_py()), pa.int64()), "u": pa.array(need, pa.int64())})


def _lent(edges: DataFrame, order: str, rank: DataFrame | None = None) -> DataFrame:
    """(part, u, outs, root): packed out-neighbours of every part's roots, and of their out-neighbours, lent by other parts."""
    n_arcs = edges.count()
    arcs = graph.orient(edges, order) if rank is None else graph.orient(edges, "core", rank)
    parts = max(LEAST_PARTS, -(-n_arcs // PACKED_ARCS))
    lists = arcs.groupBy("u").agg(F.collect_list("v").alias("outs")).mapInArrow(_packed_lists, "u long, outs binary")
    lists = durable(lists.withColumn("part", F.pmod(F.xxhash64("u"), F.lit(parts)).cast("long")))
    release()
    asked = lists.groupBy("part").applyInArrow(_asked, "part long, u long")
    lent = asked.join(lists.select("u", "outs", F.col("part").alias("home")), "u").where("part <> home").select("part", "u", "outs", F.lit(False).alias("root"))
    return lists.select("part", "u", "outs", F.lit(True).alias("root")).union(lent)


def _held(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """A part's vertices, where the out-neighbours of each start, these as positions, and the positions of the roots."""
    table = table.sort_by("u")
    u, own, outs = table.column("u").to_numpy(), table.column("root").to_numpy(zero_copy_only=False), table.column("outs")
    # cliques of the roots hold no vertices but these; of the lists lent the others are left out
    ids = np.unique(np.concatenate([u, *(unpack(x.as_py()) for x, mine in zip(outs, own) if mine)]))
    sizes, at = np.zeros(len(ids), np.int64), np.searchsorted(ids, u)
    flat, end = np.empty(sum(entries(x.as_py()) for x in outs), np.int32), 0
    for i, x in zip(at.tolist(), outs):
        near = unpack(x.as_py())
        to = np.searchsorted(ids, near)
        to[to == len(ids)] = 0
        to = to[ids[to] == near]
        flat[end : end + len(to)] = to
        end += len(to)
        sizes[i] = len(to)
    return ids, np.concatenate([[0], np.cumsum(sizes)]), flat, at[own].tolist()


def _ranked(by_vertex: DataFrame) -> DataFrame:
    """A table of vertices, such as their degrees, marked for broadcast while there are few."""
    return F.broadcast(by_vertex) if by_vertex.count() <= BROADCAST_VERTICES else by_vertex


def _count_plain(edges: DataFrame, classes: DataFrame, k: int, order: str) -> DataFrame:
    """(n): k-cliques by part, of a graph without twins.

    Lists are packed before they are lent, about a byte an entry in a dense graph, and parts
    are ten times as large as for the weighted count, so lists are lent to fewer.
    """

    def run(table: pa.Table) -> pa.Table:
        _, start, flat, roots = _held(table)
        return pa.table({"n": pa.array([str(_cliques_of(start, flat, roots, k))])})

    rank = _ranked(classes.select("v", F.col("n").alias("core"))) if order == "degree" else None
    return _lent(edges, order, rank).groupBy("part").applyInArrow(run, "n string")


def _joined(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest vertex that each of 0..n-1 is joined to by the pairs (a, b)."""
    label = np.arange(n)
    while True:
        x, y = label[a], label[b]
        low, new = np.minimum(x, y), label.copy()
        np.minimum.at(new, x, low)
        np.minimum.at(new, y, low)
        while not np.array_equal(far := new[new], new):
            new = far
        if np.array_equal(new, label):
            return label
        label = new


def _triangles_by_vertex(start: np.ndarray, flat: np.ndarray, roots: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Of the triangles that begin at ``roots``: how many each vertex lies in, and the smallest vertex they join it to."""
    n = len(start) - 1
    degree, place, met = np.zeros(n, np.int64), np.full(n, -1, np.int32), []
    for r in roots:
        near = flat[start[r] : start[r + 1]]
        if len(near) < 2:
            continue
        place[near] = np.arange(len(near), dtype=np.int32)
        sizes = start[near + 1] - start[near]
        to = place[flat[ranges(start[near], sizes)]]
        place[near] = -1
        inside = to >= 0
        upto = np.concatenate([[0], np.cumsum(inside)])
        ends = np.cumsum(sizes)
        of_near = upto[ends] - upto[ends - sizes] + np.bincount(to[inside], minlength=len(near))
        degree[near] += of_near
        degree[r] += upto[-1]
        reached = near[of_near > 0]
        met.append(np.stack([np.full(len(reached), r, np.int32), reached]))
    a, b = np.concatenate([np.zeros((2, 0), np.int32), *met], axis=1)
    return degree, _joined(n, a, b)


def triangle_components(edges: DataFrame) -> DataFrame:
    """(comp, k, n, t): the components that triangles form, named by their smallest vertex, their vertices and triangles.

    No triangle is written.  Each part tells of a vertex in how many triangles of its roots it lies and
    to which vertex these join it, a row a vertex and part, so what is sent grows with the lists and not with the triangles.
    """

    def run(table: pa.Table) -> pa.Table:
        ids, start, flat, roots = _held(table)
        degree, low = _triangles_by_vertex(start, flat, roots)
        some = degree > 0
        return pa.table({"v": ids[some], "low": ids[low[some]], "cdeg": degree[some]})

    release()  # what the edges were made of
    rank = _ranked(durable(graph.degrees(edges).select("v", F.col("deg").alias("core"))))
    told = durable(_lent(edges, "degree", rank).groupBy("part").applyInArrow(run, "v long, low long, cdeg long"))
    release()
    comp = star_contract(told.where("v <> low").select(F.col("low").alias("src"), F.col("v").alias("dst")))
    rows = comp.join(told.groupBy("v").agg(F.sum("cdeg").alias("cdeg")), "v")
    return rows.groupBy("comp").agg(F.lit(3).alias("k"), F.count("*").alias("n"), F.expr("sum(cdeg) div 3").alias("t")).select("comp", "k", "n", "t")


def count_cliques(edges: DataFrame, k: int, order: str = "degree") -> DataFrame:
    """One row with the number of k-cliques, summed as whole numbers of any size."""
    total = F.coalesce(F.sum(F.col("n").cast("decimal(38,0)")), F.lit(0)).cast("long").alias("n_cliques")
    classes = twin_classes(edges)
    if classes.where("v <> rep").isEmpty():
        return _count_plain(edges, classes, k, order).agg(total)
    arcs, weights, _ = _weighted(edges, order, classes)

    def run(table: pa.Table) -> pa.Table:
        roots, near, weight = _local(table)
        n = 0
        for r in roots:
            for p in range(1, min(weight[r], k) + 1):
                n += comb(weight[r], p) * (1 if p == k else _ways(near[r], k - p, near, weight) if near[r] else 0)
        return pa.table({"n": pa.array([str(n)])})

    counts = _dealt(arcs, weights).groupBy("part").applyInArrow(run, "n string")
    return counts.agg(total)


def clique_degrees(edges: DataFrame, k: int, order: str = "degree") -> DataFrame:
    """(v, cdeg) of the vertices in any k-clique."""
    arcs, weights, classes = _weighted(edges, order)

    def run(table: pa.Table) -> pa.Table:
        roots, near, weight = _local(table)
        out: dict[int, int] = {}
        for r in roots:
            for p in range(1, min(weight[r], k) + 1):
                mult = comb(weight[r], p)
                n = mult if p == k else _shares(near[r], k - p, near, weight, mult, out) if near[r] else 0
                if n:
                    out[r] = out.get(r, 0) + n * p
        return pa.table({"rep": pa.array(list(out), pa.int64()), "n": pa.array([str(x) for x in out.values()], pa.string())})

    shares = _dealt(arcs, weights).groupBy("part").applyInArrow(run, "rep long, n string").groupBy("rep").agg(F.sum(F.col("n").cast("decimal(38,0)")).alias("in_all"))
    # a class's members share its cliques evenly
    return classes.join(shares, "rep").select("v", (F.col("in_all") / F.col("w")).cast("long").alias("cdeg"))


def _wide_levels(near: np.ndarray, weight: np.ndarray, able: np.ndarray, grown: list[tuple[int, int]], k: int, rows: list[int]) -> None:
    """Adds the sequences that grow from chosen classes by one class more, and by further ones behind it.

    ``near``: which of the classes adjacent to all chosen ones, these included, are equal or adjacent; ``able``: which
    may come next; ``grown``: members chosen so far, and the ways to choose them.
    """
    meet = near @ np.minimum(weight, k).astype(np.float32)  # whole numbers below 2^24
    able = able & (meet >= k)
    kinds, many = np.unique(weight[able], return_counts=True)
    kinds, many = kinds.tolist(), many.tolist()
    deeper = []
    for size, ways in grown:
        for p in range(1, k - size):
            rows[size + p] += factorial(size + p) * ways * sum(n * comb(w, p) for w, n in zip(kinds, many))
            if size + p < k - 1:
                deeper.append((size, p, ways))
    if not deeper:
        return
    leaves = all(size + p == k - 2 for size, p, _ in deeper)
    if leaves and len(near) <= WIDE_VERTICES:
        # the last class: for all pairs of the last two at once
        both = (near * np.minimum(weight, k).astype(np.float32)) @ near.T
        at = np.flatnonzero(able)
        own = weight[at].tolist()
        last = np.arange(len(near))
        open_ = near[at].astype(bool) & (last[None, :] > at[:, None]) & (both[at] >= k)
        behind = (open_ @ weight.astype(np.float64)) if weight.max() < 1 << 30 else [int(weight[x].sum()) for x in open_]
        for w, n in zip(own, behind):
            for size, p, ways in deeper:
                rows[k - 1] += factorial(k - 1) * ways * comb(w, p) * int(n)
        return
    for x in np.flatnonzero(able).tolist():
        inside = np.flatnonzero(near[x])
        more = [(size + p, ways * comb(int(weight[x]), p)) for size, p, ways in deeper if p <= weight[x]]
        if more:
            _wide_levels(near[np.ix_(inside, inside)], weight[inside], inside > x, more, k, rows)


def ordered_levels(edges: DataFrame, k: int) -> DataFrame:
    """(level, n_rows): sequences of one to k - 1 mutually adjacent vertices with neighbours enough in common to become k."""
    classes = twin_classes(edges)
    few, weights = quotient(edges, classes)
    arcs = durable(both_ways(few).select(F.col("src").alias("u"), F.col("dst").alias("v")))

    def run(table: pa.Table) -> pa.Table:
        roots, near, weight = _local(table)
        rows = [0] * k
        none: set[int] = set()
        for r in roots:
            ids = np.array(sorted(near[r] | {r}))
            w = np.array([weight[x] for x in ids.tolist()], np.int64)
            total, own = int(w.sum()), int(weight[r])
            if total < k:
                continue
            grown = [(p, comb(own, p)) for p in range(1, min(own, k - 1) + 1)]
            for p, ways in grown:
                rows[p] += factorial(p) * ways
            grown = [g for g in grown if g[0] < k - 1]
            if grown:
                inside, flat = set(ids.tolist()), []
                for x in ids.tolist():
                    flat.append(np.fromiter(inside & near.get(x, none), np.int64))
                around = np.eye(len(ids), dtype=np.float32)
                around[np.repeat(np.arange(len(ids)), [len(f) for f in flat]), np.searchsorted(ids, np.concatenate(flat))] = 1
                _wide_levels(around, w, ids > r, grown, k, rows)
        return pa.table({"level": pa.array(range(1, k), pa.int64()), "n": pa.array([str(x) for x in rows[1:]])})

    counts = _dealt(arcs, weights).groupBy("part").applyInArrow(run, "level long, n string").groupBy("level").agg(F.sum(F.col("n").cast("decimal(38,0)")).alias("n"))
    levels = edges.sparkSession.range(1, k).select(F.col("id").alias("level"))
    return levels.join(counts, "level", "left").select("level", F.coalesce("n", F.lit(0)).cast("long").alias("n_rows"))


def split_complete(edges: DataFrame, k: int) -> tuple[DataFrame | None, DataFrame]:
    """((v, rep, w) of the complete components with more than LISTED k-cliques, or None; the other edges).

    A class of twins without any other neighbour is a complete component.
    """
    least = k
    while comb(least, k) <= LISTED:
        least += 1
    signed = _signed(edges)
    if signed.where(F.col("n") >= least).isEmpty():
        return None, edges
    whole = durable(_alike(signed).where((F.col("n") == F.col("w")) & (F.col("w") >= least)).select("v", "rep", "w"))
    if whole.isEmpty():
        return None, edges
    return whole, durable(edges.join(_ranked(whole.select(F.col("v").alias("src"))), "src", "left_anti").select("src", "dst"))


def settled(whole: DataFrame, k: int) -> DataFrame:
    """The complete components in layout schema.SOLVED: of n vertices, all of them are the only densest set, with C(n, k) cliques."""

    def run(batches):
        for b in batches:
            best = [Fraction(comb(w, k), w) for w in b.column("w").to_pylist()]
            n = len(best)
            cols = [b.column("rep"), pa.array([f.numerator for f in best], pa.int64()), pa.array([f.denominator for f in best], pa.int64()), b.column("members")]
            cols += [pa.array([0] * n, pa.int64()) for _ in range(4)] + [pa.array([0.0] * n), pa.array(["OPTIMAL"] * n, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, names=["comp", "num", "den", "members", "flows", "rounds", "pushes", "relabels", "seconds", "status"])

    return whole.groupBy("rep", "w").agg(F.sort_array(F.collect_list("v")).alias("members")).mapInArrow(run, schema.SOLVED)


def complete_stats(whole: DataFrame, k: int) -> DataFrame:
    """The complete components in the layout of bounds.component_stats; every vertex has the same clique degree and core value."""

    def run(batches):
        for b in batches:
            w = b.column("w").to_pylist()
            deg = [comb(x - 1, k - 1) for x in w]
            ints = [[k] * len(w), w, [comb(x, k) for x in w], deg, deg]
            cols = [b.column("rep"), pa.array(ints[0], pa.int32()), *[pa.array(x, pa.int64()) for x in ints[1:]], pa.array([Decimal(x * d * d) for x, d in zip(w, deg)], pa.decimal128(38, 0))]
            yield pa.RecordBatch.from_arrays(cols, names=["comp", "k", "n", "t", "kappa_max", "d_max", "sum_d2"])

    layout = "comp long, k int, n long, t long, kappa_max long, d_max long, sum_d2 decimal(38,0)"
    return whole.select("rep", "w").distinct().mapInArrow(run, layout)
