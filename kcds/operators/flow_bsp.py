"""The flow test on tables, for a component that does not fit one task.

Arcs (cid, v, x), vertices and cliques are three tables.  A round is two half-rounds: active
vertices drain, then lend to their lowest clique or rise; active cliques pass everything to
their lowest member or rise.  Each half-round is a grouped minimum over arcs and a join, both
combined before their shuffle, and is checkpointed, so a lost executor costs one half-round.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds import schema
from kcds.session import durable

#: Rounds between two exact relabels, which are also the stop tests.
ROUNDS = 4
_FAR = 2**40


def solve_giant(cliques: DataFrame, k: int) -> DataFrame:
    """One row in layout schema.SOLVED for a single component of cliques (cid, members, comp), by density jumps."""
    arcs = durable(cliques.select("cid", F.explode("members").alias("v")))
    comp = cliques.select("comp").first()[0]
    everything = durable(arcs.groupBy("v").agg(F.count("*").alias("cdeg")))
    n, t = everything.count(), cliques.count()
    low, best = Fraction(t, n), everything.select("v")
    flows = rounds = 0
    while True:
        found, tight, r = test_density(arcs, everything, k, low.numerator, low.denominator, n)
        flows, rounds = flows + 1, rounds + r
        if found is None:
            if not tight.isEmpty():
                inside = _cliques_inside(arcs, tight, k)
                if Fraction(inside, tight.count()) == low:
                    best = tight
            break
        best = found
        low = Fraction(_cliques_inside(arcs, found, k), found.count())
    row = best.agg(F.sort_array(F.collect_list("v")).alias("members"))  # the answer itself, one array as in every solved row
    return row.select(
        F.lit(comp).cast("long").alias("comp"), F.lit(low.numerator).cast("long").alias("num"), F.lit(low.denominator).cast("long").alias("den"), "members",
        F.lit(flows).cast("long").alias("flows"), F.lit(rounds).cast("long").alias("rounds"), F.lit(0).cast("long").alias("pushes"), F.lit(0).cast("long").alias("relabels"),
        F.lit(0.0).alias("seconds"), F.lit("OPTIMAL").alias("status"),
    ).to(cliques.sparkSession.createDataFrame([], schema.SOLVED).schema)


def _cliques_inside(arcs: DataFrame, chosen: DataFrame, k: int) -> int:
    return arcs.join(chosen, "v", "left_semi").groupBy("cid").agg(F.count("*").alias("m")).where(F.col("m") == k).count()


def test_density(arcs: DataFrame, degrees: DataFrame, k: int, p: int, q: int, n: int) -> tuple[DataFrame | None, DataFrame, int]:
    """(a set (v) denser than p/q or None, the largest minimum-cut side, rounds)."""
    room = F.lit(k * p).cast("long")
    sent = F.col("cdeg") * q
    vert = degrees.select("v", F.greatest(F.lit(0), sent - room).cast("long").alias("e"), F.greatest(F.lit(0), room - sent).cast("long").alias("room"), F.lit(1).cast("long").alias("h"))
    flow = durable(arcs.withColumn("x", F.lit(0).cast("long")))
    clq = arcs.select("cid").distinct().select("cid", F.lit(0).cast("long").alias("e"), F.lit(2).cast("long").alias("h"))
    vert, clq = durable(vert), durable(clq)
    rounds = 0
    while True:
        vert, clq = _relabel(flow, vert, clq, q)
        reach = F.col("h") < _FAR
        active = vert.where((F.col("e") > 0) & reach).select("v").limit(1).count() + clq.where((F.col("e") > 0) & reach).select("cid").limit(1).count()
        if not active:
            side = durable(vert.where(~reach).select("v"))
            left = vert.where("e > 0").limit(1).count() + clq.where("e > 0").limit(1).count()
            return (side if left else None), side, rounds
        for _ in range(ROUNDS):
            rounds += 1
            flow, vert, clq = _vertex_round(flow, vert, clq, q)
            flow, vert, clq = _clique_round(flow, vert, clq)


def _relabel(flow: DataFrame, vert: DataFrame, clq: DataFrame, q: int) -> tuple[DataFrame, DataFrame]:
    """Exact distances to the sink; nodes that cannot reach it get a height beyond every active one."""
    dist = durable(vert.where("room > 0").select("v", F.lit(1).cast("long").alias("d")))
    cdist, d = None, 1
    frontier = dist
    while not frontier.isEmpty():
        near = flow.join(frontier.select("v"), "v", "left_semi").select("cid").distinct()
        if cdist is not None:
            near = near.join(cdist, "cid", "left_anti")
        near = durable(near.withColumn("d", F.lit(d + 1).cast("long")))
        cdist = near if cdist is None else durable(cdist.union(near))
        frontier = durable(flow.where(F.col("x") < q).join(near.select("cid"), "cid", "left_semi").select("v").distinct().join(dist.select("v"), "v", "left_anti").withColumn("d", F.lit(d + 2).cast("long")))
        dist = durable(dist.union(frontier))
        d += 2
    far = F.lit(_FAR).cast("long")
    vert = durable(vert.drop("h").join(dist.withColumnRenamed("d", "h"), "v", "left").withColumn("h", F.coalesce("h", far)))
    if cdist is None:
        return vert, durable(clq.withColumn("h", far))
    return vert, durable(clq.drop("h").join(cdist.withColumnRenamed("d", "h"), "cid", "left").withColumn("h", F.coalesce("h", far)))


def _vertex_round(flow: DataFrame, vert: DataFrame, clq: DataFrame, q: int):
    drain = F.least("e", "room")
    vert = vert.select("v", (F.col("e") - drain).alias("e"), (F.col("room") - drain).alias("room"), "h")
    active = vert.where((F.col("e") > 0) & (F.col("h") < _FAR)).select("v", "e", "h")
    choice = flow.where(F.col("x") < q).join(active, "v").join(clq.select("cid", F.col("h").alias("ch")), "cid")
    choice = durable(choice.groupBy("v", "e", "h").agg(F.min(F.struct("ch", "cid", "x")).alias("to")))
    push = choice.where("h > to.ch").select("v", F.col("to.cid").alias("cid"), F.least("e", F.lit(q) - F.col("to.x")).alias("amount"))
    lift = choice.where("h <= to.ch").select("v", (F.col("to.ch") + 1).alias("lifted"))
    none = active.join(choice.select("v"), "v", "left_anti").select("v", F.lit(_FAR).cast("long").alias("lifted"))
    push = durable(push)
    flow = durable(flow.join(push, ["cid", "v"], "left").select("cid", "v", (F.col("x") + F.coalesce("amount", F.lit(0))).alias("x")))
    vert = vert.join(push.select("v", "amount"), "v", "left").join(lift.union(none), "v", "left")
    vert = durable(vert.select("v", (F.col("e") - F.coalesce("amount", F.lit(0))).alias("e"), "room", F.least(F.lit(_FAR), F.coalesce("lifted", "h")).alias("h")))
    clq = durable(clq.join(push.groupBy("cid").agg(F.sum("amount").alias("got")), "cid", "left").select("cid", (F.col("e") + F.coalesce("got", F.lit(0))).alias("e"), "h"))
    return flow, vert, clq


def _clique_round(flow: DataFrame, vert: DataFrame, clq: DataFrame):
    active = clq.where((F.col("e") > 0) & (F.col("h") < _FAR)).select("cid", "e", "h")
    choice = flow.join(active, "cid").join(vert.select("v", F.col("h").alias("vh")), "v")
    choice = durable(choice.groupBy("cid", "e", "h").agg(F.min(F.struct("vh", "v")).alias("to")))
    push = durable(choice.where("h > to.vh").select("cid", F.col("to.v").alias("v"), F.col("e").alias("amount")))
    lift = choice.where("h <= to.vh").select("cid", F.least(F.lit(_FAR), F.col("to.vh") + 1).alias("lifted"))
    flow = durable(flow.join(push, ["cid", "v"], "left").select("cid", "v", (F.col("x") - F.coalesce("amount", F.lit(0))).alias("x")))
    clq = durable(clq.join(push.select("cid", "amount"), "cid", "left").join(lift, "cid", "left").select("cid", (F.col("e") - F.coalesce("amount", F.lit(0))).alias("e"), F.coalesce("lifted", "h").alias("h")))
    vert = durable(vert.join(push.groupBy("v").agg(F.sum("amount").alias("got")), "v", "left").select("v", (F.col("e") + F.coalesce("got", F.lit(0))).alias("e"), "room", "h"))
    return flow, vert, clq
