"""Certificates: an answer's density recounted, and a proof by loads that nothing is denser."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kcds.operators.flow import Network, PushRelabel


def recount(cliques: DataFrame, members: DataFrame) -> DataFrame:
    """(n_cliques, size) of the cliques inside the members (column v)."""
    m = members.select("v").distinct()
    numbered = cliques.select(F.monotonically_increasing_id().alias("cid"), "members") if "cid" not in cliques.columns else cliques.select("cid", "members")
    inside = numbered.select("cid", F.size("members").alias("k"), F.explode("members").alias("v")).join(m, "v", "left_semi").groupBy("cid", "k").agg(F.count("*").alias("n")).where("n = k")
    return inside.agg(F.count("*").alias("n_cliques")).crossJoin(m.agg(F.count("*").alias("size")))


def loads(cliques: DataFrame, num: int, den: int) -> DataFrame:
    """(comp, cid, v, load): each clique's unit, times k x den, shared out among its members.

    If the shares of every clique sum to its whole and no vertex carries more than k x num, no
    vertex set holds more than num/den cliques a vertex: its cliques' units all lie on its members.
    """

    def run(table: pa.Table) -> pa.Table:
        raw = np.array(table.column("members").to_pylist())
        ids, at = np.unique(raw, return_inverse=True)
        net = Network(at.reshape(raw.shape), len(ids))
        state = PushRelabel(net)
        if state.solve(num, den) is not None:
            raise ValueError(f"a set denser than {num}/{den} exists")
        kept = den - state.x  # a vertex was sent den for the clique and lent x of it
        return pa.table({"comp": pa.array([table.column("comp")[0].as_py()] * len(kept), pa.int64()), "cid": pa.array(np.repeat(table.column("cid").to_numpy(), net.k)), "v": pa.array(ids[net.arc_v]), "load": pa.array(kept)})

    return cliques.select("comp", "cid", "members").groupBy("comp").applyInArrow(run, "comp long, cid long, v long, load long")


def certificate(cliques: DataFrame, num: int, den: int, k: int) -> DataFrame:
    """One row (clique_ok, vertex_ok): the two checks of the loads, each one grouped sum."""
    shares = loads(cliques, num, den)
    per_clique = shares.groupBy("cid").agg(F.sum("load").alias("s"), F.min("load").alias("low"))
    per_vertex = shares.groupBy("v").agg(F.sum("load").alias("s"))
    a = per_clique.agg(F.coalesce(F.bool_and((F.col("s") == k * den) & (F.col("low") >= 0)), F.lit(True)).alias("clique_ok"))
    b = per_vertex.agg(F.coalesce(F.bool_and(F.col("s") <= k * num), F.lit(True)).alias("vertex_ok"))
    return a.crossJoin(b)


def same_answer(results: list) -> bool:
    """Whether several runs report the same density."""
    return len({Fraction(r.num, r.den) for r in results}) == 1
