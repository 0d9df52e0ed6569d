"""Graphs of shared items are made from packed lists, and no pair is shuffled."""

from __future__ import annotations

import random

import pytest

from kcds.session import durable
from kcds.sources import graphs


def wanted(rows, least: int) -> set[tuple[int, int]]:
    of: dict = {}
    for i, m in set(rows):
        if i is not None and m is not None:
            of.setdefault(i, set()).add(m)
    count: dict = {}
    for members in of.values():
        for a in members:
            for b in members:
                if a < b:
                    count[a, b] = count.get((a, b), 0) + 1
    return {p for p, n in count.items() if n >= least}


@pytest.mark.parametrize("least", [1, 2])
@pytest.mark.parametrize("part_pairs, step, few", [(8_000_000, 4_000_000, 2_000_000), (40, 7, 0), (200, 1, 10)])
def test_same_edges(spark, monkeypatch, least, part_pairs, step, few):
    """Several parts and steps, negative and far ids, repeated rows, nulls, items of one member and of all, items alike."""
    for name, value in (("PART_PAIRS", part_pairs), ("STEP_PAIRS", step), ("ROW_EDGES", few)):
        monkeypatch.setattr(graphs, name, value)
    rng = random.Random(least)
    ids = [rng.randint(-(10**15), 10**15) for _ in range(25)]
    rows = [(rng.randint(0, 30), rng.choice(ids)) for _ in range(110)] * 2 + [(99, m) for m in ids] + [(98, m) for m in ids[:9]] + [(97, m) for m in ids[:9]]
    rows += [(None, 1), (5, None), (100, 3)]
    got = [tuple(r) for r in graphs._sharing_packed(spark.createDataFrame(rows, "i long, m long"), "i", "m", least).collect()]
    assert len(got) == len(set(got)) and set(got) == wanted(rows, least)


def test_large_graphs_are_not_written_as_rows(spark, monkeypatch):
    monkeypatch.setattr(graphs, "ROW_EDGES", 3)
    rows = spark.createDataFrame([(0, m) for m in range(40)], "i long, m long")
    edges = graphs._sharing_packed(rows, "i", "m", 1)
    plan = edges._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "MapInArrow" in plan and edges.count() == 780
    assert durable(edges) is edges


def test_no_rows(spark):
    assert graphs._sharing_packed(spark.createDataFrame([], "i long, m long"), "i", "m", 2).count() == 0
