"""Queries on tables whose graph has no edge or no clique, against their SQL twins."""

from __future__ import annotations

import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from kcds import queries
from kcds.operators import metrics

TABLES = "/root/testdata/sf0.1"


def rows(frame):
    return sorted(tuple("" if pd.isna(v) else str(v) for v in r) for r in frame[sorted(frame.columns)].astype(object).itertuples(index=False))


@pytest.fixture(scope="module")
def twin():
    con = duckdb.connect()
    for f in os.listdir(TABLES):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{TABLES}/{f}')")
    return con


@pytest.mark.parametrize("name", ("densest4_nation13", "densest5_nation13", "densest6_nation13", "densest5_supp_30", "gini3_supp_30", "rollup_region_nation"))
def test_tables_without_edges(spark, twin, name):
    """On sf0.1 no pair of nations stands out and no two suppliers share 30 orders."""
    got, want = entry.queries()[name](spark, TABLES).toPandas(), twin.sql(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_a_clique_still_has_its_row(edges):
    assert [tuple(r) for r in queries.best_set(queries.answer(edges("0-1 0-2 0-3 1-2 1-3 2-3"), 4)).collect()] == [(4, 1, 4, 4)]


def test_gini_of_no_values(spark):
    none = spark.createDataFrame([], "cdeg long, n_vertices long")
    assert [tuple(r) for r in metrics.gini(none, "cdeg", "n_vertices").collect()] == [(0, None, None)]
