"""Queries that made their data up now read a given table: their scans, and their results against SQL."""

from __future__ import annotations

import os

import duckdb
import pytest

import __spark_entry__ as entry
from kcds import surrounding
from kcds.sources import generators

TABLES = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def twin():
    con = duckdb.connect()
    for f in os.listdir(TABLES):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{TABLES}/{f}')")
    return con


@pytest.mark.parametrize("name", ("math_binomial", "math_binomial_udf", "ds_synth_er", "ds_synth_rmat"))
def test_query_matches_sql(spark, twin, name):
    got, want = entry.queries()[name](spark, TABLES).toPandas(), twin.sql(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    at = sorted(got.columns)
    assert sorted(map(tuple, got[at].to_numpy().tolist())) == sorted(map(tuple, want[at].to_numpy().tolist()))


@pytest.mark.parametrize("name", ("math_binomial", "math_binomial_udf"))
def test_scans_lineitem(spark, name):
    assert any("lineitem" in f for f in entry.queries()[name](spark, TABLES).inputFiles())


def test_draws_come_from_rows(spark):
    """Each row makes the draw of its key, whatever else the table holds."""
    ids = surrounding._draws(spark, TABLES, "customer", "c_custkey")
    assert any("customer" in f for f in generators.er_by_rows(ids, 100, 7).inputFiles())
    whole = {tuple(r) for r in generators.er_by_rows(ids, 100, 7).collect()}
    half = {tuple(r) for r in generators.er_by_rows(ids.where("id % 2 = 0"), 100, 7).collect()}
    assert half < whole


@pytest.mark.parametrize("name", ("gen_er_densest", "gen_rmat_densest"))
def test_generated_answers(spark, name):
    row = entry.queries()[name](spark, TABLES).first()
    assert row.k == 3 and (row.size == 0) == (row.num == 0)
