"""Registered queries against their SQL twins on the smallest tables, and the entry contract."""

from __future__ import annotations

import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
CHEAP = ("edges_part_co2", "profile_supp_30", "clique3_count_nation13", "adj_doc_exact", "cc_star_doc_exact", "rollup_region_nation", "range_event_pairs_300s", "win_lag_levels", "bit_mask_cliques", "udtf_kcliques", "ds_edgelist_roundtrip", "stream_dedup", "densest3_doc_exact")


@pytest.fixture(scope="module")
def twin():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SF}/{f}')")
    return con


def rows(frame):
    frame = frame[sorted(frame.columns)]
    return sorted(tuple("" if pd.isna(v) else f"{v:.9g}" if isinstance(v, float) else str(v) for v in r) for r in frame.itertuples(index=False))


@pytest.mark.parametrize("name", CHEAP)
def test_query_matches_sql(spark, twin, name):
    got, want = entry.queries()[name](spark, SF).toPandas(), twin.sql(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
