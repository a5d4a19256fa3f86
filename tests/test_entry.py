"""Registered queries: names, oracles, and a few of them against DuckDB."""

import duckdb
import pytest

import __spark_entry__ as entry
from scanspark.plans import queries

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents labels".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_gives_a_row(spark):
    assert entry.entry(spark).count() == 1


@pytest.mark.parametrize("name", ["plant_labels", "net_centred_scan", "pair_sweep_scan", "net_triple_scan", "net_rectangle_scan", "grid_bnb_scan", "regions_cube", "draw_two_level", "input_asof", "stream_window_totals", "net_partition_scan", "linearised_scan", "top_disks", "predicted_costs", "project_plane", "sql_draw", "stream_sliding_totals", "stream_sessions", "stream_samples"])
def test_against_duckdb(spark, con, name):
    df = queries.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    mine = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    cur = con.execute(queries.ORACLE_SQL[name])
    names = [d[0] for d in cur.description]
    theirs = sorted(repr(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())
    assert mine == theirs
