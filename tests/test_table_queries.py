"""Queries of scores, sizes, costs and curves follow the given table."""

import duckdb
import pytest

from scanspark.plans import queries

SF = "/root/testdata/sf0.001"


def rows(df):
    cols = sorted(df.columns)
    return sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())


@pytest.mark.parametrize("name", ["curve_crossing", "curve_residual", "predicted_costs", "score_grid", "sizes_table", "smooth_curve", "stability_check"])
def test_rows_follow_the_orders(spark, tmp_path, name):
    con = duckdb.connect()
    con.execute(f"copy (select * from '{SF}/orders.parquet' where o_orderkey % 3 > 0) to '{tmp_path}/orders.parquet' (format parquet)")
    found = []
    for folder in (SF, str(tmp_path)):
        con.execute(f"create or replace view orders as select * from '{folder}/orders.parquet'")
        cur = con.execute(queries.ORACLE_SQL[name])
        names = [d[0] for d in cur.description]
        at = [names.index(c) for c in sorted(names)]
        mine = rows(queries.QUERIES[name](spark, folder))
        assert mine and mine == sorted(repr(tuple(r[i] for i in at)) for r in cur.fetchall())
        found.append(mine)
    assert found[0] != found[1]
