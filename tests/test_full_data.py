"""Full-data scans of more points than places: the supplier table many times over, with shifted keys."""

import duckdb
import pytest

from scanspark.plans import queries

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def repeated(tmp_path_factory):
    folder = tmp_path_factory.mktemp("repeated")
    con = duckdb.connect()
    con.execute(f"copy (select s.* replace (s_suppkey + 1000 * r.range as s_suppkey) from '{SF}/supplier.parquet' s, range(2100) r) to '{folder}/supplier.parquet' (format parquet)")
    (folder / "orders.parquet").symlink_to(f"{SF}/orders.parquet")
    con.execute(f"create view supplier as select * from '{folder}/supplier.parquet'")
    assert con.execute("select count(*) from supplier").fetchone()[0] > 20_000
    return str(folder), con


@pytest.mark.parametrize("name", ["full_disk_scan", "full_centred_scan", "full_rectangle_scan", "workload_phi_error"])
def test_repeated_points_against_duckdb(spark, repeated, name):
    folder, con = repeated
    df = queries.QUERIES[name](spark, folder)
    cols = sorted(df.columns)
    mine = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    cur = con.execute(queries.ORACLE_SQL[name])
    names = [d[0] for d in cur.description]
    assert mine and mine == sorted(repr(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())


def test_baselines_take_all_repeated_points(spark, repeated):
    rows = queries.QUERIES["workload_baselines"](spark, repeated[0]).collect()
    assert {r["alg"] for r in rows} == {"grid_bnb_rectangles", "full_data_disks", "linearised_rectangles"}
