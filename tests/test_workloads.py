"""Experiment workloads, replicate scans and streaming windows on small sets."""

import datetime

import numpy as np
import pytest
from pyspark.sql import functions as F

from scanspark.functions.score import COUNT_SCORES, Bounds, phi_poisson
from scanspark.operators import disks, rects
from scanspark.operators.replicates import best_phi
from scanspark.operators.sampling import two_level
from scanspark.plans import measures, significance, workloads
from scanspark.sources import points as src
from scanspark.streaming import windows

SF = "/root/testdata/sf0.001"
LIMITS = Bounds(0.03, 0.02)


@pytest.fixture(scope="module")
def orders(spark):
    return src.p_orders(spark, SF).cache()


@pytest.mark.parametrize("alg", workloads.FIVE)
def test_replicate_scans_equal_the_sql_engine(spark, orders, alg):
    net, sample = two_level(orders, 8, 60).frames(spark)
    row = significance.ALGORITHMS[alg](net, sample, LIMITS, engine="sql").first()
    arrays = [np.array([tuple(r) for r in f.collect()], float) for f in (net.select("x", "y"), sample.select("x", "y", "m_cnt", "b_cnt"))]
    assert best_phi(alg, *arrays, LIMITS) == pytest.approx(row["phi"], abs=1e-9)


def test_brute_force_disks_bound_the_sweep(spark, orders):
    net, sample = two_level(orders, 6, 40).frames(spark)
    plain = disks.brute_force_disks(net, sample, LIMITS).first()["phi"]
    states = disks.sweep_states(net, sample).where("kind = 1")
    from scanspark.operators.common import best, scored

    assert plain == best(scored(states, sample, LIMITS), ["i", "j", "omega"], ["i", "j"]).first()["phi"]


def test_another_score_is_refused_by_the_arrow_engine(spark, orders):
    net, sample = two_level(orders, 6, 40).frames(spark)
    other = lambda m, b: 2 * phi_poisson(m, b)
    for scan in (disks.pair_sweep_disks, disks.net_centred_disks, rects.net_rectangles):
        with pytest.raises(ValueError, match="score"):
            scan(net, sample, LIMITS, score=other, engine="arrow")
        assert scan(net, sample, LIMITS, score=other, engine="sql").first()["phi"] == pytest.approx(2 * scan(net, sample, LIMITS, engine="sql").first()["phi"], abs=1e-8)
    assert COUNT_SCORES


def test_curves_power_and_only_significant(spark, orders):
    rows = workloads.jaccard_curves(orders, "q", [0.04, 0.9], 1, ("net_centred_disks",), workloads.Config(n=24, s=300, r=0.1)).collect()
    by = {r["value"]: r for r in rows}
    assert by[0.9]["jaccard"] < by[0.04]["jaccard"] and by[0.9]["phi"] > by[0.04]["phi"]
    power = {r["value"]: r for r in workloads.power_curves(orders, "q", [0.04, 0.9], 2, 19, ("net_centred_disks",), workloads.Config(n=24, s=300, r=0.1)).collect()}
    assert power[0.9]["rejected"] == 1.0 and power[0.9]["rejected"] >= power[0.04]["rejected"]
    quiet = significance.significance_test(orders, "net_centred_disks", 8, 60, LIMITS, reps=19, only_if_significant=True)
    assert quiet.significant or quiet.region is None
    assert [c.s for c in workloads.tied((16, 32))] == [128, 512]


def test_top_regions_read_on_until_enough(spark):
    """The first thousands of candidates overlap; the runners-up stand far behind them."""
    df = spark.range(3000).select((F.lit(1.0) - F.col("id") * 1e-6).alias("phi"), F.when(F.col("id") < 2990, 0).otherwise(F.col("id")).alias("place"))
    got = measures.top_regions(df, 3, lambda a, b: a["place"] == b["place"], page=4)
    assert [r["place"] for r in got] == [0, 2990, 2991]
    assert len(measures.top_regions(df.limit(5), 3, lambda a, b: True)) == 1


def test_late_rows_do_not_change_closed_windows(spark, tmp_path):
    """A row behind the watermark is left out; one within it counts."""
    at = lambda day, hour=0: datetime.datetime(2024, 1, day, hour)
    schema = "ts timestamp, b double, m double"
    for k, rows in enumerate(([(at(1), 1.0, 1.0), (at(3), 1.0, 0.0)], [(at(9), 1.0, 0.0)], [(at(1, 5), 1.0, 1.0), (at(9, 1), 1.0, 1.0)])):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    totals = windows.window_totals(stream, late="1 hour")
    q = totals.writeStream.format("memory").queryName("late").outputMode("update").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {}
    for r in spark.table("late").collect():
        got[r["start"].day] = max(got.get(r["start"].day, 0), r["n"])
    assert got[3] == 1 and got[9] == 2 and got[1] == 1
