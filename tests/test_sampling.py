import math

import pytest
from pyspark.sql import functions as F

from scanspark.functions import score, theory
from scanspark.functions.hashing import unit_hash, unit_hash_py
from scanspark.operators import sampling
from scanspark.plans import measures, planting, significance
from scanspark.plans.smoothing import kernel_smooth
from scanspark.sources.points import as_points, p_lineitem, p_orders, read_points, totals, write_result

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def orders(spark):
    return p_orders(spark, SF).cache()


def test_hash_is_the_same_on_both_sides(orders):
    for r in orders.limit(20).select("pid", unit_hash("pid", "a").alias("u")).collect():
        assert r["u"] == unit_hash_py(r["pid"], "a")


def test_draws_do_not_depend_on_layout(orders):
    one = sampling.two_level(orders.repartition(1), 20, 200)
    assert one == sampling.two_level(orders.repartition(7), 20, 200)
    assert sampling.draw(orders, 50, "x", orders.count()).select("pid").orderBy("pid").collect() == sampling.draw(orders, 50, "x").select("pid").orderBy("pid").collect()


def test_sizes_are_capped_by_the_populations(orders):
    few = orders.where(F.col("pid").cast("int") < 30)
    s = sampling.two_level(few, 1000, 1000)
    assert len(s.net) == few.count() and sum(r[5] for r in s.sample) == few.count()


def test_bad_points_are_refused_or_dropped(spark):
    raw = spark.createDataFrame([("a", 1.0, 2.0), ("b", None, 1.0), ("c", float("nan"), 1.0), ("d", 1.0, float("inf")), (None, 1.0, 1.0)], "pid string, x double, y double")
    assert as_points(raw, "pid", "x", "y", on_bad="drop").count() == 1
    with pytest.raises(Exception, match="bad coordinates"):
        as_points(raw, "pid", "x", "y").collect()
    with pytest.raises(ValueError, match="positive"):
        totals(as_points(raw, "pid", "x", "y", on_bad="drop"))


def test_files_round_trip(spark, orders, tmp_path):
    for kind in ("parquet", "json", "orc"):
        write_result(orders.limit(30), f"{tmp_path}/{kind}", kind)
        assert read_points(spark, f"{tmp_path}/{kind}", kind, pid="pid", x="x", y="y", b="b", m="m").count() == 30


def test_planted_region_has_its_share(orders):
    region = planting.plant_region(orders, 0.05, 3)
    inside = orders.where(region.member()).count()
    assert inside >= math.ceil(0.05 * orders.count()) and inside <= 0.06 * orders.count() + 3


def test_kth_smallest_by_histograms(orders):
    values = sorted(r["x"] for r in orders.select("x").collect())
    assert planting.kth_smallest(orders, F.col("x"), 100, direct=50) == values[99]


def test_score_properties(spark):
    rows = spark.createDataFrame([(0.3, 0.3), (0.2, 0.5), (0.8, 0.5), (0.0, 0.5), (1.0, 0.5)], "m double, b double").select("m", "b", score.phi_poisson(F.col("m"), F.col("b")).alias("p")).collect()
    by = {(r["m"], r["b"]): r["p"] for r in rows}
    assert by[(0.3, 0.3)] == pytest.approx(0, abs=1e-15)
    assert by[(0.2, 0.5)] == pytest.approx(by[(0.8, 0.5)])
    assert by[(0.0, 0.5)] == pytest.approx(math.log(2)) == by[(1.0, 0.5)]


def test_printed_stability_bound_can_be_exceeded_and_the_safe_one_holds():
    change = abs(score.phi_value(0.70, 0.0501) - score.phi_value(0.69, 0.05))
    assert change > theory.stability_bound(0.01, 0.0001, 0.3, 0.05, safe=False)
    assert change <= theory.stability_bound(0.01, 0.0001, 0.3, 0.05)


def test_order_statistic(spark):
    null = spark.createDataFrame([(i, float(i)) for i in range(100)], "rep int, phi double")
    assert significance.critical_value(null, 0.05).first()["eta"] == 94.0
    t = significance.judge(95.5, None, [float(i) for i in range(100)])
    assert t.significant and t.beaten == 0.96 and t.p_value == pytest.approx(5 / 101)


def test_recovery_of_an_easy_region(spark):
    pts, region = planting.plant(p_lineitem(spark, "/root/testdata/sf0.01"), 0.05, 0.3, 0.04, 2)
    phi, found = significance.scan_once(pts, "net_triple_disks", 40, 2000, score.Bounds(0.01, 0.01), engine="arrow")
    assert measures.jaccard_distance(pts, found, region) <= 0.4 and phi > 0.1


def test_null_scores_stay_low_without_a_region(orders):
    null = significance.null_distribution("net_centred_disks", significance.null_rate(orders, 9, 8, 100, 0.2), 9, score.Bounds(0.05, 0.05))
    values = [r["phi"] for r in null.collect()]
    assert len(values) == 9 and max(values) < 0.35


def test_smoothing_keeps_a_constant(spark):
    curve = spark.createDataFrame([(float(i), 2.0) for i in range(10)], "x double, y double")
    assert all(abs(r["smooth"] - 2.0) < 1e-12 for r in kernel_smooth(curve, "x", "y", 1.0).collect())


def test_fresh_replicates_have_their_sizes_and_overlap(spark):
    """Fresh draws: right sizes, distinct points per role, and an overlap of net and sample like that of one label set."""
    rows = [(str(i), float(i % 97), float(i % 89), 1.0, float(i % 10 == 0)) for i in range(3000)]
    pts = spark.createDataFrame(rows, "pid string, x double, y double, b double, m double")
    net, sample = sampling.null_fresh(pts, 60, 40, 200, "t")
    total = {r["rep"]: (r["m"], r["b"], r["top"]) for r in sample.groupBy("rep").agg(F.sum("m_cnt").alias("m"), F.sum("b_cnt").alias("b"), F.max("m_cnt").alias("top")).collect()}
    assert len(total) == 60 and all(v == (100, 100, 1) for v in total.values())
    both = net.join(sample.where("m_cnt > 0").select("rep", "pid"), ["rep", "pid"]).groupBy("rep").count().agg(F.sum("count")).first()[0]
    # 20 of 300 labelled points are in the net, 100 in the sample: 6.7 shared on average, and a few by the other 20
    assert 5.5 < both / 60 < 9.5
    again = sampling.null_fresh(pts.repartition(7), 60, 40, 200, "t")[1]
    assert sorted(map(tuple, again.collect())) == sorted(map(tuple, sample.collect()))
    with pytest.raises(ValueError, match="too few"):
        sampling.null_fresh(pts.limit(100), 3, 40, 200, "t")


def test_weighted_draws_estimate_weight_shares(spark):
    """Heavy points inside a box: the sample's share of baseline draws follows the weight, not the row count."""
    rows = [(str(i), i / 4000, 0.5, 10.0 if i < 600 else 1.0, float(i % 3)) for i in range(4000)]
    pts = spark.createDataFrame(rows, "pid string, x double, y double, b double, m double")
    got = sampling.two_level(pts, 20, 1000)
    drawn = [(r[2], r[5]) for r in got.sample]
    share = sum(b for x, b in drawn if x < 0.15) / sum(b for _, b in drawn)
    assert abs(share - 6000 / 9400) < 0.08
    with pytest.raises(ValueError, match="weighted"):
        sampling.two_level(pts, 20, 100, nested=True)
