"""Comparison methods: scans of all points, given regions, thresholds without permutation, extra score models."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.functions.score import COUNT_SCORES, Bounds, phi_poisson
from scanspark.operators import disks, rects
from scanspark.operators.sampling import NET, SAMPLE
from scanspark.sources.points import totals


def everything(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Net and sample that hold all points, by place: coincident points are one row, named by their least pid, with their counts.

    The scans are super-linear in the places, not in the points; a point set of any size is taken whole.
    """
    if totals(points)["weighted"]:
        raise ValueError("weighted points take separate draws of given sizes")
    places = points.groupBy("x", "y").agg(F.min("pid").alias("pid"), F.count(F.when(F.col("m") > 0, 1)).alias("m_cnt"), F.count("*").alias("b_cnt")).withColumn("rep", F.lit(0))
    return tuple(places.select(*[f.split()[0] for f in schema.split(", ")]) for schema in (NET, SAMPLE))


def full_data_disks(points: DataFrame, bounds: Bounds, **options) -> DataFrame:
    """Best disk among all combinatorial disks of the points."""
    return disks.pair_sweep_disks(*everything(points), bounds, **options)


def full_data_centred_disks(points: DataFrame, bounds: Bounds, **options) -> DataFrame:
    return disks.sample_centred_disks(everything(points)[1], bounds, **options)


def full_data_rectangles(points: DataFrame, bounds: Bounds, **options) -> DataFrame:
    return rects.net_rectangles(*everything(points), bounds, **options)


def predefined_regions(points: DataFrame, keys: list[str], how: str = "group", score=phi_poisson) -> DataFrame:
    """Score of each given region; ``how``: group, rollup or cube over the key columns. One aggregate with totals joined."""
    grouped = {"group": points.groupBy, "rollup": points.rollup, "cube": points.cube}[how](*keys)
    inside = grouped.agg(F.sum("m").alias("m_in"), F.sum("b").alias("b_in"))
    total = points.agg(F.sum("m").alias("m_all"), F.sum("b").alias("b_all"))
    out = inside.crossJoin(F.broadcast(total))
    m, b = F.try_divide("m_in", "m_all"), F.try_divide("b_in", "b_all")
    return out.select(*keys, "m_in", "b_in", m.alias("m_frac"), b.alias("b_frac"), score(m, b).alias("phi"))


def score_variants(regions: DataFrame) -> DataFrame:
    """All further score models for rows with m_in, b_in, m_all, b_all."""
    args = [F.col(c) for c in ("m_in", "b_in", "m_all", "b_all")]
    return regions.select("*", *[f(*args).alias(name) for name, f in COUNT_SCORES.items()])


def fixed_threshold(results: DataFrame, threshold: float) -> DataFrame:
    """Flag without permutations; its false-positive rate grows with the region family."""
    return results.withColumn("flagged", F.col("phi") > threshold)
