"""Accuracy measures: Jaccard distance, discrepancies, net misses, coverage, score errors."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.functions.regions import Region, boundary_column, enclosing_disk, enclosing_rectangle

TAU = 0.4


def jaccard_distance(points: DataFrame, found: Region | None, planted: Region) -> float:
    """1 - weight of the intersection over weight of the union; one scan, one aggregate. Nothing found: 1; empty union: 0."""
    if found is None:
        return 1.0
    a, b = found.member(), planted.member()
    part = lambda c: F.coalesce(F.sum(F.when(c, F.col("b"))), F.lit(0.0))
    both, either = points.agg(part(a & b), part(a | b)).first()
    return 1.0 - both / either if either else 0.0


def is_close(distance: float, tau: float = TAU) -> bool:
    return distance <= tau


def phi_error(exact: float, sampled: float) -> float:
    return abs(exact - sampled)


def region_counts(points: DataFrame, regions: Sequence[Region], role: str) -> DataFrame:
    """(region, role share, any) for many regions in one scan: a conditional aggregate per region."""
    total = points.count()
    sums = points.agg(*[F.sum(F.when(r.member(), 1).otherwise(0)).alias(f"r{i}") for i, r in enumerate(regions)]).first()
    rows = [(i, (sums[f"r{i}"] or 0) / total if total else 0.0) for i in range(len(regions))]
    return points.sparkSession.createDataFrame(rows, f"region int, {role} double")


def sample_discrepancy(points: DataFrame, sample: DataFrame, regions: Sequence[Region], rho: float | None = None) -> DataFrame:
    """Per region: shares in points and sample, their difference, and the relative one if rho is given."""
    both = region_counts(points, regions, "full").join(region_counts(sample, regions, "sampled"), "region")
    diff = F.abs(F.col("full") - F.col("sampled"))
    out = both.withColumn("difference", diff)
    return out.withColumn("relative", diff / F.greatest(F.lit(rho), F.col("full"))) if rho else out


def net_miss(points: DataFrame, net: DataFrame, regions: Sequence[Region]) -> float:
    """Largest share of the points in a region that no net point hits."""
    both = region_counts(points, regions, "full").join(region_counts(net, regions, "hit"), "region")
    return both.where("hit = 0").agg(F.coalesce(F.max("full"), F.lit(0.0))).first()[0]


def coverage_error(points: DataFrame, net: DataFrame, regions: Sequence[Region]) -> DataFrame:
    """Per region A: share of the symmetric difference with the enclosing shape of A's net points."""
    pts = net.select("x", "y").collect()
    x, y = np.array([p["x"] for p in pts]), np.array([p["y"] for p in pts])
    shapes = []
    for r in regions:
        inside = r.mask(x, y)
        shapes.append((enclosing_rectangle if r.kind == "rect" else enclosing_disk)(x[inside], y[inside]) if inside.any() else None)
    total = points.count()
    off = [F.sum(F.when(r.member() if s is None else r.member() != s.member(), 1).otherwise(0)).alias(f"r{i}") for i, (r, s) in enumerate(zip(regions, shapes))]
    row = points.agg(*off).first()
    return points.sparkSession.createDataFrame([(i, row[f"r{i}"] / total) for i in range(len(regions))], "region int, error double")


def boundary_points(points: DataFrame, region: Region, margin: float) -> DataFrame:
    """Points near the found boundary, for a closer look."""
    return points.where(boundary_column(region, margin))


def top_regions(candidates: DataFrame, k: int, overlap, page: int = 64, ties: Sequence[str] = ()) -> list:
    """Greedy runners-up: best first (``ties``: least values of these columns), those that ``overlap`` an earlier one left out.

    Reads ever longer heads of the order until k are found or the candidates end.
    """
    while True:
        out: list = []
        rows = candidates.orderBy(F.desc("phi"), *ties).limit(page * k).collect()
        for row in rows:
            if len(out) < k and not any(overlap(row, o) for o in out):
                out.append(row)
        if len(out) == k or len(rows) < page * k:
            return out
        page *= 8
