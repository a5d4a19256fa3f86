"""Planted regions: a disk that holds a share r of the points, labels at rate q inside and p outside."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scanspark.functions.hashing import unit_hash
from scanspark.functions.regions import Region


def kth_smallest(df: DataFrame, column: Column, k: int, direct: int = 100_000) -> float:
    """Exact k-th smallest value. Histograms narrow the range until the rest is small enough to be ordered."""
    values = df.select(column.alias("v"))
    lo, hi = values.agg(F.min("v"), F.max("v")).first()
    below = 0
    while True:
        inside = values.where(F.col("v").between(lo, hi))
        if lo == hi or inside.count() <= direct:
            return inside.orderBy("v").limit(k - below).agg(F.max("v")).first()[0]
        width = (hi - lo) / 1024
        if width == 0 or lo + width == lo:
            return inside.orderBy("v").limit(k - below).agg(F.max("v")).first()[0]
        slot = F.least(F.floor((F.col("v") - lo) / width), F.lit(1023))
        bins = inside.groupBy(slot.alias("s")).agg(F.count("*").alias("n"), F.min("v").alias("a"), F.max("v").alias("z")).orderBy("s").collect()
        for r in bins:
            if below + r["n"] >= k:
                lo, hi = r["a"], r["z"]
                break
            below += r["n"]


def centre(points: DataFrame, seed: int | str, mode: str = "offset") -> tuple[float, float]:
    """Centre of a planted disk from hashed points.

    ``centred``: a data point; ``offset``: midway between two, so that disks centred at data are not favoured;
    ``triple``: of the circle through three points near each other on the first axis.
    """
    first = points.withColumn("u", unit_hash("pid", f"centre{seed}")).orderBy("u", "pid").limit(3).collect()
    a, b, c = (first * 3)[:3]
    if mode == "centred":
        return a["x"], a["y"]
    if mode == "offset":
        return (a["x"] + b["x"]) / 2, (a["y"] + b["y"]) / 2
    d = 2 * ((b["x"] - a["x"]) * (c["y"] - a["y"]) - (b["y"] - a["y"]) * (c["x"] - a["x"]))
    if d == 0:
        return (a["x"] + b["x"] + c["x"]) / 3, (a["y"] + b["y"] + c["y"]) / 3
    s, t = (b["x"] - a["x"]) ** 2 + (b["y"] - a["y"]) ** 2, (c["x"] - a["x"]) ** 2 + (c["y"] - a["y"]) ** 2
    return a["x"] + ((c["y"] - a["y"]) * s - (b["y"] - a["y"]) * t) / d, a["y"] + ((b["x"] - a["x"]) * t - (c["x"] - a["x"]) * s) / d


def plant_region(points: DataFrame, r: float, seed: int | str, mode: str = "offset") -> Region:
    """Disk around the seed's centre that holds ceil(r |X|) points."""
    cx, cy = centre(points, seed, mode)
    dx, dy = F.col("x") - cx, F.col("y") - cy
    return Region("disk", cx, cy, kth_smallest(points, dx * dx + dy * dy, max(1, math.ceil(r * points.count()))))


def labels(points: DataFrame, region: Region | None, q: float, p: float, seed: int | str) -> DataFrame:
    """m = 1 where u(pid, label seed) is below q inside the region and p outside; no region: p everywhere."""
    rate = F.lit(p) if region is None else F.when(region.member(), q).otherwise(p)
    return points.withColumn("m", F.when(unit_hash("pid", f"label{seed}") < rate, 1.0).otherwise(0.0))


def plant(points: DataFrame, r: float = 0.05, q: float = 0.08, p: float = 0.04, seed: int | str = 0, mode: str = "offset") -> tuple[DataFrame, Region]:
    region = plant_region(points, r, seed, mode)
    return labels(points, region, q, p, seed), region
