"""Kernel regression of experiment curves, its residual, and level crossings."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def default_bandwidth(curve: DataFrame, x: str) -> float:
    """Normal-reference rule."""
    r = curve.agg(F.stddev_samp(x), F.count(x)).first()
    return 1.06 * (r[0] or 1.0) * r[1] ** -0.2


def kernel_smooth(curve: DataFrame, x: str, y: str, h: float, by: str | None = None) -> DataFrame:
    """x, y and the Gaussian-weighted mean of y around x. Curves are hundreds of rows: a broadcast self-join by group."""
    keys = [by] if by else []
    a = curve.select(*keys, F.col(x).alias("x"), F.col(y).alias("y")).distinct()
    b = curve.select(*keys, F.col(x).alias("x2"), F.col(y).alias("y2"))
    both = a.join(F.broadcast(b), keys) if keys else a.crossJoin(F.broadcast(b))
    weight = F.exp(-0.5 * F.pow((F.col("x") - F.col("x2")) / h, F.lit(2.0)))
    return both.groupBy(*keys, "x", "y").agg((F.sum(weight * F.col("y2")) / F.sum(weight)).alias("smooth"))


def mean_abs_residual(smoothed: DataFrame) -> DataFrame:
    return smoothed.agg(F.avg(F.abs(F.col("y") - F.col("smooth"))).alias("residual"))


def crossing(smoothed: DataFrame, level: float, by: str | None = None) -> DataFrame:
    """x values where the smoothed curve crosses a level, by linear interpolation."""
    w = Window.partitionBy(*([by] if by else [])).orderBy("x") if by else Window.partitionBy(F.lit(0)).orderBy("x")
    keys = [by] if by else []
    steps = smoothed.select(*keys, "x", "smooth").distinct().withColumn("x0", F.lag("x").over(w)).withColumn("s0", F.lag("smooth").over(w))
    cut = steps.where(((F.col("s0") > level) & (F.col("smooth") <= level)) | ((F.col("s0") <= level) & (F.col("smooth") > level)))
    return cut.select(*keys, (F.col("x0") + (level - F.col("s0")) / (F.col("smooth") - F.col("s0")) * (F.col("x") - F.col("x0"))).alias("at"), (F.col("smooth") > level).alias("rising"))
