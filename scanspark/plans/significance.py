"""Significance by random replicates, power and false-positive rate.

All replicates run in one plan: the replicate number is a key of every operator, so a thousand of them are
a thousand groups and not a thousand jobs. Their samples stay distributed; the scores, one a replicate, come back.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scanspark.functions.hashing import unit_hash
from scanspark.functions.regions import Region
from scanspark.functions.score import Bounds
from scanspark.operators import disks, rects
from scanspark.operators.replicates import replicate_maxima
from scanspark.operators.sampling import fresh_enough, null_fresh, replicated, two_level
from scanspark.plans.measures import TAU, jaccard_distance

#: Scans by name: (net, sample, bounds, options) -> best row per replicate.
ALGORITHMS: dict[str, Callable[..., DataFrame]] = {
    "net_centred_disks": disks.net_centred_disks,
    "sample_centred_disks": lambda net, sample, bounds, **o: disks.sample_centred_disks(sample, bounds, **o),
    "net_triple_disks": disks.net_triple_disks,
    "pair_sweep_disks": disks.pair_sweep_disks,
    "net_rectangles": rects.net_rectangles,
}


def rate_label(p: float, salt: str) -> Column:
    """Labels at one rate everywhere, anew per replicate."""
    return F.when(unit_hash(F.col("pid"), F.concat(F.lit(f"{salt}:"), F.col("rep").cast("string"))) < p, 1.0).otherwise(0.0)


def null_rate(points: DataFrame, reps: int, n: int, s: int, p: float, salt: str = "null", share: float = 0.5) -> tuple[DataFrame, DataFrame]:
    """Samples of replicates whose labels are drawn at rate p with no region."""
    return replicated(points, reps, n, s, salt, share, rate_label(p, f"rate{salt}"))


def null_permute(points: DataFrame, reps: int, n: int, s: int, salt: str = "null", share: float = 0.5) -> tuple[DataFrame, DataFrame]:
    """Samples of replicates whose labels are a permutation: the same number of ones on other points (0/1 labels)."""
    ones = int(points.agg(F.sum("m")).first()[0] or 0)
    key = unit_hash(F.col("pid"), F.concat(F.lit(f"perm{salt}:"), F.col("rep").cast("string")))
    w = Window.partitionBy("rep").orderBy(key, "pid")
    every = points.crossJoin(F.broadcast(points.sparkSession.range(reps).select(F.col("id").cast("int").alias("rep"))))
    relabelled = every.withColumn("m", F.when(F.row_number().over(w) <= ones, 1.0).otherwise(0.0)).select("rep", F.col("pid").alias("p2"), F.col("m").alias("m2"))
    return _drawn(points, relabelled, reps, n, s, salt, share)


def _drawn(points: DataFrame, relabelled: DataFrame, reps: int, n: int, s: int, salt: str, share: float) -> tuple[DataFrame, DataFrame]:
    from scanspark.operators.sampling import split_sizes

    every = relabelled.join(points.select(F.col("pid").alias("p2"), "x", "y"), "p2").select("rep", F.col("p2").alias("pid"), "x", "y", F.col("m2").alias("m"))
    n_m, n_b, s_m, s_b = split_sizes(n, s, share)

    def ranked(name: str, k: int, measured: bool) -> DataFrame:
        rows = every.where("m > 0") if measured else every
        key = unit_hash(F.col("pid"), F.concat(F.lit(f"{name}{salt}:"), F.col("rep").cast("string")))
        w = Window.partitionBy("rep").orderBy("u", "pid")
        return rows.withColumn("u", key).withColumn("k", F.row_number().over(w)).where(F.col("k") <= k).select("rep", "pid", "x", "y")

    net = ranked("nm", n_m, True).unionByName(ranked("nb", n_b, False)).distinct()
    one = lambda d, m, b: d.withColumn("m_cnt", F.lit(m)).withColumn("b_cnt", F.lit(b))
    both = one(ranked("sm", s_m, True), 1, 0).unionByName(one(ranked("sb", s_b, False), 0, 1))
    return net, both.groupBy("rep", "pid", "x", "y").agg(F.sum("m_cnt").cast("long").alias("m_cnt"), F.sum("b_cnt").cast("long").alias("b_cnt"))


def null_distribution(algorithm: str, samples: tuple[DataFrame, DataFrame], reps: int, bounds: Bounds, direction: str = "both") -> DataFrame:
    """(rep, phi): the maximum of each replicate, 0 where no region is admissible. Replicates are groups of one plan."""
    net, sample = samples
    found = replicate_maxima(algorithm, net, sample, bounds, direction)
    all_reps = net.sparkSession.range(reps).select(F.col("id").cast("int").alias("rep"))
    return all_reps.join(found, "rep", "left").select("rep", F.coalesce("phi", F.lit(0.0)).alias("phi"))


def null_samples(points: DataFrame, reps: int, n: int, s: int, null: str = "auto", p: float | None = None) -> tuple[DataFrame, DataFrame]:
    """Samples of null replicates. ``rate`` and ``permute`` relabel the points for every replicate, for small sets;
    ``fresh`` draws point numbers and costs no more than its rows; ``auto`` is fresh where the points suffice, else rate."""
    if null == "auto":
        null = "fresh" if fresh_enough(points.count(), n, s) else "rate"
    if null == "fresh":
        return null_fresh(points, reps, n, s, "null")
    if null == "permute":
        return null_permute(points, reps, n, s)
    if null != "rate":
        raise ValueError(f"no null named {null}")
    if p is None:
        r = points.agg(F.sum("m"), F.sum("b")).first()
        p = r[0] / r[1]
    return null_rate(points, reps, n, s, p)


def critical_value(null: DataFrame, sigma: float = 0.05) -> DataFrame:
    """Order statistic at rank ceil((1 - sigma) T) in ascending order."""
    w = Window.partitionBy(F.lit(0)).orderBy("phi", "rep")
    ranked = null.withColumn("k", F.row_number().over(w)).withColumn("t", F.count("*").over(Window.partitionBy(F.lit(0))))
    return ranked.where(F.col("k") == F.ceil(F.lit(1 - sigma) * F.col("t") - 1e-9)).select(F.col("phi").alias("eta"))


@dataclass(frozen=True)
class Test:
    phi: float
    region: Region | None
    beaten: float  #: share of null draws strictly below
    p_value: float  #: add-one
    significant: bool
    eta: float = 0.0  #: order statistic of the null at rank ceil((1 - sigma) T)


def scan_once(points: DataFrame, algorithm: str, n: int, s: int, bounds: Bounds, salt: str = "0", **options) -> tuple[float, Region | None]:
    row = ALGORITHMS[algorithm](*two_level(points, n, s, salt).frames(points.sparkSession), bounds, **options).first()
    return (0.0, None) if row is None else (row["phi"], disks.region_of(row))


def judge(phi: float, region: Region | None, null: list[float], sigma: float = 0.05) -> Test:
    below, t = sum(v < phi for v in null), len(null)
    eta = sorted(null)[max(0, math.ceil((1 - sigma) * t - 1e-9) - 1)]
    return Test(phi, region, below / t, (1 + t - below) / (t + 1), below / t > 1 - sigma, eta)


def significance_test(points: DataFrame, algorithm: str, n: int, s: int, bounds: Bounds, reps: int = 999, sigma: float = 0.05, null: str = "auto", p: float | None = None, salt: str = "0", only_if_significant: bool = False) -> Test:
    """Scan, null distribution, decision (see ``null_samples``). ``only_if_significant`` names no region otherwise."""
    values = [r["phi"] for r in null_distribution(algorithm, null_samples(points, reps, n, s, null, p), reps, bounds).collect()]
    test = judge(*scan_once(points, algorithm, n, s, bounds, salt), values, sigma)
    return replace(test, region=None) if only_if_significant and not test.significant else test


def power_trial(planted: DataFrame, region: Region, algorithm: str, n: int, s: int, bounds: Bounds, null: list[float], sigma: float = 0.05, tau: float = TAU, salt: str = "0") -> dict:
    """Success: significant and close to the planted region. The null list is shared between trials of one (algorithm, n, s)."""
    test = judge(*scan_once(planted, algorithm, n, s, bounds, salt), null, sigma)
    distance = jaccard_distance(planted, test.region, region)
    return {"phi": test.phi, "jaccard": distance, "significant": test.significant, "success": test.significant and distance <= tau}


def power_curve(trials: DataFrame, by: list[str]) -> DataFrame:
    """Share of successes and of rejections per configuration."""
    return trials.groupBy(*by).agg(F.avg(F.col("success").cast("double")).alias("power"), F.avg(F.col("significant").cast("double")).alias("rejected"), F.count("*").alias("trials"))
