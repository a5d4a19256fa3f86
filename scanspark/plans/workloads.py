"""Experiment workloads: many planted configurations sampled in one scan of the points and scanned in one plan per algorithm."""

from __future__ import annotations

import time
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import cut, discard
from scanspark.functions.hashing import unit_hash, unit_hash_py
from scanspark.functions.regions import Region
from scanspark.functions.score import Bounds, bounds
from scanspark.operators import baselines, disks, grid, rects
from scanspark.operators.sampling import NET, SAMPLE, split_sizes, threshold, two_level
from scanspark.plans.measures import TAU
from scanspark.plans.planting import labels, plant, plant_region
from scanspark.plans.significance import ALGORITHMS, judge, null_distribution, null_samples

CURVE = "workload string, alg string, param string, value double, trial int, jaccard double, phi double, significant boolean, seconds double"
#: Admissible sizes for planted regions of 1 to 5 per cent.
SMALL = Bounds(0.006, 0.006)


@dataclass(frozen=True)
class Config:
    """One planted trial; defaults are the experiments' default values."""

    r: float = 0.05
    q: float = 0.08
    p: float = 0.04
    n: int = 100
    s: int = 4000
    seed: int = 0
    trial: int = 0
    param: str = ""
    value: float = 0.0


def sampled_trials(points: DataFrame, configs: Sequence[Config], regions: Sequence[Region]) -> tuple[DataFrame, DataFrame]:
    """Net and sample of every configuration, keyed by its number, from one scan of the points.

    Labels are functions of the id, so a row is tested against all configurations where it is read; only rows
    under some configuration's threshold leave the scan.
    """
    total = points.count()
    hits = []
    for i, (c, region) in enumerate(zip(configs, regions)):
        n_m, n_b, s_m, s_b = split_sizes(c.n, c.s, 0.5)
        expected = max(1.0, total * (c.r * c.q + (1 - c.r) * c.p))
        label = unit_hash("pid", f"label{c.seed}-{c.trial}") < F.when(region.member(), c.q).otherwise(c.p)
        least = lambda k, of: min(1.0, threshold(k, int(of)) * 1.3)
        keep = (unit_hash("pid", f"sb{i}") < least(s_b, total)) | (unit_hash("pid", f"nb{i}") < least(n_b, total))
        keep = keep | (label & ((unit_hash("pid", f"sm{i}") < least(s_m, expected)) | (unit_hash("pid", f"nm{i}") < least(n_m, expected))))
        hits.append(F.when(keep, F.struct(F.lit(i).alias("rep"), label.alias("m"))))
    rows = points.select("pid", "x", "y", F.explode(F.filter(F.array(*hits), lambda e: e.isNotNull())).alias("h")).select("pid", "x", "y", "h.rep", "h.m").collect()
    by_rep: dict[int, list] = {}
    for r in rows:
        by_rep.setdefault(r["rep"], []).append(r)
    net_rows, sample_rows = [], []
    for i, c in enumerate(configs):
        n_m, n_b, s_m, s_b = split_sizes(c.n, c.s, 0.5)
        own = by_rep.get(i, [])

        def pick(name, k, measured, own=own, i=i):
            keyed = sorted((unit_hash_py(r["pid"], f"{name}{i}"), r["pid"], r["x"], r["y"]) for r in own if not measured or r["m"])
            return [x[1:] for x in keyed[:k]]

        counts: dict[str, list] = {}
        for k, got in ((0, pick("sm", s_m, True)), (1, pick("sb", s_b, False))):
            for pid, x, y in got:
                counts.setdefault(pid, [x, y, 0, 0])[2 + k] += 1
        sample_rows += [(i, p, *v) for p, v in counts.items()]
        net_rows += [(i, *t) for t in sorted({*pick("nm", n_m, True), *pick("nb", n_b, False)})]
    spark = points.sparkSession
    return spark.createDataFrame(net_rows, NET), spark.createDataFrame(sample_rows, SAMPLE)


def jaccard_many(points: DataFrame, pairs: Sequence[tuple[Region | None, Region]]) -> list[float]:
    """Jaccard distances of many region pairs in one scan."""
    cols = []
    for i, (a, d) in enumerate(pairs):
        if a is not None:
            cols += [F.sum(F.when(a.member() & d.member(), F.col("b"))).alias(f"i{i}"), F.sum(F.when(a.member() | d.member(), F.col("b"))).alias(f"u{i}")]
    row = points.agg(*cols).first() if cols else None
    return [1.0 if a is None else 1.0 - (row[f"i{i}"] or 0.0) / row[f"u{i}"] if row[f"u{i}"] else 0.0 for i, (a, _) in enumerate(pairs)]


def run_trials(points: DataFrame, configs: Sequence[Config], algorithms: Iterable[str], workload: str, limits: Bounds = SMALL, nulls: dict | None = None, block: int = 24) -> DataFrame:
    """Curve rows of all configurations and algorithms. ``nulls``: (algorithm, n, s) -> null scores for significance."""
    spark, out = points.sparkSession, []
    made: dict[tuple, Region] = {}
    for at in range(0, len(configs), block):
        part = configs[at : at + block]
        for c in part:
            if (c.r, c.seed) not in made:
                made[(c.r, c.seed)] = plant_region(points, c.r, c.seed)
        regions = [made[(c.r, c.seed)] for c in part]
        net, sample = (f.cache() for f in sampled_trials(points, part, regions))
        net.count(), sample.count()
        for alg in algorithms:
            began = time.perf_counter()
            found = {r["rep"]: r for r in ALGORITHMS[alg](net, sample, limits, engine="arrow").collect()}
            seconds = (time.perf_counter() - began) / len(part)
            got = [disks.region_of(found[i]) if i in found else None for i in range(len(part))]
            distances = jaccard_many(points, list(zip(got, regions)))
            for i, (c, d) in enumerate(zip(part, distances)):
                phi = found[i]["phi"] if i in found else 0.0
                null = (nulls or {}).get((alg, c.n, c.s))
                significant = judge(phi, got[i], null).significant if null else None
                out.append((workload, alg, c.param, float(c.value), c.trial, float(d), float(phi), significant, seconds))
        net.unpersist(), sample.unpersist()
    return spark.createDataFrame(out, CURVE)


def varied(param: str, values: Sequence[float], trials: int = 1, base: Config = Config()) -> list[Config]:
    """Configurations that vary one parameter (W1 to W5)."""
    whole = int if param in ("n", "s") else float
    return [replace(base, **{param: whole(v)}, param=param, value=float(v), trial=t, seed=base.seed + t) for v in values for t in range(trials)]


FIVE = tuple(ALGORITHMS)


def tied(ns: Sequence[int], base: Config = Config()) -> list[Config]:
    """Configurations with s = n^2 / 2 (W18)."""
    return [replace(base, n=n, s=n * n // 2, param="n", value=float(n)) for n in ns]


def tuned_grid(points: DataFrame, gs: Sequence[int], r: float = 0.05, q: float = 0.16, p: float = 0.04, seed: int = 0, tau: float = TAU) -> list[tuple[int, float, float]]:
    """(g, seconds, Jaccard distance) of the grid baseline by rising g, up to the first that finds a close region."""
    planted, region = plant(points, r, q, p, seed)
    out = []
    for g in gs:
        began = time.perf_counter()
        result, box = grid.grid_rectangles(planted, g, SMALL)
        seconds = time.perf_counter() - began
        found = grid.cell_region(result, g, box) if result.gx_lo >= 0 else None
        out.append((g, seconds, float(jaccard_many(planted, [(found, region)])[0])))
        if out[-1][2] <= tau:
            break
    return out


def jaccard_curves(points: DataFrame, param: str, values: Sequence[float], trials: int = 1, algorithms=FIVE, base: Config = Config()) -> DataFrame:
    return run_trials(points, varied(param, values, trials, base), algorithms, f"jaccard_{param}")


def null_table(points: DataFrame, sizes: Iterable[tuple[int, int]], algorithms, reps: int, p: float, limits: Bounds = SMALL) -> dict:
    """Null scores per (algorithm, n, s): shared by all trials, since they depend on neither q nor r."""
    out = {}
    for n, s in sizes:
        samples = tuple(cut(f) for f in null_samples(labels(points, None, p, p, "null"), reps, n, s, p=p))
        for alg in algorithms:
            out[(alg, n, s)] = [r["phi"] for r in null_distribution(alg, samples, reps, limits).collect()]
        discard(*samples)
    return out


def power_curves(points: DataFrame, param: str, values: Sequence[float], trials: int, reps: int, algorithms=FIVE, base: Config = Config()) -> DataFrame:
    """Power and rejection share per value (W6, W7); q = p gives the false-positive rate (W17)."""
    configs = varied(param, values, trials, base)
    nulls = null_table(points, sorted({(c.n, c.s) for c in configs}), algorithms, reps, base.p)
    rows = run_trials(points, configs, algorithms, f"power_{param}", nulls=nulls)
    done = rows.withColumn("success", (F.col("significant") & (F.col("jaccard") <= TAU)).cast("double"))
    return done.groupBy("workload", "alg", "param", "value").agg(F.avg("success").alias("power"), F.avg(F.col("significant").cast("double")).alias("rejected"), F.avg("jaccard").alias("jaccard"))


def runtime(points: DataFrame, sizes: Sequence[tuple[int, int]], algorithms=FIVE, limits: Bounds = SMALL) -> DataFrame:
    """Seconds of sampling and of scanning apart (W8, W14)."""
    spark, out = points.sparkSession, []
    for n, s in sizes:
        began = time.perf_counter()
        net, sample = two_level(points, n, s).frames(spark)
        drawn = time.perf_counter() - began
        for alg in algorithms:
            began = time.perf_counter()
            row = ALGORITHMS[alg](net, sample, limits, engine="arrow").first()
            out.append((alg, n, s, drawn, time.perf_counter() - began, row["phi"] if row else 0.0))
    return spark.createDataFrame(out, "alg string, n int, s int, sampling_s double, scan_s double, phi double")


def time_to_tau(points: DataFrame, alg: str, r: float = 0.05, q: float = 0.16, p: float = 0.04, tau: float = TAU, trials: int = 3, most: int = 128, limits: Bounds = SMALL) -> dict:
    """Least n (with s = n^2 / 2) whose mean Jaccard distance is at most tau, by doubling, and its seconds (W9, W10, W18)."""
    n = 16
    while True:
        configs = [Config(r=r, q=q, p=p, n=n, s=n * n // 2, seed=t, trial=t) for t in range(trials)]
        row = run_trials(points, configs, [alg], "time_to_tau", limits).agg(F.avg("jaccard").alias("j"), F.avg("seconds").alias("s")).first()
        if row["j"] <= tau or 2 * n > most:
            return {"alg": alg, "n": n, "s": n * n // 2, "jaccard": row["j"], "seconds": row["s"], "reached": row["j"] <= tau}
        n *= 2


def baseline_times(points: DataFrame, region: Region, small: DataFrame, g: int = 32, limits: Bounds = SMALL) -> DataFrame:
    """Seconds and Jaccard of the grid baseline on all points, and of full-data scans on a set they can take (W9)."""
    from scanspark.plans.measures import jaccard_distance

    spark, out = points.sparkSession, []

    def add(name, f):
        began = time.perf_counter()
        found, pts = f()
        out.append((name, time.perf_counter() - began, jaccard_distance(pts, found, region)))

    def on_grid():
        result, box = grid.grid_rectangles(points, g, limits)
        return (grid.cell_region(result, g, box) if result.gx_lo >= 0 else None), points

    def whole(scan):
        row = scan.first()
        return (disks.region_of(row) if row else None), small

    add("grid_bnb_rectangles", on_grid)
    add("full_data_disks", lambda: whole(baselines.full_data_disks(small, limits, engine="arrow")))
    add("linearised_rectangles", lambda: whole(rects.linearised_rectangles(*baselines.everything(small), limits, 8)))
    return spark.createDataFrame(out, "alg string, seconds double, jaccard double")


def grid_sweep(points: DataFrame, gs: Sequence[int], r: float = 0.01, q: float = 0.3, p: float = 0.04, seed: int = 0) -> DataFrame:
    """Jaccard distance of the grid baseline by grid size (W11: a small region in a wide domain)."""
    planted, region = plant(points, r, q, p, seed)
    planted = planted.cache()
    rows, found = [], []
    for g in gs:
        began = time.perf_counter()
        result, box = grid.grid_rectangles(planted, g, SMALL)
        rows.append((g, time.perf_counter() - began, result.phi, result.expanded, result.pruned))
        found.append(grid.cell_region(result, g, box) if result.gx_lo >= 0 else None)
    distances = jaccard_many(planted, [(f, region) for f in found])
    planted.unpersist()
    return points.sparkSession.createDataFrame([(*a, d) for a, d in zip(rows, distances)], "g int, seconds double, phi double, expanded long, pruned long, jaccard double")


def separate_or_pooled(points: DataFrame, seeds: Sequence[int], n: int = 60, s: int = 2000, p: float = 0.002, q: float = 0.05, r: float = 0.05) -> DataFrame:
    """Jaccard distance with separate and with pooled samples for rare labels (W16)."""
    from scanspark.plans.measures import jaccard_distance

    out = []
    for seed in seeds:
        region = plant_region(points, r, seed)
        planted = labels(points, region, q, p, f"{seed}").cache()
        for separate in (True, False):
            row = disks.net_centred_disks(*two_level(planted, n, s, str(seed), separate=separate).frames(points.sparkSession), SMALL, engine="arrow").first()
            out.append(("separate" if separate else "pooled", seed, jaccard_distance(planted, disks.region_of(row) if row else None, region)))
        planted.unpersist()
    return points.sparkSession.createDataFrame(out, "scheme string, seed int, jaccard double")


def theory_bounds(rho: float = 0.05, eps: float = 0.02) -> Bounds:
    return bounds(rho, eps)
