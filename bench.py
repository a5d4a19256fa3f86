"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", str(2 * int(CPUS) if CPUS.isdigit() else 16))
        .config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from scanspark.operators.sampling import two_level
    from scanspark.plans import queries, significance, workloads
    from scanspark.plans.significance import ALGORITHMS
    from scanspark.sources import points as src

    seconds: dict[str, float] = {}
    measures: dict[str, float] = {}

    def timed(name, f):
        began = time.perf_counter()
        out = f()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    region_points, _ = queries.planted(spark, SF, src.p_lineitem)
    held = timed("two_level_n100_s4000", lambda: two_level(region_points, 100, 4000))
    net, sample = held.frames(spark)
    for alg in workloads.FIVE:  # default sizes: n = 100, s = 4000
        ALGORITHMS[alg](net, sample, workloads.SMALL, engine="arrow").collect()  # workers start
        timed(f"scan_{alg}", lambda alg=alg: ALGORITHMS[alg](net, sample, workloads.SMALL, engine="arrow").collect())
    pts = src.p_lineitem(spark, SF).cache()
    measures["points"] = pts.count()
    rows = timed("jaccard_defaults", lambda: workloads.jaccard_curves(pts, "q", [0.08], 3, base=workloads.Config()).collect())
    for alg in workloads.FIVE:
        own = [r["jaccard"] for r in rows if r["alg"] == alg]
        measures[f"jaccard_{alg}"] = round(sum(own) / len(own), 3)
    for alg in ("net_centred_disks", "net_rectangles"):
        got = timed(f"time_to_tau_{alg}", lambda alg=alg: workloads.time_to_tau(pts, alg, trials=2, most=64))
        measures[f"tau_n_{alg}"] = got["n"]
        measures[f"tau_scan_s_{alg}"] = round(got["seconds"], 3)
    timed("workload_baselines", lambda: queries.QUERIES["workload_baselines"](spark, SF).collect())
    null = timed("null_T999_n100_s4000", lambda: significance.null_distribution("net_centred_disks", significance.null_samples(pts, 999, 100, 4000), 999, workloads.SMALL).collect())
    measures["null_eta_95"] = sorted(r["phi"] for r in null)[949]
    for name in ("grid_bnb_scan", "regions_cube", "sample_discrepancy"):
        timed(name, lambda name=name: queries.QUERIES[name](spark, SF).collect())
    print(json.dumps({"metric": "seconds for the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "measures": measures, "sf": SF.rsplit("/", 1)[-1]}))


if __name__ == "__main__":
    main()
