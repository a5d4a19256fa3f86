"""Scans of many replicates: each replicate is one group, scanned by NumPy in the task that has its rows.

Nothing but one row per replicate leaves a task, and no sample passes through the driver.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import ship
from scanspark.functions.score import Bounds, direction_mask, phi_poisson_np
from scanspark.operators.common import DIGITS
from scanspark.operators.disks import _sweep_pair
from scanspark.operators.rects import best_with_left, cell_matrix


def _best(m, b, all_m: float, all_b: float, bounds: Bounds, direction: str) -> float:
    mf, bf = m / all_m, b / all_b
    ok = bounds.mask(mf, bf) & direction_mask(mf, bf, direction)
    return float(np.round(phi_poisson_np(mf[ok], bf[ok]), DIGITS).max()) if ok.any() else 0.0


def centred_best(cx, cy, x, y, m, b, bounds: Bounds, direction: str) -> float:
    """Greatest score of the disks around the given centres."""
    top = 0.0
    for px, py in zip(cx, cy):
        _, at = np.unique((x - px) * (x - px) + (y - py) * (y - py), return_inverse=True)
        top = max(top, _best(np.cumsum(np.bincount(at, m)), np.cumsum(np.bincount(at, b)), m.sum(), b.sum(), bounds, direction))
    return top


def sweep_best(nx, ny, x, y, m, b, bounds: Bounds, direction: str, net_only: bool) -> float:
    """Greatest score over the sweeps of all pairs of net places."""
    zero = np.zeros(len(nx))
    x, y, m, b = np.concatenate([x, nx]), np.concatenate([y, ny]), np.concatenate([m, zero]), np.concatenate([b, zero])
    top = 0.0
    for i in range(len(nx)):
        for j in range(i + 1, len(nx)):
            _, _, mc, bc = _sweep_pair(nx[i], ny[i], nx[j], ny[j], x, y, m, b, nx if net_only else None, ny if net_only else None)
            top = max(top, _best(mc, bc, m.sum(), b.sum(), bounds, direction))
    return top


def rectangle_best(nx, ny, x, y, m, b, bounds: Bounds, direction: str) -> float:
    xs, ys = np.unique(nx), np.unique(ny)
    cm, cb = cell_matrix(xs, ys, x, y, m), cell_matrix(xs, ys, x, y, b)
    found = (best_with_left(i, cm, cb, bounds, direction, cm.sum(), cb.sum()) for i in range(len(xs)))
    return max((f[0] for f in found if f), default=0.0)


def best_phi(algorithm: str, net: np.ndarray, sample: np.ndarray, bounds: Bounds, direction: str = "both") -> float:
    """Greatest score of one replicate; ``net`` has rows (x, y), ``sample`` rows (x, y, m_cnt, b_cnt). Nothing admissible: 0."""
    if not len(sample) or not sample[:, 2].sum() or not sample[:, 3].sum():
        return 0.0
    places, at = np.unique(sample[:, :2], axis=0, return_inverse=True)
    x, y, m, b = places[:, 0], places[:, 1], np.bincount(at.ravel(), sample[:, 2]), np.bincount(at.ravel(), sample[:, 3])
    if algorithm == "sample_centred_disks":
        return centred_best(x, y, x, y, m, b, bounds, direction)
    spots = np.unique(net, axis=0)
    if not len(spots):
        return 0.0
    if algorithm == "net_centred_disks":
        return centred_best(spots[:, 0], spots[:, 1], x, y, m, b, bounds, direction)
    if algorithm == "net_rectangles":
        return rectangle_best(spots[:, 0], spots[:, 1], x, y, m, b, bounds, direction)
    return sweep_best(spots[:, 0], spots[:, 1], x, y, m, b, bounds, direction, algorithm == "net_triple_disks")


def replicate_maxima(algorithm: str, net: DataFrame, sample: DataFrame, bounds: Bounds, direction: str = "both") -> DataFrame:
    """(rep, phi) of every replicate of ``net`` (rep, x, y) and ``sample`` (rep, x, y, m_cnt, b_cnt).

    One shuffle by replicate, whose rows are the two sample sizes; replicates without rows have none.
    """
    ship(net.sparkSession)
    zero = F.lit(0).cast("long")
    rows = sample.select("rep", F.lit(False).alias("is_net"), "x", "y", "m_cnt", "b_cnt").unionByName(net.select("rep", F.lit(True).alias("is_net"), "x", "y", zero.alias("m_cnt"), zero.alias("b_cnt")))

    def scan(group: pa.Table) -> pa.Table:
        is_net = np.asarray(group.column("is_net"))
        cols = np.stack([np.asarray(group.column(c)).astype(float) for c in ("x", "y", "m_cnt", "b_cnt")], axis=1)
        phi = best_phi(algorithm, cols[is_net][:, :2], cols[~is_net], bounds, direction)
        return pa.table({"rep": pa.array([group.column("rep")[0].as_py()], pa.int32()), "phi": pa.array([phi])})

    return rows.groupBy("rep").applyInArrow(scan, "rep int, phi double")
