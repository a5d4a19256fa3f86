"""Grid baselines: one distributed count per cell, then exhaustive or branch-and-bound search over the g x g cells."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.functions.score import Bounds, phi_poisson_np
from scanspark.operators.common import DIGITS
from scanspark.operators.rects import best_with_left, cell_matrix


def grid_cells(points: DataFrame, g: int, box: tuple[float, float, float, float]) -> DataFrame:
    """gx, gy, m, b by cell of the box (x0, x1, y0, y1); points on the far side belong to the last cell."""
    x0, x1, y0, y1 = box
    cell = lambda c, lo, hi: F.least(F.greatest(F.floor((F.col(c) - lo) / (hi - lo) * g), F.lit(0)), F.lit(g - 1)).cast("int")
    return points.select(cell("x", x0, x1).alias("gx"), cell("y", y0, y1).alias("gy"), "m", "b").groupBy("gx", "gy").agg(F.sum("m").alias("m"), F.sum("b").alias("b"))


def bounding_box(points: DataFrame) -> tuple[float, float, float, float]:
    r = points.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    return tuple(map(float, r))


@dataclass
class GridResult:
    """Best cell range [gx_lo, gx_hi] x [gy_lo, gy_hi] and what the search cost."""

    phi: float
    gx_lo: int = -1
    gx_hi: int = -1
    gy_lo: int = -1
    gy_hi: int = -1
    m: float = 0.0
    b: float = 0.0
    expanded: int = 0
    pruned: int = 0


def _matrices(cells: DataFrame, g: int) -> tuple[np.ndarray, np.ndarray]:
    """At most g*g records come to the driver."""
    m, b = np.zeros((g, g)), np.zeros((g, g))
    for r in cells.collect():
        m[r["gx"], r["gy"]], b[r["gx"], r["gy"]] = r["m"], r["b"]
    return m, b


def _spread(cells: np.ndarray) -> np.ndarray:
    """Cells as the odd slots of a slot matrix."""
    g, h = cells.shape
    out = np.zeros((2 * g + 1, 2 * h + 1))
    out[1::2, 1::2] = cells
    return out


def exhaustive(m: np.ndarray, b: np.ndarray, bounds: Bounds) -> GridResult:
    """All O(g^4) cell ranges."""
    sm, sb = _spread(m), _spread(b)
    top = GridResult(0.0)
    for i in range(len(m)):
        got = best_with_left(i, sm, sb, bounds, "both", m.sum(), b.sum())
        if got and got[0] > top.phi:
            phi, j, k, l, mm, bb = got
            top = GridResult(phi, i, j, k, l, mm, bb)
    return top


def branch_and_bound(m: np.ndarray, b: np.ndarray, bounds: Bounds) -> GridResult:
    """The same maximum by best-first search over sets of cell ranges.

    A node holds ranges of the four sides. Its counts lie between those of its innermost and outermost
    range, and the score is convex, so its greatest value over that box, cut to the bounds, is at a corner.
    """
    g, h = m.shape
    pm, pb = np.zeros((g + 1, h + 1)), np.zeros((g + 1, h + 1))
    pm[1:, 1:], pb[1:, 1:] = m.cumsum(0).cumsum(1), b.cumsum(0).cumsum(1)
    all_m, all_b = m.sum(), b.sum()

    def share(p, total, x0, x1, y0, y1):
        if x1 < x0 or y1 < y0:
            return 0.0
        return (p[x1 + 1, y1 + 1] - p[x0, y1 + 1] - p[x1 + 1, y0] + p[x0, y0]) / total

    def bound(node) -> float:
        (a0, a1), (c0, c1), (d0, d1), (e0, e1) = node
        lo_m, hi_m = share(pm, all_m, a1, c0, d1, e0), share(pm, all_m, a0, c1, d0, e1)
        lo_b, hi_b = share(pb, all_b, a1, c0, d1, e0), share(pb, all_b, a0, c1, d0, e1)
        lo_m, hi_m = max(lo_m, bounds.beta_m), min(hi_m, 1 - bounds.beta_m)
        lo_b, hi_b = max(lo_b, bounds.beta), min(hi_b, 1 - bounds.beta)
        if lo_m > hi_m + 1e-12 or lo_b > hi_b + 1e-12:
            return -1.0
        return float(phi_poisson_np(np.array([lo_m, lo_m, hi_m, hi_m]), np.array([lo_b, hi_b, lo_b, hi_b])).max())

    root = ((0, g - 1), (0, g - 1), (0, h - 1), (0, h - 1))
    top = GridResult(0.0)
    queue = [(-bound(root), root)]
    while queue:
        neg, node = heapq.heappop(queue)
        if -neg < top.phi + 10.0 ** -(DIGITS + 1):
            top.pruned += 1 + len(queue)
            break
        top.expanded += 1
        widths = [hi - lo for lo, hi in node]
        d = int(np.argmax(widths))
        if widths[d] == 0:
            (a, _), (c, _), (e, _), (f, _) = node
            mf, bf = share(pm, all_m, a, c, e, f), share(pb, all_b, a, c, e, f)
            phi = round(float(phi_poisson_np(mf, bf)), DIGITS)
            if phi > top.phi and bool(bounds.mask(np.float64(mf), np.float64(bf))):
                top = GridResult(phi, a, c, e, f, mf * all_m, bf * all_b, top.expanded, top.pruned)
            continue
        lo, hi = node[d]
        mid = (lo + hi) // 2
        for part in ((lo, mid), (mid + 1, hi)):
            child = (*node[:d], part, *node[d + 1 :])
            if child[0][0] > child[1][1] or child[2][0] > child[3][1]:
                continue
            value = bound(child)
            if value > top.phi:
                heapq.heappush(queue, (-value, child))
            else:
                top.pruned += 1
    return top


def grid_rectangles(points: DataFrame, g: int, bounds: Bounds, box: tuple | None = None, search: str = "bnb") -> tuple[GridResult, tuple]:
    """Best rectangular union of cells of a g x g grid over the points, and the grid's box."""
    box = box or bounding_box(points)
    m, b = _matrices(grid_cells(points, g, box), g)
    return (branch_and_bound if search == "bnb" else exhaustive)(m, b, bounds), box


def cell_region(result: GridResult, g: int, box: tuple):
    """The found cell range as a rectangle of the plane."""
    from scanspark.functions.regions import Region

    x0, x1, y0, y1 = box
    at = lambda lo, hi, k: lo + (hi - lo) * k / g
    return Region("rect", x_lo=at(x0, x1, result.gx_lo), x_hi=at(x0, x1, result.gx_hi + 1), y_lo=at(y0, y1, result.gy_lo), y_hi=at(y0, y1, result.gy_hi + 1))


def net_partition(net: list[tuple], sample: list[tuple], bounds: Bounds) -> GridResult:
    """Branch and bound over the data-adaptive partition by the net's coordinates (slots instead of equal cells)."""
    xs, ys = np.unique([r[2] for r in net]), np.unique([r[3] for r in net])
    x, y, m, b = (np.array([r[i] for r in sample], float) for i in (2, 3, 4, 5))
    return branch_and_bound(cell_matrix(xs, ys, x, y, m), cell_matrix(xs, ys, x, y, b), bounds)
