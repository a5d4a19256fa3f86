"""Region geometry: membership columns, enclosing shapes, SQL text."""

from __future__ import annotations

import math
import random
from dataclasses import asdict, dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Region:
    """A closed disk, half-plane nx*x + ny*y >= offset (or its sweep state), or closed rectangle.

    ``after`` marks the state just after a tie of the sweep: points below the line that lie on the circle are out.
    """

    kind: str
    cx: float | None = None
    cy: float | None = None
    radius2: float | None = None
    ax: float | None = None
    ay: float | None = None
    bx: float | None = None
    by: float | None = None
    omega: float | None = None
    x_lo: float | None = None
    x_hi: float | None = None
    y_lo: float | None = None
    y_hi: float | None = None

    def member(self, x: Column | str = "x", y: Column | str = "y") -> Column:
        x = F.col(x) if isinstance(x, str) else x
        y = F.col(y) if isinstance(y, str) else y
        if self.kind == "rect":
            return in_rect(x, y, self.x_lo, self.x_hi, self.y_lo, self.y_hi)
        if self.kind == "disk":
            return in_disk(x, y, self.cx, self.cy, self.radius2)
        cr, dt = side(x, y, self.ax, self.ay, self.bx, self.by)
        return sweep_member(cr, dt, self.kind, self.omega)

    def mask(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        if self.kind == "rect":
            return (x >= self.x_lo) & (x <= self.x_hi) & (y >= self.y_lo) & (y <= self.y_hi)
        if self.kind == "disk":
            return (x - self.cx) * (x - self.cx) + (y - self.cy) * (y - self.cy) <= self.radius2
        dx, dy = self.bx - self.ax, self.by - self.ay
        cr = dx * (y - self.ay) - dy * (x - self.ax)
        dt = (x - self.ax) * (x - self.bx) + (y - self.ay) * (y - self.by)
        with np.errstate(divide="ignore", invalid="ignore"):
            w = dt / cr
        if self.kind == "half":
            return (cr < 0) | ((cr == 0) & (dt <= 0))
        below = w >= self.omega if self.kind == "closed" else w > self.omega
        return ((cr > 0) & (w <= self.omega)) | ((cr < 0) & below) | ((cr == 0) & (dt <= 0))

    def values(self) -> dict:
        return asdict(self)


def side(x: Column, y: Column, ax, ay, bx, by) -> tuple[Column, Column]:
    """(cr, dt) of a point for the directed pair a, b: side of the line, sign of the diameter disk."""
    ax, ay, bx, by = (v if isinstance(v, Column) else F.lit(float(v)) for v in (ax, ay, bx, by))
    cr = (bx - ax) * (y - ay) - (by - ay) * (x - ax)
    return cr, (x - ax) * (x - bx) + (y - ay) * (y - by)


def order_value(cr: Column, dt: Column) -> Column:
    """Sweep order of a point; null on the line. The added zero turns -0.0 into 0.0."""
    return dt / F.nullif(cr, F.lit(0.0)) + F.lit(0.0)


def sweep_member(cr: Column, dt: Column, kind: str, omega: float | None) -> Column:
    on_line = (cr == 0) & (dt <= 0)
    if kind == "half":
        return (cr < 0) | on_line
    w = order_value(cr, dt)
    below = w >= omega if kind == "closed" else w > omega
    return F.coalesce(((cr > 0) & (w <= omega)) | ((cr < 0) & below), F.lit(False)) | on_line


def in_disk(x: Column, y: Column, cx: float, cy: float, radius2: float) -> Column:
    """Membership of a closed disk; the plain comparisons of its box go down to the Parquet scan."""
    r = math.sqrt(radius2) * (1 + 1e-9) + 1e-300
    box = x.between(cx - r, cx + r) & y.between(cy - r, cy + r)
    return box & ((x - cx) * (x - cx) + (y - cy) * (y - cy) <= radius2)


def in_rect(x: Column, y: Column, x_lo: float, x_hi: float, y_lo: float, y_hi: float) -> Column:
    return x.between(x_lo, x_hi) & y.between(y_lo, y_hi)


def in_halfplane(x: Column, y: Column, nx: float, ny: float, offset: float) -> Column:
    return x * nx + y * ny >= offset


def sweep_circle(ax: float, ay: float, bx: float, by: float, omega: float) -> tuple[float, float, float]:
    """Centre and squared radius of the circle through a and b with order value ``omega``."""
    dx, dy = bx - ax, by - ay
    return (ax + bx) / 2 - dy * omega / 2, (ay + by) / 2 + dx * omega / 2, (dx * dx + dy * dy) / 4 * (1 + omega * omega)


def enclosing_rectangle(x: np.ndarray, y: np.ndarray) -> Region:
    return Region("rect", x_lo=float(x.min()), x_hi=float(x.max()), y_lo=float(y.min()), y_hi=float(y.max()))


def enclosing_disk(x: np.ndarray, y: np.ndarray, seed: int = 0) -> Region:
    """Smallest enclosing disk by randomised insertion; at most three points fix it."""
    pts = list(dict.fromkeys(zip(map(float, x), map(float, y))))
    random.Random(seed).shuffle(pts)

    def two(a, b):
        c = ((a[0] + b[0]) / 2, (a[1] + b[1]) / 2)
        return (*c, max((p[0] - c[0]) ** 2 + (p[1] - c[1]) ** 2 for p in (a, b)))

    def three(a, b, c):
        d = 2 * ((b[0] - a[0]) * (c[1] - a[1]) - (b[1] - a[1]) * (c[0] - a[0]))
        if d == 0:
            return max((two(*p) for p in ((a, b), (a, c), (b, c))), key=lambda o: o[2])
        s, t = (b[0] - a[0]) ** 2 + (b[1] - a[1]) ** 2, (c[0] - a[0]) ** 2 + (c[1] - a[1]) ** 2
        ux, uy = ((c[1] - a[1]) * s - (b[1] - a[1]) * t) / d, ((b[0] - a[0]) * t - (c[0] - a[0]) * s) / d
        o = (a[0] + ux, a[1] + uy)
        return (*o, max((p[0] - o[0]) ** 2 + (p[1] - o[1]) ** 2 for p in (a, b, c)))

    def outside(o, p):
        return o is None or (p[0] - o[0]) ** 2 + (p[1] - o[1]) ** 2 > o[2] * (1 + 1e-12)

    disk = None
    for i, p in enumerate(pts):
        if outside(disk, p):
            disk = (*p, 0.0)
            for j, q in enumerate(pts[:i]):
                if outside(disk, q):
                    disk = two(p, q)
                    for r in pts[:j]:
                        if outside(disk, r):
                            disk = three(p, q, r)
    disk = disk or (0.0, 0.0, 0.0)
    reach = max(((a - disk[0]) ** 2 + (b - disk[1]) ** 2 for a, b in pts), default=0.0)
    return Region("disk", disk[0], disk[1], max(disk[2], reach))


def boundary_column(region: Region, margin: float) -> Column:
    """Points whose distance from the boundary is at most ``margin`` (disks and rectangles)."""
    x, y = F.col("x"), F.col("y")
    if region.kind == "rect":
        wide = in_rect(x, y, region.x_lo - margin, region.x_hi + margin, region.y_lo - margin, region.y_hi + margin)
        inner = (x > region.x_lo + margin) & (x < region.x_hi - margin) & (y > region.y_lo + margin) & (y < region.y_hi - margin)
        return wide & ~inner
    r = math.sqrt(region.radius2)
    d = F.sqrt((x - region.cx) * (x - region.cx) + (y - region.cy) * (y - region.cy))
    return F.abs(d - r) <= margin
