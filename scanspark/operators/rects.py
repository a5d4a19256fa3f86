"""Rectangle scans: slots of net coordinates, cells, strips of prefix sums, and their linearised approximation.

Net coordinates v_1 < ... < v_n cut an axis into slots 0..2n: odd slots are the coordinates themselves, even
slots the gaps, so ties with the coordinates are exact. A rectangle is a pair of slot intervals that begin and end
at odd slots; its counts are differences of prefix sums.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scanspark.cluster import ship
from scanspark.functions.score import Bounds, direction_mask, phi_poisson, phi_poisson_np
from scanspark.operators.common import DIGITS, best, only_default, scored
from scanspark.operators.prune import SEARCH_FROM, SLACK, Ceiling

KEEP = ["x_lo", "x_hi", "y_lo", "y_hi"]


def axes(net: DataFrame) -> DataFrame:
    """Distinct sorted net coordinates per replicate: rep, xs, ys."""
    return net.groupBy("rep").agg(F.array_sort(F.collect_set("x")).alias("xs"), F.array_sort(F.collect_set("y")).alias("ys"))


def slots(net: DataFrame, sample: DataFrame) -> DataFrame:
    """Sample points with their slots: rep, sx, sy, m_cnt, b_cnt, summed by cell (sparse, at most s rows)."""
    rows = sample.join(F.broadcast(axes(net)), "rep")
    slot = lambda vs, v: (2 * F.size(F.filter(vs, lambda e: e < F.col(v))) + F.array_contains(vs, F.col(v)).cast("int"))
    cells = rows.select("rep", slot("xs", "x").alias("sx"), slot("ys", "y").alias("sy"), "m_cnt", "b_cnt")
    return cells.groupBy("rep", "sx", "sy").agg(F.sum("m_cnt").alias("m_cnt"), F.sum("b_cnt").alias("b_cnt"))


def rectangle_states(net: DataFrame, sample: DataFrame) -> DataFrame:
    """Every rectangle of net coordinates with its counts: rep, i <= j (x), k <= l (y), bounds, m_cnt, b_cnt."""
    ax = axes(net)
    xs = ax.select("rep", F.posexplode("xs").alias("p", "v"))
    ys = ax.select("rep", F.posexplode("ys").alias("p", "v"))
    a = xs.select("rep", F.col("p").alias("i"), F.col("v").alias("x_lo"))
    b = xs.select("rep", F.col("p").alias("j"), F.col("v").alias("x_hi"))
    columns = a.join(b, "rep").where("i <= j")
    cells = slots(net, sample)
    strips = columns.join(F.broadcast(cells), "rep").where("sx between 2 * i + 1 and 2 * j + 1")
    strips = strips.groupBy("rep", "i", "j", "x_lo", "x_hi", "sy").agg(F.sum("m_cnt").alias("m"), F.sum("b_cnt").alias("b"))
    # A row for each y coordinate, so that every boundary has its prefix.
    marks = columns.join(F.broadcast(ys), "rep").select("rep", "i", "j", "x_lo", "x_hi", (2 * F.col("p") + 1).alias("sy"), F.lit(0).cast("long").alias("m"), F.lit(0).cast("long").alias("b"), F.col("p").alias("k"), F.col("v").alias("y"))
    both = strips.select("*", F.lit(None).cast("int").alias("k"), F.lit(None).cast("double").alias("y")).unionByName(marks)
    both = both.groupBy("rep", "i", "j", "x_lo", "x_hi", "sy").agg(F.sum("m").alias("m"), F.sum("b").alias("b"), F.max("k").alias("k"), F.max("y").alias("y"))
    w = Window.partitionBy("rep", "i", "j").orderBy("sy").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    prefix = both.select("rep", "i", "j", "x_lo", "x_hi", "k", "y", F.sum("m").over(w).alias("pm"), F.sum("b").over(w).alias("pb"), "m", "b").where("k is not null")
    low = prefix.select("rep", "i", "j", F.col("k"), F.col("y").alias("y_lo"), (F.col("pm") - F.col("m")).alias("lm"), (F.col("pb") - F.col("b")).alias("lb"))
    high = prefix.select("rep", "i", "j", "x_lo", "x_hi", F.col("k").alias("l"), F.col("y").alias("y_hi"), "pm", "pb")
    return high.join(low, ["rep", "i", "j"]).where("k <= l").select("rep", "i", "j", "k", "l", *KEEP, (F.col("pm") - F.col("lm")).alias("m_cnt"), (F.col("pb") - F.col("lb")).alias("b_cnt"))


def cell_matrix(xs: np.ndarray, ys: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Weights by slot pair."""
    slot = lambda v, c: np.searchsorted(v, c) + np.searchsorted(v, c, side="right")
    out = np.zeros((2 * len(xs) + 1, 2 * len(ys) + 1))
    np.add.at(out, (slot(xs, x), slot(ys, y)), w)
    return out


def best_with_left(i: int, cells_m: np.ndarray, cells_b: np.ndarray, bounds: Bounds, direction: str, all_m: float, all_b: float) -> tuple | None:
    """Best rectangle whose left side is coordinate ``i``: (phi, j, k, l, m, b)."""
    nx, ny = cells_m.shape[0] // 2, cells_m.shape[1] // 2
    pad = lambda c: np.concatenate([np.zeros((1, c.shape[1])), np.cumsum(c, axis=0)])
    pm, pb = pad(cells_m), pad(cells_b)
    top = None
    upper = np.triu(np.ones((ny, ny), bool))
    for j in range(i, nx):
        sm, sb = pm[2 * j + 2] - pm[2 * i + 1], pb[2 * j + 2] - pb[2 * i + 1]
        if sm.sum() / all_m < bounds.beta_m or sb.sum() / all_b < bounds.beta:
            continue
        cm, cb = np.concatenate([[0], np.cumsum(sm)]), np.concatenate([[0], np.cumsum(sb)])
        m = (cm[2::2][None, :] - cm[1:-1:2][:, None]) / all_m  # rows: low side k, columns: high side l
        b = (cb[2::2][None, :] - cb[1:-1:2][:, None]) / all_b
        ok = np.flatnonzero((upper & bounds.mask(m, b) & direction_mask(m, b, direction)).ravel())
        if not len(ok):
            continue
        phi = phi_poisson_np(m.ravel()[ok], b.ravel()[ok])
        rounded = np.round(phi, DIGITS)
        at = int(np.argmax(rounded))
        if top is None or rounded[at] > top[0]:
            k, l = divmod(int(ok[at]), ny)
            top = (float(rounded[at]), j, k, l, round(m[k, l] * all_m), round(b[k, l] * all_b))
    return top


class Search:
    """The best rectangle by bounds, for axes so long that not every rectangle can be counted.

    A node is a row of eight numbers: the ranges of i, j, k and l. Its rectangles lie between its innermost and its outermost one, so their
    counts do, and nodes whose greatest possible score is below one already counted are left out. All others are halved down to single
    rectangles, so every rectangle that ties with the best is counted and the least (i, j, k, l) of them is returned.
    """

    STEP = 1 << 16

    def __init__(self, cells_m: np.ndarray, cells_b: np.ndarray, bounds: Bounds, direction: str):
        self.sides = np.array([cells_m.shape[0] // 2, cells_m.shape[1] // 2])
        pad = lambda c: np.pad(c.astype(np.int64).cumsum(0).cumsum(1), ((1, 0), (1, 0)))
        self.sums, self.bounds, self.direction = (pad(cells_m), pad(cells_b)), bounds, direction
        self.all_m, self.all_b = (int(p[-1, -1]) for p in self.sums)
        self.ceiling = Ceiling(bounds, self.all_m, self.all_b, bool((cells_b >= cells_m).all()))

    def counts(self, i, j, k, l) -> list[np.ndarray]:  # noqa: E741
        x0, x1, y0, y1 = 2 * i + 1, 2 * j + 2, 2 * k + 1, 2 * l + 2
        some = (i <= j) & (k <= l)
        x1, y1 = np.maximum(x0, x1), np.maximum(y0, y1)
        return [np.where(some, p[x1, y1] - p[x0, y1] - p[x1, y0] + p[x0, y0], 0) for p in self.sums]

    def scores(self, m: np.ndarray, b: np.ndarray) -> np.ndarray:
        mf, bf = m / self.all_m, b / self.all_b
        return np.where(self.bounds.mask(mf, bf) & direction_mask(mf, bf, self.direction), phi_poisson_np(mf, bf), -np.inf)

    def root(self) -> np.ndarray:
        return np.array([[0, self.sides[0] - 1] * 2 + [0, self.sides[1] - 1] * 2])

    def judge(self, nodes: np.ndarray, least: float) -> tuple[np.ndarray, float]:
        """The nodes that may hold the best, most promising last, and the best score known by now."""
        nodes = nodes.copy()
        for lo, hi in ((0, 2), (4, 6)):  # no left side beyond the right one
            nodes[:, hi], nodes[:, lo + 1] = np.maximum(nodes[:, hi], nodes[:, lo]), np.minimum(nodes[:, lo + 1], nodes[:, hi + 1])
        nodes = nodes[(nodes[:, 0::2] <= nodes[:, 1::2]).all(axis=1)]
        i0, i1, j0, j1, k0, k1, l0, l1 = nodes.T
        inner, outer = self.counts(i1, j0, k1, l0), self.counts(i0, j1, k0, l1)
        for m, b in (inner, outer):
            least = max(least, float(self.scores(m, b).max(initial=-np.inf)))
        top = self.ceiling(inner[0], outer[0], inner[1], outer[1])
        order = np.argsort(top, kind="stable")
        return nodes[order[np.searchsorted(top[order], least - SLACK) :]], least

    def halve(self, nodes: np.ndarray) -> np.ndarray:
        wide = (nodes[:, 1::2] - nodes[:, 0::2]) / self.sides[[0, 0, 1, 1]]
        d, at = 2 * wide.argmax(axis=1), np.arange(len(nodes))
        middle = (nodes[at, d] + nodes[at, d + 1]) // 2
        low, high = nodes.copy(), nodes.copy()
        low[at, d + 1], high[at, d] = middle, middle + 1
        return np.concatenate([low, high])

    def open(self, size: int) -> tuple[np.ndarray, float]:
        """At least ``size`` nodes that hold every best rectangle, where there are so many, and a score that is reached."""
        nodes, least = self.judge(self.root(), -np.inf)
        while 0 < len(nodes) < size and (nodes[:, 1::2] > nodes[:, 0::2]).any():
            single = (nodes[:, 1::2] == nodes[:, 0::2]).all(axis=1)
            nodes, least = self.judge(np.concatenate([nodes[single], self.halve(nodes[~single])]), least)
        return nodes, least

    def best(self, nodes: np.ndarray, least: float = -np.inf) -> tuple | None:
        """(rounded phi, i, j, k, l, m, b) of the best rectangle of the nodes, if one reaches ``least``."""
        top, stack = None, [nodes[at : at + self.STEP] for at in range(0, len(nodes), self.STEP)]
        while stack:
            nodes, least = self.judge(stack.pop(), least)
            single = (nodes[:, 1::2] == nodes[:, 0::2]).all(axis=1)
            ends = nodes[single][:, 0::2]
            if len(ends):
                m, b = self.counts(*ends.T)
                rounded = np.round(self.scores(m, b), DIGITS)
                first = np.lexsort((*ends.T[::-1], -rounded))[0]
                if np.isfinite(rounded[first]):
                    got = (float(rounded[first]), *map(int, ends[first]), int(m[first]), int(b[first]))
                    top = got if top is None else min(top, got, key=lambda g: (-g[0], *g[1:5]))
            rest = self.halve(nodes[~single])
            stack += [rest[at : at + self.STEP] for at in range(0, len(rest), self.STEP)]
        return top


RESULT = "rep int, i int, j int, k int, l int, x_lo double, x_hi double, y_lo double, y_hi double, m_cnt long, b_cnt long, m_frac double, b_frac double, phi double"


def _arrow_rectangles(net: DataFrame, sample: DataFrame, bounds: Bounds, direction: str) -> DataFrame:
    """Left sides are dealt to tasks, or, where there are too many rectangles to count each, the nodes of a search; cells go with the closure."""
    spark = net.sparkSession
    ship(spark)
    held = {r["rep"]: (np.array(r["xs"]), np.array(r["ys"])) for r in axes(net).collect()}
    rows: dict[int, list] = {}
    for rep, x, y, m, b in sample.select("rep", "x", "y", "m_cnt", "b_cnt").collect():
        rows.setdefault(rep, []).append((x, y, m, b))
    cells = {}
    for rep, (xs, ys) in held.items():
        x, y, m, b = (np.array(c, float) for c in zip(*rows[rep]))
        cells[rep] = (xs, ys, cell_matrix(xs, ys, x, y, m), cell_matrix(xs, ys, x, y, b))
    lefts, nodes = [], {}
    tasks = spark.sparkContext.defaultParallelism
    for rep, (xs, ys, cm, cb) in cells.items():
        if (len(xs) * len(ys)) ** 2 / 4 > SEARCH_FROM:
            found, least = Search(cm, cb, bounds, direction).open(64 * tasks)
            nodes[rep] = ([found[t::tasks] for t in range(tasks)], least)
            lefts += [(rep, t) for t in range(tasks)]
        else:
            lefts += [(rep, i) for i in range(len(xs))]
    shared = spark.sparkContext.broadcast((cells, nodes))
    names = [f.split()[0] for f in RESULT.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells, nodes = shared.value
        for batch in batches:
            out = {n: [] for n in names}
            for rep, i in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                xs, ys, cm, cb = cells[rep]
                if rep in nodes:
                    parts, least = nodes[rep]
                    got = Search(cm, cb, bounds, direction).best(parts[i], least)
                    i, got = (got[1], (got[0], *got[2:])) if got else (i, None)
                else:
                    got = best_with_left(i, cm, cb, bounds, direction, cm.sum(), cb.sum())
                if got:
                    _, j, k, l, m, b = got
                    mf, bf = m / cm.sum(), b / cb.sum()
                    for n, v in zip(names, (rep, i, j, k, l, xs[i], xs[j], ys[k], ys[l], m, b, mf, bf, float(phi_poisson_np(mf, bf)))):
                        out[n].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[n], pa.int32() if n in ("rep", "i", "j", "k", "l") else pa.int64() if n.endswith("cnt") else pa.float64()) for n in names], names=names)

    return spark.createDataFrame(lefts, "rep int, i int").repartition(tasks).mapInArrow(run, RESULT)


def net_rectangles(net: DataFrame, sample: DataFrame, bounds: Bounds, score=phi_poisson, direction: str = "both", engine: str = "auto") -> DataFrame:
    """Best closed rectangle with sides at net coordinates, per replicate."""
    if engine == "auto":
        engine = "arrow" if net.count() > 24 and score is phi_poisson else "sql"
    only_default(engine, score)
    rows = _arrow_rectangles(net, sample, bounds, direction) if engine == "arrow" else scored(rectangle_states(net, sample), sample, bounds, score, direction)
    return best(rows, ["i", "j", "k", "l"], ["i", "j", "k", "l", *KEEP])


# --- linearised score -------------------------------------------------------------------------------


def tangents(k: int, bounds: Bounds) -> list[tuple[float, float, float]]:
    """k planes (alpha, gamma, c) that touch the convex score from below at spread (m, b) points."""
    out = []
    for t in range(k):
        angle = (t + 0.5) / k
        b = bounds.beta + (0.5 - bounds.beta) * ((t * 0.6180339887498949) % 1.0)
        m = min(max(b + (0.98 - b) * angle if t % 2 == 0 else b * (1 - angle), 0.01), 0.99)
        ga = np.log(m / b) - np.log((1 - m) / (1 - b))
        gb = (b - m) / ((1 - b) * b)
        out.append((float(ga), float(gb), float(phi_poisson_np(m, b) - ga * m - gb * b)))
    return out


def greatest_sum(weight: np.ndarray) -> tuple[float, int, int, int, int]:
    """(sum, i, j, k, l) of the rectangle of greatest sum over a slot matrix, of equal ones the least i, j, l, k.

    Every pair of sides of the shorter axis makes a row of sums along the longer one, whose best run is found in one pass.
    """
    turned = weight.shape[0] < weight.shape[1]
    rows = np.ascontiguousarray(weight if turned else weight.T)  # the shorter axis first
    pref = np.concatenate([np.zeros((1, rows.shape[1])), np.cumsum(rows, axis=0)])
    n, top, near = rows.shape[0] // 2, None, 1e-12
    for lo in range(n):
        for hi in range(lo, n):
            run_sums = np.concatenate([[0.0], np.cumsum(pref[2 * hi + 2] - pref[2 * lo + 1])])
            lows = run_sums[1:-1:2]
            gain = run_sums[2::2] - np.minimum.accumulate(lows)  # less the least sum before each first side
            most = gain.max()
            if top is not None and most < -top[0] - near:
                continue
            end = int(np.argmax(gain >= most - near))
            begin = int(np.argmax(lows[: end + 1] <= lows[: end + 1].min() + near))
            i, j, k, l = (lo, hi, begin, end) if turned else (begin, end, lo, hi)  # noqa: E741
            got = (-round(float(most), 12), i, j, l, k)
            top = got if top is None else min(top, got)
    most, i, j, l, k = top  # noqa: E741
    return -most, i, j, k, l


def linearised_rectangles(net: DataFrame, sample: DataFrame, bounds: Bounds, k: int = 16) -> DataFrame:
    """Rectangles of greatest linear score for each tangent plane, rescored by the true score.

    For a plane, the best run across a pair of sides is a maximum-sum run, found in one pass. The true score of each
    plane's optimum is a lower bound of the maximum that rises with k. The size bounds cannot be kept inside the
    linear search: optima outside them are left out afterwards and counted in ``outside``.
    """
    spark = net.sparkSession
    ship(spark)
    held = {r["rep"]: (np.array(r["xs"]), np.array(r["ys"])) for r in axes(net).collect()}
    rows: dict[int, list] = {}
    for rep, x, y, m, b in sample.select("rep", "x", "y", "m_cnt", "b_cnt").collect():
        rows.setdefault(rep, []).append((x, y, m, b))
    cells = {}
    for rep, (xs, ys) in held.items():
        x, y, m, b = (np.array(c, float) for c in zip(*rows[rep]))
        cells[rep] = (xs, ys, cell_matrix(xs, ys, x, y, m), cell_matrix(xs, ys, x, y, b))
    shared = spark.sparkContext.broadcast(cells)
    planes = tangents(k, bounds)
    names = [f.split()[0] for f in RESULT.split(", ")] + ["inside"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = {n: [] for n in names}
            for rep, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                xs, ys, cm, cb = shared.value[rep]
                alpha, gamma, _ = planes[t]
                weight = alpha * cm / cm.sum() + gamma * cb / cb.sum()
                _, i, j, kk, l = greatest_sum(weight)
                box = np.s_[2 * i + 1 : 2 * j + 2, 2 * kk + 1 : 2 * l + 2]
                m, b = cm[box].sum(), cb[box].sum()
                mf, bf = m / cm.sum(), b / cb.sum()
                inside = bool(bounds.mask(np.float64(mf), np.float64(bf)))
                for n, v in zip(names, (rep, i, j, kk, l, xs[i], xs[j], ys[kk], ys[l], int(m), int(b), mf, bf, float(phi_poisson_np(mf, bf)), inside)):
                    out[n].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[n], pa.bool_() if n == "inside" else pa.int32() if n in ("rep", "i", "j", "k", "l") else pa.int64() if n.endswith("cnt") else pa.float64()) for n in names], names=names)

    todo = spark.createDataFrame([(rep, t) for rep in cells for t in range(k)], "rep int, t int")
    found = todo.repartition(min(k, spark.sparkContext.defaultParallelism)).mapInArrow(run, RESULT + ", inside boolean")
    outside = found.groupBy("rep").agg(F.count(F.when(~F.col("inside"), 1)).alias("outside"))
    return best(found.where("inside"), ["i", "j", "k", "l"], ["i", "j", "k", "l", *KEEP]).join(outside, "rep")
