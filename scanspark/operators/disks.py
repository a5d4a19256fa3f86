"""Disk scans: pair sweep and net triples over all combinatorial disks, and disks centred at points.

Two engines. ``sql``: order values in generated code, one exchange by pair, prefix sums in a window.
``arrow``: pairs are dealt to tasks, the sample is in the closure, and NumPy sorts and sums each pair without
a shuffle. Both give the same counts and the same best state.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scanspark.cluster import ship
from scanspark.functions import regions
from scanspark.functions.score import Bounds, direction_mask, phi_poisson, phi_poisson_np
from scanspark.operators.circles import Circles
from scanspark.operators.common import DIGITS, best, only_default, scored
from scanspark.operators.prune import SEARCH_FROM

KINDS = ("half", "closed", "after")
LOWEST = -1.0e308
#: Rows of pairs times samples above which the Arrow engine is taken: the shuffle of the other would hold them all.
ARROW_FROM = 5e7


def _numbered(net: DataFrame) -> DataFrame:
    """Net points with a number in pid order inside each replicate; coincident points keep the least pid."""
    w = Window.partitionBy("rep").orderBy("pid")
    places = net.groupBy("rep", "x", "y").agg(F.min("pid").alias("pid"))
    return places.withColumn("k", F.row_number().over(w).cast("int"))


def pairs(net: DataFrame) -> DataFrame:
    """Unordered pairs of distinct net places: rep, i, j, ax, ay, bx, by."""
    p = _numbered(net)
    a = p.select("rep", F.col("k").alias("i"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    b = p.select("rep", F.col("k").alias("j"), F.col("x").alias("bx"), F.col("y").alias("by"))
    return a.join(b, "rep").where("i < j")


def sweep_states(net: DataFrame, sample: DataFrame, net_only: bool = False) -> DataFrame:
    """All states of the sweep of every pair with their counts.

    rep, i, j, ax..by, omega, kind (0 half-plane, 1 closed, 2 just after), m_cnt, b_cnt. ``net_only`` keeps
    the order values of net points, counts still being over the whole sample.
    """
    zero = net.select("rep", "x", "y", F.lit(0).cast("long").alias("m_cnt"), F.lit(0).cast("long").alias("b_cnt"), F.lit(1).alias("is_net"))
    rows = sample.select("rep", "x", "y", "m_cnt", "b_cnt", F.lit(0).alias("is_net")).unionByName(zero)
    crossed = pairs(net).join(F.broadcast(rows), "rep")
    cr, dt = regions.side(F.col("x"), F.col("y"), F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    ordered = crossed.withColumn("cr", cr).withColumn("dt", dt).withColumn("omega", regions.order_value(F.col("cr"), F.col("dt")))
    ids = ["rep", "i", "j", "ax", "ay", "bx", "by"]
    part = lambda cond, c: F.sum(F.when(cond, F.col(c)).otherwise(0))
    up, down, line = F.col("cr") > 0, F.col("cr") < 0, (F.col("cr") == 0) & (F.col("dt") <= 0)
    ties = ordered.groupBy(*ids, "omega").agg(
        part(up, "m_cnt").alias("um"), part(up, "b_cnt").alias("ub"), part(down, "m_cnt").alias("dm"), part(down, "b_cnt").alias("db"),
        part(line, "m_cnt").alias("lm"), part(line, "b_cnt").alias("lb"), F.max("is_net").alias("is_net"),
    )
    whole = Window.partitionBy("rep", "i", "j")
    prefix = whole.orderBy(F.asc_nulls_first("omega")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cols = []
    for c in "mb":
        inside = F.sum(f"l{c}").over(whole) + F.sum(f"u{c}").over(prefix) + F.sum(f"d{c}").over(whole) - F.sum(f"d{c}").over(prefix)
        cols.append(inside.alias(f"after_{c}"))
    swept = ties.select(*ids, "omega", "is_net", "dm", "db", *cols)
    if net_only:
        swept = swept.where("is_net = 1")
    state = lambda kind, m, b: F.struct(F.lit(kind).alias("kind"), m.cast("long").alias("m_cnt"), b.cast("long").alias("b_cnt"))
    m, b = F.col("after_m"), F.col("after_b")
    states = F.when(F.col("omega").isNull(), F.array(state(0, m, b))).otherwise(F.array(state(1, m + F.col("dm"), b + F.col("db")), state(2, m, b)))
    return swept.select(*ids, F.coalesce("omega", F.lit(LOWEST)).alias("omega"), F.inline(states))


def _sweep_pair(px, py, qx, qy, x, y, m, b, net_x, net_y) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """omega, kind, m_cnt, b_cnt of all states of one pair."""
    dx, dy = qx - px, qy - py
    cr = dx * (y - py) - dy * (x - px)
    dt = (x - px) * (x - qx) + (y - py) * (y - qy)
    on = (cr == 0) & (dt <= 0)
    off = cr != 0
    w = dt[off] / cr[off] + 0.0
    up = cr[off] > 0
    mo, bo = m[off], b[off]
    values, at = np.unique(w, return_inverse=True)
    size = len(values)
    add = lambda mask, c: np.bincount(at[mask], c[mask], size).astype(np.int64)
    um, ub, dm, db = add(up, mo), add(up, bo), add(~up, mo), add(~up, bo)
    m0, b0 = int(m[on].sum() + dm.sum()), int(b[on].sum() + db.sum())
    after_m, after_b = m0 + np.cumsum(um) - np.cumsum(dm), b0 + np.cumsum(ub) - np.cumsum(db)
    if net_x is not None:
        ncr = dx * (net_y - py) - dy * (net_x - px)
        ndt = (net_x - px) * (net_x - qx) + (net_y - py) * (net_y - qy)
        nw = np.unique(ndt[ncr != 0] / ncr[ncr != 0] + 0.0)
        keep = np.searchsorted(values, nw)
        values, after_m, after_b, dm, db = nw, after_m[keep], after_b[keep], dm[keep], db[keep]
        size = len(values)
    omega = np.concatenate([[LOWEST], values, values])
    kind = np.concatenate([[0], np.full(size, 1), np.full(size, 2)])
    return omega, kind, np.concatenate([[m0], after_m + dm, after_m]), np.concatenate([[b0], after_b + db, after_b])


def _pick(phi: np.ndarray, omega: np.ndarray, kind: np.ndarray) -> int:
    rounded = np.round(phi, DIGITS)
    top = np.flatnonzero(rounded == rounded.max())
    return int(top[np.lexsort((kind[top], omega[top]))[0]])


SWEEP = "rep int, i int, j int, ax double, ay double, bx double, by double, omega double, kind int, m_cnt long, b_cnt long, m_frac double, b_frac double, phi double"


def _arrow_sweep(net: DataFrame, sample: DataFrame, bounds: Bounds, direction: str, net_only: bool, score_np: Callable) -> DataFrame:
    """Best state per pair by NumPy, of the pairs that can carry the best one where there are many. The sample goes with the closure."""
    ship(net.sparkSession)
    held: dict[int, tuple] = {}
    for rep, x, y, m, b in sample.select("rep", "x", "y", "m_cnt", "b_cnt").collect():
        held.setdefault(rep, []).append((x, y, m, b))
    nets: dict[int, list] = {}
    for rep, x, y in net.select("rep", "x", "y").collect():
        nets.setdefault(rep, []).append((x, y))
    samples = {r: tuple(np.array(c) for c in zip(*v)) for r, v in held.items()}
    # The net joins the sample with no weight, so that its order values are among the sample's.
    samples = {r: tuple(np.concatenate([c, np.array(e)]) for c, e in zip(v, (*map(list, zip(*nets[r])), [0] * len(nets[r]), [0] * len(nets[r])))) for r, v in samples.items() if r in nets}
    net_xy = {r: tuple(np.array(c) for c in zip(*v)) for r, v in nets.items()}
    shared = net.sparkSession.sparkContext.broadcast((samples, net_xy))
    names = [f.split()[0] for f in SWEEP.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        samples_here, net_here = shared.value
        for batch in batches:
            out = {n: [] for n in names}
            for rep, i, j, ax, ay, bx, by in zip(*(batch.column(n).to_pylist() for n in names[:7])):
                x, y, m, b = samples_here[rep]
                nx, ny = net_here[rep] if net_only else (None, None)
                omega, kind, mc, bc = _sweep_pair(ax, ay, bx, by, x, y, m, b, nx, ny)
                mf, bf = mc / m.sum(), bc / b.sum()
                ok = np.flatnonzero(bounds.mask(mf, bf) & direction_mask(mf, bf, direction))
                if not len(ok):
                    continue
                phi = score_np(mf[ok], bf[ok])
                k = ok[_pick(phi, omega[ok], kind[ok])]
                for n, v in zip(names, (rep, i, j, ax, ay, bx, by, omega[k], kind[k], mc[k], bc[k], mf[k], bf[k], float(score_np(mf[k], bf[k])))):
                    out[n].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[n], pa.int32() if n in ("rep", "i", "j", "kind") else pa.int64() if n.endswith("cnt") else pa.float64()) for n in names], names=names)

    tasks, spark = net.sparkSession.sparkContext.defaultParallelism, net.sparkSession
    all_pairs = pairs(net).select(*names[:7])
    large = [r for r in samples if (len(set(zip(*net_xy[r]))) ** 2 / 2) * len(held[r]) > SEARCH_FROM]
    if not large:
        return all_pairs.repartition(tasks).mapInArrow(run, SWEEP)
    sweep = lambda rows: spark.createDataFrame(rows, ", ".join(SWEEP.split(", ")[:7])).repartition(tasks).mapInArrow(run, SWEEP)
    numbers = {}
    for rep, k, x, y in _numbered(net).where(F.col("rep").isin(large)).select("rep", "k", "x", "y").collect():
        numbers.setdefault(rep, []).append((k, x, y))
    rows = [row for rep in large for row in _search(spark, rep, sorted(numbers[rep]), samples[rep], bounds, direction, net_only, sweep)]
    out = sweep(rows)
    return out if len(large) == len(samples) else out.unionByName(all_pairs.where(~F.col("rep").isin(large)).repartition(tasks).mapInArrow(run, SWEEP))


#: Pairs of the net that a search starts from, places near the best circle that are paired to better it, and its rounds at most.
SEEDS, NEAR, ROUNDS = 40, 30, 8


def _search(spark, rep: int, numbered: list[tuple], sample: tuple, bounds: Bounds, direction: str, net_only: bool, sweep: Callable) -> list[tuple]:
    """Pairs (rep, i, j, ax, ay, bx, by) of which one has the best state, with all that tie with it.

    A good state is found by sweeps of a few pairs and of places near its circle; then boxes of circles that cannot reach it are left out.
    """
    place = {(x, y): at for at, (_, x, y) in enumerate(numbered)}
    for xy in zip(sample[0].tolist(), sample[1].tolist()):
        place.setdefault(xy, len(place))
    at = np.array([place[xy] for xy in zip(sample[0].tolist(), sample[1].tolist())])
    x, y = (np.array(c, float) for c in zip(*place))
    circles = Circles(x, y, np.bincount(at, sample[2], len(x)), np.bincount(at, sample[3], len(x)), len(numbered), bounds, direction, net_only)
    rows = lambda ps: [(rep, numbered[p][0], numbered[q][0], float(x[p]), float(y[p]), float(x[q]), float(y[q])) for p, q in ps]
    number = {k: p for p, (k, _, _) in enumerate(numbered)}

    chosen, top, tried = np.unique(np.linspace(0, len(numbered) - 1, SEEDS).astype(int)).tolist(), None, set()
    for _ in range(ROUNDS):
        todo = {(p, q) for n, p in enumerate(chosen) for q in chosen[n + 1 :]} - tried
        tried |= todo
        got = sweep(rows(todo)).orderBy(F.desc("phi"), "i", "j").first() if todo else None
        if got is None or top is not None and got["phi"] <= top["phi"]:
            break
        top = got
        p, q = number[top["i"]], number[top["j"]]
        f = np.abs(circles.coefficients(p, q, np.float64(top["omega"] if top["kind"] else -np.inf)) @ circles.terms)[: len(numbered)]
        chosen = sorted({p, q, *np.argsort(f, kind="stable")[:NEAR].tolist()})
    least = top["phi"] if top else -np.inf

    shared, tasks = spark.sparkContext.broadcast(circles), 4 * spark.sparkContext.defaultParallelism
    box = "rep int, " + ", ".join(f"v{k} double" for k in range(8))
    names = [f.split()[0] for f in box.split(", ")]

    def opened(batches: Iterator[pa.RecordBatch]) -> tuple[Circles, Iterator]:
        here = shared.value
        step = max(1, here.STEP * 4 // len(here.x))  # boxes are first looked at with all places
        for batch in batches:
            v = np.stack([batch.column(n).to_numpy() for n in names[1:]], axis=1)
            for k in range(0, len(v), step):
                yield here, here.first(v[k : k + step, :4], v[k : k + step, 4:])

    def halved(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for here, boxes in opened(batches):
            for part in here.coarse(boxes, least, max(here.LEAF, len(here.x) // 12)):
                v = np.concatenate([part.centre, part.half], axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(v), np.int32)), *map(pa.array, v.T)], names=names)

    def paired(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, found = least, {}
        for here, boxes in opened(batches):
            got, known = here.pairs(boxes, known)
            found.update({k: max(v, found.get(k, -np.inf)) for k, v in got.items()})
        p, q = (np.array([k[n] for k in found], np.int32) for n in (0, 1))
        yield pa.RecordBatch.from_arrays([pa.array(p), pa.array(q), pa.array(np.array(list(found.values()), float)), pa.array(np.full(len(p), known))], names=["p", "q", "phi", "least"])

    start = spark.createDataFrame([(0, *map(float, (*c, *h))) for c, h in zip(*Circles.faces())], box)
    # Neighbouring boxes take alike, so they are dealt apart.
    some = start.repartition(tasks).mapInArrow(halved, box)
    last = some.repartition(tasks, *names[1:]).mapInArrow(paired, "p int, q int, phi double, least double").collect()
    most = max([least, *(r["least"] for r in last)])
    return rows(sorted({(r["p"], r["q"]) for r in last if r["phi"] >= most - 2e-9} | ({(number[top["i"]], number[top["j"]])} if top else set())))


def _sweep(net, sample, bounds, score, direction, engine, net_only) -> DataFrame:
    if engine == "auto":
        n, s = net.count(), sample.count()
        engine = "arrow" if n * n / 2 * s > ARROW_FROM and score is phi_poisson else "sql"
    only_default(engine, score)
    if engine == "arrow":
        rows = _arrow_sweep(net, sample, bounds, direction, net_only, phi_poisson_np)
    else:
        rows = scored(sweep_states(net, sample, net_only), sample, bounds, score, direction)
    return best(rows, ["i", "j", "omega", "kind"], ["i", "j", "ax", "ay", "bx", "by", "omega", "kind"])


def pair_sweep_disks(net: DataFrame, sample: DataFrame, bounds: Bounds, score=phi_poisson, direction: str = "both", engine: str = "auto") -> DataFrame:
    """Best disk through two net places and one sample point, per replicate. No admissible disk: no row."""
    return _sweep(net, sample, bounds, score, direction, engine, False)


def net_triple_disks(net: DataFrame, sample: DataFrame, bounds: Bounds, score=phi_poisson, direction: str = "both", engine: str = "auto") -> DataFrame:
    """Best disk through three net places, per replicate; its states are a subset of the pair sweep's."""
    return _sweep(net, sample, bounds, score, direction, engine, True)


def brute_force_disks(net: DataFrame, sample: DataFrame, bounds: Bounds, score=phi_poisson, direction: str = "both") -> DataFrame:
    """Best closed disk through two net places and a third point, each counted by itself: the plain method of cost n^2 s^2.

    A third point on the line of its pair makes no circle. For small samples and as a check of the sweeps.
    """
    third = sample.select("rep", "x", "y").unionByName(net.select("rep", "x", "y")).distinct()
    ends = [F.col(c) for c in ("ax", "ay", "bx", "by")]
    cr, dt = regions.side(F.col("x"), F.col("y"), *ends)
    circles = pairs(net).join(F.broadcast(third), "rep").withColumn("omega", regions.order_value(cr, dt)).where("omega is not null").drop("x", "y").distinct()
    counted = circles.join(F.broadcast(sample.select("rep", "x", "y", "m_cnt", "b_cnt")), "rep").withColumn("cr", cr).withColumn("dt", dt)
    own = regions.order_value(F.col("cr"), F.col("dt"))
    inside = F.when(F.col("cr") == 0, F.col("dt") <= 0).when(F.col("cr") > 0, own <= F.col("omega")).otherwise(own >= F.col("omega"))
    states = counted.groupBy("rep", "i", "j", "ax", "ay", "bx", "by", "omega").agg(*[F.sum(F.when(inside, F.col(c)).otherwise(0)).cast("long").alias(c) for c in ("m_cnt", "b_cnt")])
    rows = scored(states.withColumn("kind", F.lit(1)), sample, bounds, score, direction)
    return best(rows, ["i", "j", "omega"], ["i", "j", "ax", "ay", "bx", "by", "omega", "kind"])


def centred_states(centres: DataFrame, sample: DataFrame) -> DataFrame:
    """Growing disks: rep, c, cx, cy, radius2, m_cnt, b_cnt at each distinct distance from each centre."""
    c = _numbered(centres).select("rep", F.col("k").alias("c"), F.col("x").alias("cx"), F.col("y").alias("cy"))
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    rows = c.join(F.broadcast(sample.select("rep", "x", "y", "m_cnt", "b_cnt")), "rep").withColumn("radius2", dx * dx + dy * dy)
    rings = rows.groupBy("rep", "c", "cx", "cy", "radius2").agg(F.sum("m_cnt").alias("m"), F.sum("b_cnt").alias("b"))
    w = Window.partitionBy("rep", "c").orderBy("radius2").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rings.select("rep", "c", "cx", "cy", "radius2", F.sum("m").over(w).alias("m_cnt"), F.sum("b").over(w).alias("b_cnt"))


CENTRED = "rep int, c int, cx double, cy double, radius2 double, m_cnt long, b_cnt long, m_frac double, b_frac double, phi double"


def _arrow_centred(centres: DataFrame, sample: DataFrame, bounds: Bounds, direction: str) -> DataFrame:
    ship(centres.sparkSession)
    held: dict[int, list] = {}
    for rep, x, y, m, b in sample.select("rep", "x", "y", "m_cnt", "b_cnt").collect():
        held.setdefault(rep, []).append((x, y, m, b))
    shared = centres.sparkSession.sparkContext.broadcast({r: tuple(np.array(c) for c in zip(*v)) for r, v in held.items()})
    names = [f.split()[0] for f in CENTRED.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = {n: [] for n in names}
            for rep, c, cx, cy in zip(*(batch.column(n).to_pylist() for n in ("rep", "c", "cx", "cy"))):
                x, y, m, b = shared.value[rep]
                d2 = (x - cx) * (x - cx) + (y - cy) * (y - cy)
                radius2, at = np.unique(d2, return_inverse=True)
                mc, bc = np.cumsum(np.bincount(at, m)).astype(np.int64), np.cumsum(np.bincount(at, b)).astype(np.int64)
                mf, bf = mc / m.sum(), bc / b.sum()
                ok = np.flatnonzero(bounds.mask(mf, bf) & direction_mask(mf, bf, direction))
                if not len(ok):
                    continue
                phi = phi_poisson_np(mf[ok], bf[ok])
                k = ok[_pick(phi, radius2[ok], np.zeros(len(ok)))]
                for n, v in zip(names, (rep, c, cx, cy, radius2[k], mc[k], bc[k], mf[k], bf[k], float(phi_poisson_np(mf[k], bf[k])))):
                    out[n].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[n], pa.int32() if n in ("rep", "c") else pa.int64() if n.endswith("cnt") else pa.float64()) for n in names], names=names)

    c = _numbered(centres).select("rep", F.col("k").alias("c"), F.col("x").alias("cx"), F.col("y").alias("cy"))
    return c.repartition(centres.sparkSession.sparkContext.defaultParallelism).mapInArrow(run, CENTRED)


def centred_disks(centres: DataFrame, sample: DataFrame, bounds: Bounds, score=phi_poisson, direction: str = "both", engine: str = "auto") -> DataFrame:
    if engine == "auto":
        engine = "arrow" if centres.count() * sample.count() > ARROW_FROM / 10 and score is phi_poisson else "sql"
    only_default(engine, score)
    rows = _arrow_centred(centres, sample, bounds, direction) if engine == "arrow" else scored(centred_states(centres, sample), sample, bounds, score, direction)
    return best(rows, ["c", "radius2"], ["c", "cx", "cy", "radius2"])


def sample_centred_disks(sample: DataFrame, bounds: Bounds, **options) -> DataFrame:
    """Best disk centred at a sample point with a sample point on its boundary."""
    return centred_disks(sample, sample, bounds, **options)


def net_centred_disks(net: DataFrame, sample: DataFrame, bounds: Bounds, **options) -> DataFrame:
    """Best disk centred at a net point with a sample point on its boundary."""
    return centred_disks(net, sample, bounds, **options)


def region_of(row) -> regions.Region:
    """Region of a result row of any disk or rectangle scan."""
    r = row.asDict() if hasattr(row, "asDict") else dict(row)
    if "radius2" in r:
        return regions.Region("disk", r["cx"], r["cy"], r["radius2"])
    if "x_lo" in r:
        return regions.Region("rect", x_lo=r["x_lo"], x_hi=r["x_hi"], y_lo=r["y_lo"], y_hi=r["y_hi"])
    kind = KINDS[r["kind"]]
    circle = regions.sweep_circle(r["ax"], r["ay"], r["bx"], r["by"], r["omega"]) if r["kind"] else (None, None, None)
    return regions.Region(kind, *circle, r["ax"], r["ay"], r["bx"], r["by"], r["omega"] if r["kind"] else None)
