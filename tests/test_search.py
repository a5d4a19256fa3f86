"""Full-data scans of many different places: searches by bounds against enumeration, and the queries on larger suppliers."""

import shutil
import time

import duckdb
import numpy as np
import pytest

from scanspark.functions.score import Bounds, phi_poisson_np
from scanspark.operators import disks, rects
from scanspark.operators.circles import Circles
from scanspark.plans import queries

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def suppliers(tmp_path_factory):
    """4,000 suppliers with balances of their own."""
    folder = tmp_path_factory.mktemp("suppliers")
    con = duckdb.connect()
    con.execute(f"copy (select range s_suppkey, 'S' || range s_name, (hash(range) % 25)::int s_nationkey, round((hash(range + 7) % 1099899) / 100.0 - 999.99, 2) s_acctbal from range(4000)) to '{folder}/supplier.parquet' (format parquet)")
    shutil.copy(f"{SF}/orders.parquet", folder)
    return str(folder)


def cloud(t):
    rnd = np.random.default_rng(t)
    n = int(rnd.integers(5, 60))
    x, y = rnd.random(n) if t % 3 == 0 else rnd.integers(0, 9, n) / 7, rnd.integers(0, int(rnd.integers(1, 15)), n) / 7
    m, b = rnd.integers(0, 2, n).astype(float), rnd.integers(0, 3, n).astype(float) if t % 4 == 1 else np.ones(n)
    m[0] = b[0] = 1
    return x, y, m, b


@pytest.mark.parametrize("t", range(24))
def test_rectangle_search_against_enumeration(t):
    x, y, m, b = cloud(t)
    part = len(x) // 2 if t % 5 == 2 else len(x)
    xs, ys = np.unique(x[:part]), np.unique(y[:part])
    cm, cb = rects.cell_matrix(xs, ys, x, y, m), rects.cell_matrix(xs, ys, x, y, b)
    limits, direction = Bounds(*[(0.0001, 0.0001), (0.1, 0.05), (0.03, 0.02), (0.49, 0.49)][t % 4]), ["both", "high", "low"][t % 3]
    top = None
    for i in range(len(xs)):
        got = rects.best_with_left(i, cm, cb, limits, direction, cm.sum(), cb.sum())
        if got and (top is None or got[0] > top[0]):
            top = (got[0], i, *got[1:])
    search = rects.Search(cm, cb, limits, direction)
    nodes, least = search.open(64)
    found = [g for g in (search.best(nodes[k::8], least) for k in range(8)) if g]
    assert (min(found, key=lambda g: (-g[0], *g[1:5])) if found else None) == top


@pytest.mark.parametrize("t", range(12))
def test_greatest_sum_against_enumeration(t):
    """the sums used to be made for every left side, whichever axis is longer."""
    x, y, m, b = cloud(t)
    xs, ys = np.unique(x[: len(x) // 2] if t % 2 else x), np.unique(y)
    weight = rects.cell_matrix(xs, ys, x, y, m / m.sum() - b / b.sum() * 1.1)
    for w in (weight, weight.T):
        nx, ny = w.shape[0] // 2, w.shape[1] // 2
        each = ((-round(w[2 * i + 1 : 2 * j + 2, 2 * k + 1 : 2 * l + 2].sum(), 12), i, j, l, k) for i in range(nx) for j in range(i, nx) for k in range(ny) for l in range(k, ny))  # noqa: E741
        most, i, j, l, k = min(each)  # noqa: E741
        got = rects.greatest_sum(w)
        assert got[0] == pytest.approx(-most, abs=1e-11)
        assert w[2 * got[1] + 1 : 2 * got[2] + 2, 2 * got[3] + 1 : 2 * got[4] + 2].sum() == pytest.approx(got[0], abs=1e-11)
        assert got[1:] == (i, j, k, l)


def points_of(spark, folder):
    rows = queries.p_suppliers(spark, folder).select("x", "y", "m").collect()
    return tuple(np.array(c) for c in zip(*rows))


def test_rectangles_of_many_places(spark, suppliers):
    """each right side of each left side used to be counted by itself."""
    x, y, m = points_of(spark, suppliers)
    began = time.perf_counter()
    r = queries.full_rectangle_scan(spark, suppliers).first()
    assert time.perf_counter() - began < 30
    xs, ys = np.unique(x), np.unique(y)
    inside = (x >= xs[r["i"]]) & (x <= xs[r["j"]]) & (y >= ys[r["k"]]) & (y <= ys[r["l"]])
    assert (r["m_cnt"], r["b_cnt"]) == (m[inside].sum(), inside.sum())
    best = 0.0  # of the rectangles whose x sides are among 60 of the coordinates
    some = np.arange(0, len(xs), len(xs) // 60)
    for k in range(25):
        for l in range(k, 25):  # noqa: E741
            row = (y >= ys[k]) & (y <= ys[l])
            cm, cb = (np.concatenate([[0], np.cumsum(np.bincount(np.searchsorted(xs, x[row]), w, len(xs)))]) for w in (m[row], None))
            mf, bf = (cm[some + 1][None] - cm[some][:, None]) / m.sum(), (cb[some + 1][None] - cb[some][:, None]) / len(x)
            best = max(best, phi_poisson_np(mf, bf)[queries.LIMITS.mask(mf, bf)].max(initial=0.0))
    assert 0 < best <= r["phi"] + 1e-9


@pytest.mark.parametrize("t", range(40))
def test_circle_search_against_all_sweeps(t):
    x, y, m, b = (v[:24] for v in cloud(t))
    if t % 7 == 3:
        y = 2 * x
    places = np.unique(np.stack([x, y]), axis=1, return_index=True)[1]
    x, y, m, b = (v[np.random.default_rng(t).permutation(places)] for v in (x, y, m, b))
    m[0] = b[0] = 1
    n_net, limits = (len(x) if t % 3 else max(2, len(x) // 3)), Bounds(*[(0.0001, 0.0001), (0.1, 0.05), (0.03, 0.02), (0.3, 0.3)][t % 4])
    circles = Circles(x, y, m, b, n_net, limits, ["both", "high", "low"][t % 3], t % 6 == 0)
    each = {(p, q): circles.sweep(p, q) for p in range(n_net) for q in range(p + 1, n_net)}
    top = max(each.values())
    boxes = circles.first(*circles.faces())
    found, least = circles.pairs(boxes, sorted(each.values())[int(0.9 * len(each))])
    assert least <= top + 1e-12
    assert {k for k, v in each.items() if v > -np.inf and np.round(v, 9) == np.round(top, 9)} <= set(found)


def test_disks_of_many_places(spark, suppliers):
    """each of the 8 million pairs used to be swept."""
    x, y, m = points_of(spark, suppliers)
    b, ones = len(x), np.ones(len(x))
    began = time.perf_counter()
    r = queries.full_disk_scan(spark, suppliers).first()
    assert time.perf_counter() - began < 90
    number = sorted((str(k), u, v) for k, u, v in zip(range(b), x, y))
    places = {(u, v): k for k, u, v in reversed(number)}
    at = [xy for xy, _ in sorted(places.items(), key=lambda e: e[1])]

    def sweep(p, q):
        _, kind, mc, bc = disks._sweep_pair(*at[p], *at[q], x, y, m, ones, None, None)
        mf, bf = mc / m.sum(), bc / b
        return kind, mc, bc, np.where(queries.LIMITS.mask(mf, bf), phi_poisson_np(mf, bf), -1.0)

    kind, mc, bc, phi = sweep(r["i"] - 1, r["j"] - 1)
    assert (r["kind"], r["m_cnt"], r["b_cnt"]) in set(zip(kind, mc, bc)) and round(phi.max(), 9) == r["phi"]
    rnd = np.random.default_rng(2)
    assert all(sweep(*sorted(rnd.choice(len(at), 2, replace=False)))[3].max() <= r["phi"] + 1e-9 for _ in range(300))


def test_baselines_of_many_places(spark, suppliers):
    """the scan of all disks and the linearised one used to grow with the cube and the square of the places."""
    began = time.perf_counter()
    rows = queries.QUERIES["workload_baselines"](spark, suppliers).collect()
    assert time.perf_counter() - began < 120
    assert {r["alg"]: 0 <= r["jaccard"] <= 1 for r in rows} == {"grid_bnb_rectangles": True, "full_data_disks": True, "linearised_rectangles": True}
