"""Scans against brute force on micro point sets: every state by direct membership."""

import random

import numpy as np
import pytest

from scanspark.functions.regions import Region, enclosing_disk
from scanspark.functions.score import Bounds, phi_poisson_np
from scanspark.operators import disks, grid, rects
from scanspark.operators.sampling import NET, SAMPLE

WIDE = Bounds(0.0001, 0.0001)


def cloud(kind: str):
    rnd = random.Random(5)
    if kind == "lattice":
        pts = [(float(i), float(j)) for i in range(4) for j in range(4)]
    elif kind == "line":
        pts = [(float(i), float(2 * i)) for i in range(8)]
    elif kind == "dups":
        pts = [(rnd.random(), rnd.random()) for _ in range(6)]
        pts += pts[:4]
    else:
        pts = [(rnd.random(), rnd.random()) for _ in range(14)]
    return [(0, f"p{i:02d}", x, y, rnd.randrange(2), 1) for i, (x, y) in enumerate(pts)]


def frames(spark, rows, n=6):
    return spark.createDataFrame([r[:4] for r in rows[:n]], NET), spark.createDataFrame(rows, SAMPLE)


@pytest.mark.parametrize("kind", ["random", "lattice", "line", "dups"])
def test_every_sweep_state_is_its_region(spark, kind):
    rows = cloud(kind)
    net, sample = frames(spark, rows)
    x, y, m, b = (np.array([r[i] for r in rows], float) for i in (2, 3, 4, 5))
    states = disks.sweep_states(net, sample).collect()
    assert states
    for r in states:
        inside = Region(disks.KINDS[r["kind"]], ax=r["ax"], ay=r["ay"], bx=r["bx"], by=r["by"], omega=r["omega"] if r["kind"] else None).mask(x, y)
        assert (r["m_cnt"], r["b_cnt"]) == (m[inside].sum(), b[inside].sum())


@pytest.mark.parametrize("kind", ["random", "lattice", "dups"])
def test_engines_agree_and_triples_are_a_subset(spark, kind):
    net, sample = frames(spark, cloud(kind))
    for scan in (disks.pair_sweep_disks, disks.net_triple_disks, disks.net_centred_disks, rects.net_rectangles):
        a, b = (scan(net, sample, WIDE, engine=e).collect() for e in ("sql", "arrow"))
        assert [r.asDict() for r in a] == [r.asDict() for r in b]
    pair = disks.pair_sweep_disks(net, sample, WIDE).first()["phi"]
    triple = disks.net_triple_disks(net, sample, WIDE).first()["phi"]
    assert triple <= pair


def test_rectangles_against_enumeration(spark):
    rows = cloud("lattice")
    net, sample = frames(spark, rows, 8)
    x, y, m, b = (np.array([r[i] for r in rows], float) for i in (2, 3, 4, 5))
    xs, ys = sorted({r[2] for r in rows[:8]}), sorted({r[3] for r in rows[:8]})
    best = 0.0
    for i, lo in enumerate(xs):
        for hi in xs[i:]:
            for k, low in enumerate(ys):
                for high in ys[k:]:
                    inside = Region("rect", x_lo=lo, x_hi=hi, y_lo=low, y_hi=high).mask(x, y)
                    mf, bf = m[inside].sum() / m.sum(), b[inside].sum() / b.sum()
                    if WIDE.mask(mf, bf):
                        best = max(best, float(phi_poisson_np(mf, bf)))
    found = rects.net_rectangles(net, sample, WIDE, engine="sql").first()
    assert found["phi"] == pytest.approx(best, abs=1e-9)
    linear = rects.linearised_rectangles(net, sample, WIDE, 64).first()
    assert linear["phi"] <= found["phi"] + 1e-9 and linear["phi"] > 0


def test_branch_and_bound_equals_exhaustive():
    rnd = np.random.default_rng(3)
    for _ in range(10):
        b = rnd.integers(0, 20, (6, 6)).astype(float)
        m = rnd.binomial(b.astype(int), 0.3).astype(float)
        limits = Bounds(0.02, 0.02)
        assert grid.branch_and_bound(m, b, limits).phi == grid.exhaustive(m, b, limits).phi


def test_admissible_none_gives_no_row(spark):
    net, sample = frames(spark, cloud("random"))
    none = Bounds(0.4999, 0.4999)
    assert disks.net_centred_disks(net, sample, none).count() == 0
    assert disks.pair_sweep_disks(net, sample, none, engine="arrow").count() == 0


def test_enclosing_disk_holds_its_points():
    rnd = random.Random(1)
    for n in (1, 2, 3, 30):
        x, y = np.array([rnd.random() for _ in range(n)]), np.array([rnd.random() for _ in range(n)])
        assert enclosing_disk(x, y).mask(x, y).all()
