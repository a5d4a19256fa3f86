"""Registered queries of the spatial engine and their DuckDB oracles.

Oracles are built from text pieces (views, planting, draws) and count members by direct tests where the
engine sweeps, so the two sides share no plan.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scanspark.cluster import cut, shared_dir
from scanspark.functions import score, theory
from scanspark.functions.hashing import unit_hash, unit_hash_sql
from scanspark.functions.regions import Region
from scanspark.functions.score import Bounds, phi_poisson, phi_poisson_sql
from scanspark.operators import baselines, disks, grid, rects, sampling
from scanspark.plans import measures, planting, significance, smoothing, workloads
from scanspark.sources import points as src
from scanspark.streaming import windows

N, S, T = 12, 200, 9
R, Q, P, SEED = 0.05, 0.16, 0.04, 1
LIMITS = Bounds(0.03, 0.02)

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def register(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLE_SQL[key] = sql
        return f

    return register


def r9(c, alias: str):
    return F.round(c, 9).alias(alias)


# --- SQL pieces -----------------------------------------------------------------------------------


def u(salt: str) -> str:
    return unit_hash_sql("pid", f"'{salt}'")


def planted_sql(view: str, q: float = Q, p: float = P, r: float = R, seed: int = SEED) -> str:
    """CTEs base, disk (cx, cy, radius2) and pts with planted labels."""
    return f"""base as materialized ({src.VIEWS_SQL[view]}),
    c3 as (select x, y, row_number() over (order by {u(f'centre{seed}')}, pid) k from base),
    mid as (select ((select x from c3 where k = 1) + (select x from c3 where k = 2)) / 2 cx, ((select y from c3 where k = 1) + (select y from c3 where k = 2)) / 2 cy),
    dist as (select (x - cx) * (x - cx) + (y - cy) * (y - cy) d2 from base, mid),
    disk as (select cx, cy, (select max(d2) from (select d2 from dist order by d2 limit (select greatest(1, ceil({r} * count(*)))::bigint from base))) radius2 from mid),
    pts as materialized (select pid, x, y, b, case when {u(f'label{seed}')} < (case when (x - cx) * (x - cx) + (y - cy) * (y - cy) <= radius2 then {q} else {p} end) then 1.0 else 0.0 end m from base, disk)"""


def view_sql(view: str) -> str:
    return f"pts as materialized ({src.VIEWS_SQL[view]})"


def draws_sql(n: int = N, s: int = S, salt: str = "0", nested: bool = False, whole: bool = False) -> str:
    """CTEs net (k, x, y by place), netp (pid, x, y), sam (x, y, m, b counts) and tot."""
    n_m, n_b, s_m, s_b = sampling.split_sizes(n, s, 0.5)
    if whole:
        take = {"nm": "select pid, x, y from pts where m > 0", "nb": "select pid, x, y from pts", "sm": "select pid, x, y from pts where m > 0", "sb": "select pid, x, y from pts"}
    else:
        names = {"nm": ("sm" if nested else "nm", n_m, True), "nb": ("sb" if nested else "nb", n_b, False), "sm": ("sm", s_m, True), "sb": ("sb", s_b, False)}
        take = {k: f"select pid, x, y from pts {'where m > 0' if measured else ''} order by {u(name + salt)}, pid limit {size}" for k, (name, size, measured) in names.items()}
    return f"""netp as (select distinct * from (select * from ({take['nm']}) union all select * from ({take['nb']}))),
    net as (select x, y, row_number() over (order by pid) k from (select x, y, min(pid) pid from netp group by x, y)),
    samp as (select pid, x, y, sum(mc)::bigint mc, sum(bc)::bigint bc from (select *, 1 mc, 0 bc from ({take['sm']}) union all select *, 0, 1 from ({take['sb']})) group by pid, x, y),
    sam as (select x, y, sum(mc)::bigint mc, sum(bc)::bigint bc from samp group by x, y),
    tot as (select sum(mc) ms, sum(bc) bs from sam)"""


def best_sql(states: str, columns: str, order: str, limits: Bounds = LIMITS, direction: str = "both") -> str:
    """Best admissible row of ``states`` (with m_cnt and b_cnt)."""
    return f"""scored as (select t.*, m_cnt::double / ms m_frac, b_cnt::double / bs b_frac from ({states}) t, tot),
    ok as (select *, round({phi_poisson_sql('m_frac', 'b_frac')}, 9) phi from scored where {limits.sql('m_frac', 'b_frac')} and {score.direction_sql('m_frac', 'b_frac', direction)})
    select {columns}, m_cnt::bigint m_cnt, b_cnt::bigint b_cnt, phi from ok order by phi desc, {order} limit 1"""


CENTRED_STATES = """select c.k c, d.d2 radius2, sum(e.mc) m_cnt, sum(e.bc) b_cnt from {centres} c
    join (select c2.k, (s.x - c2.x) * (s.x - c2.x) + (s.y - c2.y) * (s.y - c2.y) d2 from {centres} c2, sam s group by 1, 2) d on d.k = c.k
    join sam e on (e.x - c.x) * (e.x - c.x) + (e.y - c.y) * (e.y - c.y) <= d.d2 group by 1, 2"""
SAMPLE_PLACES = "places as (select x, y, row_number() over (order by pid) k from (select x, y, min(pid) pid from samp group by x, y))"


def sweep_sql(net_only: bool = False) -> str:
    """CTE states: every order value of every pair with direct membership counts of the three kinds of state."""
    boundary = "net" if net_only else "(select x, y from sam union select x, y from net)"
    return f"""pr as (select a.k i, b.k j, a.x px, a.y py, b.x qx, b.y qy from net a join net b on a.k < b.k),
    rel as materialized (select i, j, mc, bc, (qx - px) * (y - py) - (qy - py) * (x - px) cr, (x - px) * (x - qx) + (y - py) * (y - qy) dt from pr, sam),
    pos as materialized (select *, case when cr = 0 then null else dt / cr + 0.0 end w from rel),
    edge as (select distinct i, j, case when cr = 0 then null else dt / cr + 0.0 end w from (select i, j, (qx - px) * (y - py) - (qy - py) * (x - px) cr, (x - px) * (x - qx) + (y - py) * (y - qy) dt from pr, {boundary} edge_points)),
    kinds as (select i, j, w, 1 kind from edge where w is not null union all select i, j, w, 2 from edge where w is not null union all select i, j, null, 0 from pr),
    states as (select k.i, k.j, coalesce(k.w, -1e308) omega, k.kind,
        coalesce(sum(mc) filter (where ok), 0) m_cnt, coalesce(sum(bc) filter (where ok), 0) b_cnt
      from (select k.*, p.mc, p.bc, case when p.cr = 0 then p.dt <= 0 when k.kind = 0 then p.cr < 0 when p.cr > 0 then p.w <= k.w when k.kind = 1 then p.w >= k.w else p.w > k.w end ok
            from kinds k join pos p on p.i = k.i and p.j = k.j) k group by 1, 2, 3, 4)"""


RECT_STATES = """select a.p i, b.p j, c.p k, d.p l, a.v x_lo, b.v x_hi, c.v y_lo, d.v y_hi, coalesce(sum(s.mc), 0) m_cnt, coalesce(sum(s.bc), 0) b_cnt
    from xs a join xs b on a.p <= b.p, ys c join ys d on c.p <= d.p join sam s on s.x between a.v and b.v and s.y between c.v and d.v group by all"""
AXES_SQL = "xs as (select v, row_number() over (order by v) - 1 p from (select distinct x v from netp)), ys as (select v, row_number() over (order by v) - 1 p from (select distinct y v from netp))"


# --- helpers on the Spark side ----------------------------------------------------------------------


def planted(spark, sf_dir, view=src.p_orders, q=Q, p=P, r=R, seed=SEED):
    return planting.plant(view(spark, sf_dir), r, q, p, seed)


def drawn(points, n=N, s=S, salt="0", **o):
    return sampling.two_level(points, n, s, salt, **o).frames(points.sparkSession)


# --- totals, scores, draws, sizes --------------------------------------------------------------------


@query(" union all ".join(f"select '{v}' as \"view\", count(*)::bigint n, round(sum(b), 3) b_total, round(sum(m), 3) m_total, count(case when m > 0 then 1 end)::bigint n_m from ({src.VIEWS_SQL[v]})" for v in ("p_orders", "p_lineitem", "p_lineitem_w", "p_events", "p_embed", "p_docs")))
def point_totals(spark, sf_dir):
    views = {"p_orders": src.p_orders, "p_lineitem": src.p_lineitem, "p_lineitem_w": lambda s, d: src.p_lineitem(s, d, True), "p_events": src.p_events, "p_embed": src.p_embed, "p_docs": src.p_docs}
    out = None
    for name, f in views.items():
        one = f(spark, sf_dir).agg(F.count("*").alias("n"), F.round(F.sum("b"), 3).alias("b_total"), F.round(F.sum("m"), 3).alias("m_total"), F.count(F.when(F.col("m") > 0, 1)).alias("n_m")).select(F.lit(name).alias("view"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def axis_shares(points: DataFrame, cuts: list[float]) -> DataFrame:
    """k, m_in, b_in, m, b: measured and baseline weight, and their shares, of the points before each of the rising cuts of y."""
    slot = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda e: e <= F.col("y")))
    slots = points.select(slot.alias("slot"), "m", "b").groupBy("slot").agg(F.sum("m").alias("m"), F.sum("b").alias("b"))
    k = points.sparkSession.range(len(cuts)).select(F.col("id").cast("int").alias("k"))
    before = lambda c: F.sum(F.when(F.col("slot") <= F.col("k"), F.col(c)).otherwise(0.0))
    sums = slots.crossJoin(F.broadcast(k)).groupBy("k").agg(before("m").alias("m_in"), before("b").alias("b_in"), F.sum("m").alias("m_all"), F.sum("b").alias("b_all"))
    return sums.select("k", "m_in", "b_in", (F.col("m_in") / F.col("m_all")).alias("m"), (F.col("b_in") / F.col("b_all")).alias("b"), "m_all")


def shares_sql(cuts: list[float]) -> str:
    """CTEs pts (orders) and sh, the same shares."""
    rows = ", ".join(f"({k}, {v!r}::double)" for k, v in enumerate(cuts))
    inside = lambda c: f"coalesce(sum({c}) filter (where y < v), 0)"
    return f"""{view_sql('p_orders')}, sh as materialized (select k, {inside('m')} m_in, {inside('b')} b_in, {inside('m')} / sum(m) m, {inside('b')} / sum(b) b, sum(m) m_all
      from pts, (values {rows}) c(k, v) group by k)"""


SCORE_CUTS = [*(i / 20 for i in range(20)), 2.0]  # none of the points to all of them
SCORE_PHI = "(case when m > 0 then m * ln(m / b) else 0 end + case when m < 1 then (1.0 - m) * ln((1.0 - m) / (1.0 - b)) else 0 end)"


@query(f"""with {shares_sql(SCORE_CUTS)}, g as (select a.k i, c.k j, a.m, c.b, a.m_all from sh a, sh c where c.b > 0 and c.b < 1)
    select i::int i, j::int j, round(m, 9) m, round(b, 9) b, round({SCORE_PHI}, 9) phi, round(case when m > 0 and m < 1 then ln(m / b) - ln((1.0 - m) / (1.0 - b)) end, 9) grad_m,
      round(case when m > 0 and m < 1 then (b - m) / ((1.0 - b) * b) end, 9) grad_b, round(m_all * {SCORE_PHI}, 4) llr, round(0.01 * ln(1 / 0.05) + 0.01 / 0.05, 9) printed_bound from g""")
def score_grid(spark, sf_dir):
    """The score of every measured share against every baseline share of the orders before a date."""
    sh = cut(axis_shares(src.p_orders(spark, sf_dir), SCORE_CUTS))
    g = sh.select(F.col("k").alias("i"), "m", "m_all").crossJoin(F.broadcast(sh.where("b > 0 and b < 1").select(F.col("k").alias("j"), "b")))
    m, b = F.col("m"), F.col("b")
    gm, gb = (F.when((m > 0) & (m < 1), c) for c in score.phi_grad(m, b))
    bound = F.lit(round(theory.stability_bound(0.01, 0.01, 0.05, 0.05, safe=False), 9)).alias("printed_bound")
    return g.select("i", "j", r9(m, "m"), r9(b, "b"), r9(phi_poisson(m, b), "phi"), r9(gm, "grad_m"), r9(gb, "grad_b"), F.round(score.llr(m, b, F.col("m_all")), 4).alias("llr"), bound)


@query(f"with {view_sql('p_lineitem')} select pid, x, y, m from pts order by {u('fixed')}, pid limit {S}")
def draw_fixed(spark, sf_dir):
    p = src.p_lineitem(spark, sf_dir)
    return sampling.draw(p, S, "fixed", p.count()).select("pid", "x", "y", "m")


@query(f"with {view_sql('p_lineitem')} select pid, x, y from pts where {u('rate')} < 0.01")
def draw_rate(spark, sf_dir):
    return sampling.draw_rate(src.p_lineitem(spark, sf_dir), 0.01, "rate").select("pid", "x", "y")


@query(f"with {view_sql('p_lineitem_w')} select pid, b from pts where b > 0 order by -ln(greatest({u('pps')}, 1e-300)) / b, pid limit {S}")
def draw_weighted(spark, sf_dir):
    return sampling.draw_weighted(src.p_lineitem(spark, sf_dir, True), S, "pps").select("pid", "b")


BOTH = "select 'net' role, pid, x, y, 0::bigint m_cnt, 0::bigint b_cnt from netp union all select 'sample', pid, x, y, mc, bc from samp"


def both_roles(net, sample):
    zero = F.lit(0).cast("long")
    return net.select(F.lit("net").alias("role"), "pid", "x", "y", zero.alias("m_cnt"), zero.alias("b_cnt")).unionByName(sample.select(F.lit("sample").alias("role"), "pid", "x", "y", "m_cnt", "b_cnt"))


@query(f"with {view_sql('p_lineitem')}, {draws_sql()} {BOTH}")
def draw_two_level(spark, sf_dir):
    return both_roles(*drawn(src.p_lineitem(spark, sf_dir)))


@query(f"with {view_sql('p_lineitem')}, {draws_sql(nested=True)} {BOTH}")
def draw_nested(spark, sf_dir):
    return both_roles(*drawn(src.p_lineitem(spark, sf_dir), nested=True))


@query(f"""with {view_sql('p_lineitem')}, sb as (select * from pts order by {u('sb0')}, pid limit {S}), nb as (select * from pts order by {u('nb0')}, pid limit {N})
    select 'net' role, pid, x, y, 0::bigint m_cnt, 0::bigint b_cnt from nb union all select 'sample', pid, x, y, (m > 0)::int::bigint, 1::bigint from sb""")
def draw_pooled(spark, sf_dir):
    return both_roles(*drawn(src.p_lineitem(spark, sf_dir), separate=False))


SIZE_CUTS = [0.05, 0.1, 0.2]


@query(f"""with {shares_sql(SIZE_CUTS)}, e as (select b eps, 0.1::double rho, 0.05::double delta, 3.0::double nu from sh)
    select round(eps, 9) eps, ceil(nu / eps * ln(1 / (eps * delta)))::bigint net, ceil(1 / (eps * eps) * (nu + ln(1 / delta)))::bigint sample, ceil(1 / (eps * eps * rho) * (nu * ln(1 / rho) + ln(1 / delta)))::bigint relative,
      ceil(1 / (eps * rho) * ln(1 / (eps * rho * delta)))::bigint rec_n, ceil(1 / ((eps * rho) * (eps * rho)) * ln(1 / delta))::bigint rec_s,
      ceil(nu * ln(nu) / eps * ln(nu * ln(nu) / (eps * delta)))::bigint thm_n, 100 * 100 // 2 tied_s from e""")
def sizes_table(spark, sf_dir):
    """Sizes at which draws meet, or estimate, regions as large as the orders before a date."""
    rows = []
    for eps in (r["b"] for r in axis_shares(src.p_orders(spark, sf_dir), SIZE_CUTS).collect()):
        rec = theory.recommended_sizes(eps, 0.1, 0.05)
        rows.append((round(eps, 9), theory.net_size(3, eps, 0.05), theory.sample_size(3, eps, 0.05), theory.relative_size(3, 0.1, eps, 0.05), *rec, theory.theorem_sizes(3, eps, 0.05)[0], theory.tied_sizes(100)[1]))
    return spark.createDataFrame(rows, "eps double, net long, sample long, relative long, rec_n long, rec_s long, thm_n long, tied_s long")


@query(f"""with recursive {shares_sql(SIZE_CUTS)}, halved(n, s, k, low, high) as (select n, b_in, 0, 1e-9::double, 1.0::double from sh, (select unnest([50.0, 100.0, 200.0])::double n)
      union all select n, s, k + 1, case when fits then low else mid end, case when fits then mid else high end from
      (select *, ceil(3.0 / mid * ln(1.0 / (mid * 0.05))) <= n and ceil((3.0 + ln(1.0 / 0.05)) / (mid * mid)) <= s fits from (select *, (low + high) / 2 mid from halved where k < 200))),
    cost as (select n, s, high, unnest(['net_centred_disks', 'sample_centred_disks', 'net_triple_disks', 'pair_sweep_disks', 'net_rectangles']) alg from halved where k = 200)
    select alg, n::int n, s::bigint s, round(case alg when 'net_centred_disks' then n * s * ln(s) when 'sample_centred_disks' then s * s * ln(s) when 'net_triple_disks' then n * n * s * ln(n)
      when 'pair_sweep_disks' then n * n * s * ln(s) else n * n * n * n + s * ln(n) end / 1e6, 3) cost, round(high, 9) eps, round(2 * high, 9) least_region from cost""")
def predicted_costs(spark, sf_dir):
    """Costs in millions of steps, and errors, of the scans whose sample holds all orders before a date."""
    held = [int(r["b_in"]) for r in axis_shares(src.p_orders(spark, sf_dir), SIZE_CUTS).collect()]
    rows = spark.createDataFrame([(a, n, s, float(theory.predicted_cost(a, n, s)) / 1e6, theory.achievable_eps(n, s, 3, 0.05), theory.min_region_fraction(n, s, 3, 0.05)) for s in held for a in workloads.FIVE for n in (50, 100, 200)], "alg string, n int, s long, cost double, eps double, least_region double")
    return rows.select("alg", "n", "s", F.round("cost", 3).alias("cost"), r9(F.col("eps"), "eps"), r9(F.col("least_region"), "least_region"))


# --- planting -----------------------------------------------------------------------------------------


@query(f"with {planted_sql('p_orders')} select round(cx, 9) cx, round(cy, 9) cy, round(radius2, 9) radius2 from disk")
def plant_region(spark, sf_dir):
    region = planting.plant_region(src.p_orders(spark, sf_dir), R, SEED)
    return spark.createDataFrame([(region.cx, region.cy, region.radius2)], "cx double, cy double, radius2 double").select(*[r9(F.col(c), c) for c in ("cx", "cy", "radius2")])


@query(f"with {planted_sql('p_orders')} select ((x - cx) * (x - cx) + (y - cy) * (y - cy) <= radius2) inside, count(*)::bigint n, sum(m)::bigint measured from pts, disk group by 1")
def plant_labels(spark, sf_dir):
    pts, region = planted(spark, sf_dir)
    return pts.groupBy(region.member().alias("inside")).agg(F.count("*").alias("n"), F.sum("m").cast("long").alias("measured"))


# --- scans --------------------------------------------------------------------------------------------


def centred_result(df):
    return df.select(F.col("c").cast("long").alias("c"), r9(F.col("radius2"), "radius2"), "m_cnt", "b_cnt", "phi")


def sweep_result(df):
    return df.select(F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), F.col("kind").cast("int").alias("kind"), "m_cnt", "b_cnt", "phi")


def rect_result(df):
    return df.select(*[F.col(c).cast("long").alias(c) for c in "ijkl"], *[r9(F.col(c), c) for c in rects.KEEP], "m_cnt", "b_cnt", "phi")


RECT_COLUMNS = "i::bigint i, j::bigint j, k::bigint k, l::bigint l, round(x_lo, 9) x_lo, round(x_hi, 9) x_hi, round(y_lo, 9) y_lo, round(y_hi, 9) y_hi"


@query(f"with {planted_sql('p_orders')}, {draws_sql()}, {best_sql(CENTRED_STATES.format(centres='net'), 'c::bigint c, round(radius2, 9) radius2', 'c, radius2')}")
def net_centred_scan(spark, sf_dir):
    return centred_result(disks.net_centred_disks(*drawn(planted(spark, sf_dir)[0]), LIMITS))


@query(f"with {planted_sql('p_orders')}, {draws_sql()}, {SAMPLE_PLACES}, {best_sql(CENTRED_STATES.format(centres='places'), 'c::bigint c, round(radius2, 9) radius2', 'c, radius2')}")
def sample_centred_scan(spark, sf_dir):
    return centred_result(disks.sample_centred_disks(drawn(planted(spark, sf_dir)[0])[1], LIMITS))


@query(f"with {planted_sql('p_orders')}, {draws_sql()}, {sweep_sql()}, {best_sql('select * from states', 'i::bigint i, j::bigint j, kind', 'i, j, omega, kind')}")
def pair_sweep_scan(spark, sf_dir):
    return sweep_result(disks.pair_sweep_disks(*drawn(planted(spark, sf_dir)[0]), LIMITS, engine="sql"))


@query(ORACLE_SQL["pair_sweep_scan"])
def pair_sweep_scan_arrow(spark, sf_dir):
    return sweep_result(disks.pair_sweep_disks(*drawn(planted(spark, sf_dir)[0]), LIMITS, engine="arrow"))


@query(f"with {planted_sql('p_orders')}, {draws_sql()}, {sweep_sql()}, {best_sql('select * from states where kind = 1', 'i::bigint i, j::bigint j', 'i, j, omega')}")
def brute_force_disk_scan(spark, sf_dir):
    return disks.brute_force_disks(*drawn(planted(spark, sf_dir)[0]), LIMITS).select(F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), "m_cnt", "b_cnt", "phi")


@query(f"with {planted_sql('p_orders')}, {draws_sql()}, {sweep_sql()} select i::bigint i, j::bigint j, kind, count(*)::bigint states, sum(m_cnt)::bigint m_sum, sum(b_cnt)::bigint b_sum, max(m_cnt)::bigint m_max from states group by all")
def pair_sweep_states(spark, sf_dir):
    states = disks.sweep_states(*drawn(planted(spark, sf_dir)[0]))
    return states.groupBy(F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), "kind").agg(F.count("*").alias("states"), F.sum("m_cnt").alias("m_sum"), F.sum("b_cnt").alias("b_sum"), F.max("m_cnt").alias("m_max"))


@query(f"with {planted_sql('p_orders')}, {draws_sql()}, {sweep_sql(True)}, {best_sql('select * from states', 'i::bigint i, j::bigint j, kind', 'i, j, omega, kind')}")
def net_triple_scan(spark, sf_dir):
    return sweep_result(disks.net_triple_disks(*drawn(planted(spark, sf_dir)[0]), LIMITS, engine="sql"))


@query(f"with {planted_sql('p_lineitem')}, {draws_sql()}, {AXES_SQL}, {best_sql(RECT_STATES, RECT_COLUMNS, 'i, j, k, l')}")
def net_rectangle_scan(spark, sf_dir):
    return rect_result(rects.net_rectangles(*drawn(planted(spark, sf_dir, src.p_lineitem)[0]), LIMITS, engine="sql"))


@query(ORACLE_SQL["net_rectangle_scan"])
def net_rectangle_scan_arrow(spark, sf_dir):
    return rect_result(rects.net_rectangles(*drawn(planted(spark, sf_dir, src.p_lineitem)[0]), LIMITS, engine="arrow"))


@query(f"""with {planted_sql('p_lineitem')}, {draws_sql()}, {AXES_SQL} select sx::int sx, sy::int sy, sum(mc)::bigint m_cnt, sum(bc)::bigint b_cnt from (select (select count(*) filter (where v < s.x) + count(*) filter (where v <= s.x) from xs) sx, (select count(*) filter (where v < s.y) + count(*) filter (where v <= s.y) from ys) sy, mc, bc from sam s) group by all""")
def rectangle_slots(spark, sf_dir):
    return rects.slots(*drawn(planted(spark, sf_dir, src.p_lineitem)[0])).drop("rep")


# --- full-data baselines on a small whole table ---------------------------------------------------------

src.VIEWS_SQL["p_suppliers"] = f"select cast(s_suppkey as varchar) pid, (s_acctbal + 1000.0) / 11000.0 x, cast(s_nationkey as double) / 25.0 y, 1.0::double b, case when {unit_hash_sql('s_suppkey', chr(39) + 'sup' + chr(39))} < case when s_nationkey < 8 then 0.6 else 0.2 end then 1.0 else 0.0 end m from supplier"


def p_suppliers(spark, sf_dir):
    s = src.table(spark, sf_dir, "supplier")
    rate = F.when(F.col("s_nationkey") < 8, 0.6).otherwise(0.2)
    return src.as_points(s, "s_suppkey", (F.col("s_acctbal") + 1000.0) / 11000.0, F.col("s_nationkey") / 25.0, "1", F.when(unit_hash(F.col("s_suppkey"), "sup") < rate, 1).otherwise(0))


@query(f"with {view_sql('p_suppliers')}, {draws_sql(whole=True)}, {sweep_sql()}, {best_sql('select * from states', 'i::bigint i, j::bigint j, kind', 'i, j, omega, kind')}")
def full_disk_scan(spark, sf_dir):
    return sweep_result(baselines.full_data_disks(p_suppliers(spark, sf_dir), LIMITS, engine="arrow"))


@query(f"with {view_sql('p_suppliers')}, {draws_sql(whole=True)}, {SAMPLE_PLACES}, {best_sql(CENTRED_STATES.format(centres='places'), 'c::bigint c, round(radius2, 9) radius2', 'c, radius2')}")
def full_centred_scan(spark, sf_dir):
    return centred_result(baselines.full_data_centred_disks(p_suppliers(spark, sf_dir), LIMITS))


@query(f"with {view_sql('p_suppliers')}, {draws_sql(whole=True)}, {AXES_SQL}, {best_sql(RECT_STATES, RECT_COLUMNS, 'i, j, k, l')}")
def full_rectangle_scan(spark, sf_dir):
    return rect_result(baselines.full_data_rectangles(p_suppliers(spark, sf_dir), LIMITS, engine="arrow"))


# --- grid ----------------------------------------------------------------------------------------------

G = 8
CELLS = f"cells as (select least(greatest(floor(x / 1.0 * {G}), 0), {G - 1})::int gx, least(greatest(floor(y / 1.0 * {G}), 0), {G - 1})::int gy, sum(m) m, sum(b) b from pts group by 1, 2), tot as (select sum(m) ms, sum(b) bs from cells)"
GRID_LIMITS = Bounds(0.02, 0.02)
GRID_STATES = f"select r1.range i, r2.range j, r3.range k, r4.range l, sum(cells.m) m_cnt, sum(cells.b) b_cnt from range({G}) r1, range({G}) r2, range({G}) r3, range({G}) r4, cells where r1.range <= r2.range and r3.range <= r4.range and gx between r1.range and r2.range and gy between r3.range and r4.range group by all"
UNIT = (0.0, 1.0, 0.0, 1.0)


@query(f"with {view_sql('p_events')}, {CELLS} select gx, gy, round(m, 6) m, round(b, 6) b from cells")
def grid_cells(spark, sf_dir):
    return grid.grid_cells(src.p_events(spark, sf_dir), G, UNIT).select("gx", "gy", F.round("m", 6).alias("m"), F.round("b", 6).alias("b"))


GRID_SQL = f"with {view_sql('p_events')}, {CELLS}, {best_sql(GRID_STATES, 'i::bigint gx_lo, j::bigint gx_hi, k::bigint gy_lo, l::bigint gy_hi', 'i, j, k, l', GRID_LIMITS)}"
# The search may meet another range of the same score first, so only the score is compared.
GRID_PHI = f"select phi from ({GRID_SQL})"


def grid_result(spark, found):
    return spark.createDataFrame([(float(found.phi),)], "phi double")


@query(GRID_PHI)
def grid_exhaustive_scan(spark, sf_dir):
    return grid_result(spark, grid.grid_rectangles(src.p_events(spark, sf_dir), G, GRID_LIMITS, UNIT, "exhaustive")[0])


@query(GRID_PHI)
def grid_bnb_scan(spark, sf_dir):
    return grid_result(spark, grid.grid_rectangles(src.p_events(spark, sf_dir), G, GRID_LIMITS, UNIT)[0])


@query()
def grid_bnb_effort(spark, sf_dir):
    found, _ = grid.grid_rectangles(src.p_events(spark, sf_dir), 16, GRID_LIMITS, UNIT)
    return spark.createDataFrame([(float(found.phi), found.expanded, found.pruned)], "phi double, expanded long, pruned long")


def partition_search(spark, sf_dir):
    s = sampling.two_level(planted(spark, sf_dir)[0], N, S)
    return grid.net_partition(s.net, s.sample, LIMITS)


SLOT_STATES = """select a.v i, b.v j, c.v k, d.v l, sum(mc) m_cnt, sum(bc) b_cnt from (select distinct sx v from sl) a join (select distinct sx v from sl) b on a.v <= b.v,
    (select distinct sy v from sl) c join (select distinct sy v from sl) d on c.v <= d.v join sl on sx between a.v and b.v and sy between c.v and d.v group by all"""


@query(f"""select phi from (with {planted_sql('p_orders')}, {draws_sql()}, {AXES_SQL}, sl as materialized (select sx, sy, sum(mc) mc, sum(bc) bc from
    (select (select count(*) filter (where v < s.x) + count(*) filter (where v <= s.x) from xs) sx, (select count(*) filter (where v < s.y) + count(*) filter (where v <= s.y) from ys) sy, mc, bc from sam s) group by 1, 2),
    {best_sql(SLOT_STATES, 'i', 'i, j, k, l')})""")
def net_partition_scan(spark, sf_dir):
    return grid_result(spark, partition_search(spark, sf_dir))


@query()
def net_partition_effort(spark, sf_dir):
    found = partition_search(spark, sf_dir)
    return spark.createDataFrame([(float(found.phi), found.expanded, found.pruned)], "phi double, expanded long, pruned long")


PLANES = rects.tangents(32, LIMITS)


@query(f"""with {planted_sql('p_orders')}, {draws_sql()}, {AXES_SQL}, st as materialized ({RECT_STATES}), plane(t, ga, gb) as (values {', '.join(f'({t}, {p[0]!r}::double, {p[1]!r}::double)' for t, p in enumerate(PLANES))}),
    pick as (select t, arg_max(struct_pack(m := m_cnt, b := b_cnt), ga * m_cnt::double / ms + gb * b_cnt::double / bs) r from st, plane, tot group by t),
    sc as materialized (select r.m::double / ms m_frac, r.b::double / bs b_frac from pick, tot)
    select (select max(round({phi_poisson_sql('m_frac', 'b_frac')}, 9)) from sc where {LIMITS.sql('m_frac', 'b_frac')}) phi, (select count(*) from sc where not {LIMITS.sql('m_frac', 'b_frac')})::bigint outside""")
def linearised_scan(spark, sf_dir):
    """Score of the best plane's rectangle and planes whose optimum is not admissible; rectangles of equal counts are interchangeable."""
    return rects.linearised_rectangles(*drawn(planted(spark, sf_dir)[0]), LIMITS, len(PLANES)).select("phi", "outside")


# --- given regions ----------------------------------------------------------------------------------------


def given_sql(grouping: str, keys: str) -> str:
    m, b = "m_in / m_all", "b_in / b_all"
    return f"""with p as ({src.VIEWS_SQL['r_customer']}), t as (select sum(m) m_all, sum(b) b_all from p), g as (select {keys}, sum(m) m_in, sum(b) b_in from p group by {grouping})
    select {keys}, m_in, b_in, round({m}, 9) m_frac, round({b}, 9) b_frac, round(case when {b} >= 1 then 0 when {m} = 0 then -ln(1.0 - {b}) else ({m}) * ln(({m}) / ({b})) + case when {m} >= 1 then 0 else (1.0 - {m}) * ln((1.0 - {m}) / (1.0 - {b})) end end, 9) phi from g, t"""


def given(spark, sf_dir, keys, how):
    out = baselines.predefined_regions(src.r_customer(spark, sf_dir), keys, how)
    return out.select(*keys, "m_in", "b_in", r9(F.col("m_frac"), "m_frac"), r9(F.col("b_frac"), "b_frac"), r9(F.col("phi"), "phi"))


@query(given_sql("n_name", "n_name"))
def regions_by_nation(spark, sf_dir):
    return given(spark, sf_dir, ["n_name"], "group")


@query(given_sql("rollup (r_name, n_name)", "r_name, n_name"))
def regions_rollup(spark, sf_dir):
    return given(spark, sf_dir, ["r_name", "n_name"], "rollup")


@query(given_sql("cube (r_name, n_name)", "r_name, n_name"))
def regions_cube(spark, sf_dir):
    return given(spark, sf_dir, ["r_name", "n_name"], "cube")


@query(f"""with t as (select sum(m) big_c, sum(b) big_n from ({src.VIEWS_SQL['r_customer']})), g as (select n_name, sum(m) c, sum(b) n from ({src.VIEWS_SQL['r_customer']}) group by 1)
    select n_name, round(case when c > big_c * n / big_n then c * ln(c / (big_c * n / big_n)) + big_c * n / big_n - c else 0 end, 7) expectation_poisson,
      round(case when c > 0 and big_c > c then c * ln(c / n) + (big_c - c) * ln((big_c - c) / (big_n - n)) - big_c * ln(big_c / big_n) else 0 end, 7) exponential,
      round(0.5 * n * (big_n - n) / big_n * pow(c / n - (big_c - c) / (big_n - n), 2), 7) gaussian from g, t""")
def score_variants(spark, sf_dir):
    p = src.r_customer(spark, sf_dir)
    g = p.groupBy("n_name").agg(F.sum("m").alias("m_in"), F.sum("b").alias("b_in")).crossJoin(F.broadcast(p.agg(F.sum("m").alias("m_all"), F.sum("b").alias("b_all"))))
    out = baselines.score_variants(g)
    return out.select("n_name", *[F.round(c, 7).alias(c) for c in ("expectation_poisson", "exponential", "gaussian")])


def xlog_sql(a: str, share: str) -> str:
    return f"case when {a} <= 0 then 0 else {a} * ln(greatest({share}, 1e-300)) end"


def rates_sql(a: str, k: str) -> str:
    return f"({xlog_sql(a, f'{a} / {k}')} + {xlog_sql(f'({k} - {a})', f'1 - {a} / {k}')})"


@query(f"""with t as (select sum(m) big_c, sum(b) big_n from ({src.VIEWS_SQL['r_customer']})), g as (select n_name, sum(m) c, sum(b) n from ({src.VIEWS_SQL['r_customer']}) group by 1)
    select n_name, round({rates_sql('c', 'n')} + {rates_sql('(big_c - c)', '(big_n - n)')} - {rates_sql('big_c', 'big_n')}, 7) bernoulli,
      round(case when c > 0 and big_c > c and big_n > n then n * ln(n / c) + (big_n - n) * ln((big_n - n) / (big_c - c)) - big_n * ln(big_n / big_c) else 0 end, 7) gamma from g, t""")
def score_variants_all(spark, sf_dir):
    """The two further models that ``score_variants`` does not list."""
    p = src.r_customer(spark, sf_dir)
    g = p.groupBy("n_name").agg(F.sum("m").alias("m_in"), F.sum("b").alias("b_in")).crossJoin(F.broadcast(p.agg(F.sum("m").alias("m_all"), F.sum("b").alias("b_all"))))
    return baselines.score_variants(g).select("n_name", F.round("bernoulli", 7).alias("bernoulli"), F.round("gamma", 7).alias("gamma"))


# --- significance -------------------------------------------------------------------------------------------


def rep_states(kind: str) -> str:
    """States of all replicates: rep, m_cnt, b_cnt, of the net-centred disks or the net rectangles."""
    if kind == "rect":
        return """select a.rep rep, a.v x1, b.v x2, c.v y1, d.v y2, coalesce(sum(s.mc), 0) m_cnt, coalesce(sum(s.bc), 0) b_cnt from (select distinct rep, x v from netp) a join (select distinct rep, x v from netp) b on b.rep = a.rep and a.v <= b.v
            join (select distinct rep, y v from netp) c on c.rep = a.rep join (select distinct rep, y v from netp) d on d.rep = a.rep and c.v <= d.v join sam s on s.rep = a.rep and s.x between a.v and b.v and s.y between c.v and d.v group by all"""
    return """select c.rep rep, c.k c, d.d2 radius2, sum(e.mc) m_cnt, sum(e.bc) b_cnt from net c
        join (select c2.rep, c2.k, (s.x - c2.x) * (s.x - c2.x) + (s.y - c2.y) * (s.y - c2.y) d2 from net c2 join sam s on s.rep = c2.rep group by 1, 2, 3) d on d.rep = c.rep and d.k = c.k
        join sam e on e.rep = c.rep and (e.x - c.x) * (e.x - c.x) + (e.y - c.y) * (e.y - c.y) <= d.d2 group by 1, 2, 3"""


def null_tail(reps: int, limits: Bounds, kind: str = "centred") -> str:
    """CTE nulls (rep, phi) from netp and sam."""
    return f"""net as (select rep, x, y, row_number() over (partition by rep order by pid) k from (select rep, x, y, min(pid) pid from netp group by 1, 2, 3)),
    tot as (select rep, sum(mc) ms, sum(bc) bs from sam group by 1),
    sc as (select t.rep, m_cnt::double / ms m_frac, b_cnt::double / bs b_frac from ({rep_states(kind)}) t join tot on tot.rep = t.rep),
    top as (select rep, max(round({phi_poisson_sql('m_frac', 'b_frac')}, 9)) phi from sc where {limits.sql('m_frac', 'b_frac')} group by 1),
    nulls as (select range::int rep, coalesce(phi, 0.0) phi from range({reps}) left join top on top.rep = range)"""


def fresh_sql(n: int, s: int, reps: int, limits: Bounds, measured: str = "(select count(*) from pts where m > 0)", salt: str = "null", kind: str = "centred") -> str:
    """CTE nulls from fresh draws of point numbers; sizes must not exceed the measured points."""
    n_m, n_b, s_m, s_b = sampling.split_sizes(n, s, 0.5)

    def drawn(role: str, k: int) -> str:
        number = f"floor({unit_hash_sql('j', f"concat('{role}{salt}:', cast(rep as varchar))")} * (select count(*) from pts))::bigint"
        return f"select rep, '{role}' as role, idx, row_number() over (partition by rep order by j) - 1 k from (select rep, {number} idx, min(j) j from (select a.range rep, b.range j from range({reps}) a, range({6 * k // 5 + 61}) b) group by 1, 2) qualify k < {k}"

    uniform = unit_hash_sql("j", f"concat('fo{salt}:', cast(rep as varchar))")
    return f"""num as materialized (select pid, x, y, row_number() over (order by {u('index' + salt)}, pid) - 1 idx from pts),
    lap as (select rep, list_reduce(list(({uniform}) * (big - j) order by j), lambda h, v: h + case when v < {s_m} - h then 1 else 0 end, 0.0::double) h
      from (select a.range rep, b.range j, {measured}::double big from range({reps}) a, range({n_m}) b) group by 1),
    placed as materialized (select d.rep, role, k, pid, x, y, {s_m} - h::bigint as first_net from ({drawn('fm', n_m + s_m)} union all {drawn('fs', s_b)} union all {drawn('fn', n_b)}) d join num on num.idx = d.idx join lap on lap.rep = d.rep),
    netp as (select distinct rep, pid, x, y from placed where role = 'fn' or (role = 'fm' and k >= first_net and k < first_net + {n_m})),
    sam as materialized (select rep, x, y, sum(case when role = 'fm' then 1 else 0 end)::bigint mc, sum(case when role = 'fs' then 1 else 0 end)::bigint bc from placed where role = 'fs' or (role = 'fm' and k < {s_m}) group by 1, 2, 3),
    {null_tail(reps, limits, kind)}"""


def null_sql(label: str, n: int = 8, s: int = 60, reps: int = T, kind: str = "centred") -> str:
    """Null scores: rep, phi. ``label``: SQL of the relabelled points (rep, pid, x, y, m)."""
    n_m, n_b, s_m, s_b = sampling.split_sizes(n, s, 0.5)

    def ranked(name: str, k: int, measured: bool) -> str:
        key = unit_hash_sql("pid", f"concat('{name}null:', cast(rep as varchar))")
        return f"select rep, pid, x, y from (select *, row_number() over (partition by rep order by {key}, pid) rk from lab {'where m > 0' if measured else ''}) where rk <= {k}"

    return f"""reps as (select range::int rep from range({reps})), lab as materialized ({label}),
    netp as (select distinct * from ({ranked('nm', n_m, True)} union all {ranked('nb', n_b, False)})),
    sam as materialized (select rep, x, y, sum(mc)::bigint mc, sum(bc)::bigint bc from (select *, 1 mc, 0 bc from ({ranked('sm', s_m, True)}) union all select *, 0, 1 from ({ranked('sb', s_b, False)})) group by 1, 2, 3),
    {null_tail(reps, LIMITS, kind)}"""


PERMUTED = f"""select rep, pid, x, y, case when row_number() over (partition by rep order by {unit_hash_sql('pid', "concat('permnull:', cast(rep as varchar))")}, pid) <= (select sum(m) from pts) then 1.0 else 0.0 end m from pts, reps"""
RATED = f"""select rep, pid, x, y, case when {unit_hash_sql('pid', "concat('ratenull:', cast(rep as varchar))")} < {P} then 1.0 else 0.0 end m from pts, reps"""


@query(f"with {planted_sql('p_orders')}, {null_sql(PERMUTED)} select rep, phi from nulls")
def null_permute(spark, sf_dir):
    pts = planted(spark, sf_dir)[0]
    return significance.null_distribution("net_centred_disks", significance.null_permute(pts, T, 8, 60), T, LIMITS)


@query(f"with {planted_sql('p_orders')}, {null_sql(RATED)} select rep, phi from nulls")
def null_rate(spark, sf_dir):
    pts = planted(spark, sf_dir)[0]
    return significance.null_distribution("net_centred_disks", significance.null_rate(pts, T, 8, 60, P), T, LIMITS)


@query(f"with {planted_sql('p_orders')}, {null_sql(RATED)} select phi eta from (select phi, row_number() over (order by phi, rep) k from nulls) where k = ceil(0.95 * {T} - 1e-9)")
def critical_value(spark, sf_dir):
    pts = planted(spark, sf_dir)[0]
    null = significance.null_distribution("net_centred_disks", significance.null_rate(pts, T, 8, 60, P), T, LIMITS)
    return significance.critical_value(null)


@query(f"with {view_sql('p_lineitem')}, {fresh_sql(8, 60, T, LIMITS)} select rep, phi from nulls")
def null_pool(spark, sf_dir):
    """Null scores from fresh draws of point numbers: no row per point and replicate."""
    pts = src.p_lineitem(spark, sf_dir)
    return significance.null_distribution("net_centred_disks", sampling.null_fresh(pts, T, 8, 60, "null"), T, LIMITS)


def test_row(spark, t):
    eps = 0.005
    return spark.createDataFrame([(float(t.phi), float(t.eta), round(t.beaten, 9), round(t.p_value, 9), bool(t.significant), theory.conservative_reject(t.phi, t.eta, eps))], "phi double, eta double, beaten double, p_value double, significant boolean, conservative boolean")


def test_sql(nulls: str, observed: str, reps: int) -> str:
    """Decision columns from the CTE nulls and a query of the observed best row."""
    return f"""with {nulls}, obs as ({observed}), j as (select o.phi, (select phi from (select phi, row_number() over (order by phi) k from nulls) where k = ceil(0.95 * {reps} - 1e-9)) eta, (select count(*) from nulls n where n.phi < o.phi) below from obs o)
    select phi, eta, round(below / {reps}.0::double, 9) beaten, round((1 + {reps} - below) / ({reps} + 1.0)::double, 9) p_value, below / {reps}.0::double > 0.95 significant, phi > eta + 0.005 conservative from j"""


TEST_REPS = 39
CENTRED_OBSERVED = f"with {draws_sql()}, {best_sql(CENTRED_STATES.format(centres='net'), 'c, radius2', 'c, radius2')}"


@query(test_sql(f"{planted_sql('p_orders')}, {null_sql(RATED, N, S, TEST_REPS)}", CENTRED_OBSERVED, TEST_REPS))
def significance_rate(spark, sf_dir):
    return test_row(spark, significance.significance_test(planted(spark, sf_dir)[0], "net_centred_disks", N, S, LIMITS, reps=TEST_REPS, null="rate", p=P))


@query(test_sql(f"{planted_sql('p_orders')}, {null_sql(PERMUTED, N, S, TEST_REPS, 'rect')}", f"with {draws_sql()}, {AXES_SQL}, {best_sql(RECT_STATES, 'i, j, k, l', 'i, j, k, l')}", TEST_REPS))
def significance_permute(spark, sf_dir):
    return test_row(spark, significance.significance_test(planted(spark, sf_dir)[0], "net_rectangles", N, S, LIMITS, reps=TEST_REPS, null="permute"))


@query(test_sql(f"{planted_sql('p_lineitem')}, {fresh_sql(N, S, 99, LIMITS)}", CENTRED_OBSERVED, 99))
def significance_fresh(spark, sf_dir):
    return test_row(spark, significance.significance_test(planted(spark, sf_dir, src.p_lineitem)[0], "net_centred_disks", N, S, LIMITS, reps=99, null="fresh"))


@query()
def significance_defaults(spark, sf_dir):
    """The test at the default sizes and signal, with 999 replicates: n = 100, s = 4000, q = .08."""
    pts = planted(spark, sf_dir, src.p_lineitem, q=0.08)[0]
    return test_row(spark, significance.significance_test(pts, "net_centred_disks", 100, 4000, workloads.SMALL, reps=999))


def curve_sql(configs: list, reps: int, name: str) -> str:
    """Power rows of the net-centred scan on p_orders: one block of CTEs a configuration, one null for all."""
    c0 = configs[0]
    null_pts = f"pts as materialized (select pid, x, y, b, case when {u('labelnull')} < {c0.p} then 1.0 else 0.0 end m from ({src.VIEWS_SQL['p_orders']}))"
    parts = []
    for i, c in enumerate(configs):
        n_m, n_b, s_m, s_b = sampling.split_sizes(c.n, c.s, 0.5)
        lab = planted_sql("p_orders", c.q, c.p, c.r, c.seed).replace(u(f"label{c.seed}"), u(f"label{c.seed}-{c.trial}"))
        found = f"(with {draws_sql(c.n, c.s, str(i))}, {best_sql(CENTRED_STATES.format(centres='net'), 'c, radius2', 'c, radius2', workloads.SMALL)})"
        parts.append(f"""select {c.value!r}::double "value", {c.trial} trial, phi, jaccard from (with {lab}, bst as ({found}),
            f as (select n.x fx, n.y fy, bst.radius2 fr from bst join (with {draws_sql(c.n, c.s, str(i))} select * from net) n on n.k = bst.c),
            flag as (select (x - fx) * (x - fx) + (y - fy) * (y - fy) <= fr a, (x - cx) * (x - cx) + (y - cy) * (y - cy) <= radius2 d from pts, f, disk)
            select (select phi from bst) phi, 1.0 - count(*) filter (where a and d) / count(*) filter (where a or d)::double jaccard from flag)""")
    return f"""with nl as materialized (with {null_pts}, {fresh_sql(c0.n, c0.s, reps, workloads.SMALL)} select phi from nulls), tr as materialized ({' union all '.join(parts)}),
    j as (select *, (select count(*) from nl where nl.phi < tr.phi) / {reps}.0::double > 0.95 sig from tr)
    select '{name}' workload, 'net_centred_disks' alg, 'q' param, "value", avg(case when sig and jaccard <= 0.4 then 1.0 else 0.0 end) as "power", avg(case when sig then 1.0 else 0.0 end) rejected, round(avg(jaccard), 9) jaccard from j group by 4"""


POWER = workloads.varied("q", [0.04, 0.08, 0.16, 0.3], 2, workloads.Config(n=24, s=600))
FALSE = workloads.varied("q", [0.04], 8, workloads.Config(n=16, s=300))


def curve_rows(spark, sf_dir, configs, reps):
    values = list(dict.fromkeys(c.value for c in configs))
    trials = len(configs) // len(values)
    out = workloads.power_curves(src.p_orders(spark, sf_dir), "q", values, trials, reps, ("net_centred_disks",), configs[0])
    return out.withColumn("jaccard", F.round("jaccard", 9))


@query(curve_sql(POWER, 59, "power_q"))
def power_curve_q(spark, sf_dir):
    return curve_rows(spark, sf_dir, POWER, 59)


@query(curve_sql(FALSE, 59, "power_q"))
def fpr_curve(spark, sf_dir):
    return curve_rows(spark, sf_dir, FALSE, 59)


# --- measures -------------------------------------------------------------------------------------------------


def hashed_regions(points: DataFrame, k: int) -> list[Region]:
    """k rectangles spanned by pairs of hashed points."""
    rows = points.withColumn("u", unit_hash("pid", "regions")).orderBy("u", "pid").limit(2 * k).collect()
    return [Region("rect", x_lo=min(a["x"], b["x"]), x_hi=max(a["x"], b["x"]), y_lo=min(a["y"], b["y"]), y_hi=max(a["y"], b["y"])) for a, b in zip(rows[::2], rows[1::2])]


REGIONS_SQL = f"""hr as (select x, y, row_number() over (order by {u('regions')}, pid) - 1 k from pts),
    reg as (select (a.k // 2)::int region, least(a.x, b.x) x_lo, greatest(a.x, b.x) x_hi, least(a.y, b.y) y_lo, greatest(a.y, b.y) y_hi from hr a join hr b on b.k = a.k + 1 where a.k % 2 = 0 and a.k < 20),
    full_share as (select region, count(*) filter (where x between x_lo and x_hi and y between y_lo and y_hi) / (select count(*) from pts)::double f from reg, pts group by 1)"""


@query(f"""with {view_sql('p_orders')}, {REGIONS_SQL}, sm as (select * from pts order by {u('disc')}, pid limit {S}),
    s_share as (select region, count(*) filter (where x between x_lo and x_hi and y between y_lo and y_hi) / (select count(*) from sm)::double g from reg, sm group by 1)
    select f.region, round(f, 9) "full", round(g, 9) sampled, round(abs(f - g), 9) difference, round(abs(f - g) / greatest(0.05, f), 9) relative from full_share f join s_share s on s.region = f.region""")
def sample_discrepancy(spark, sf_dir):
    p = src.p_orders(spark, sf_dir)
    out = measures.sample_discrepancy(p, sampling.draw(p, S, "disc"), hashed_regions(p, 10), 0.05)
    return out.select("region", *[r9(F.col(c), c) for c in ("full", "sampled", "difference", "relative")])


@query(f"""with {view_sql('p_orders')}, {REGIONS_SQL}, nt as (select * from pts order by {u('miss')}, pid limit {N}),
    h as (select region, count(*) filter (where x between x_lo and x_hi and y between y_lo and y_hi) c from reg, nt group by 1)
    select round(coalesce(max(f), 0), 9) miss from full_share f join h on h.region = f.region where c = 0""")
def net_miss(spark, sf_dir):
    p = src.p_orders(spark, sf_dir)
    return spark.createDataFrame([(round(float(measures.net_miss(p, sampling.draw(p, N, "miss"), hashed_regions(p, 10))), 9),)], "miss double")


@query(f"""with {view_sql('p_orders')}, {REGIONS_SQL}, nt as (select * from pts order by {u('cover')}, pid limit 60),
    shape as (select r.region, any_value(r.x_lo) x_lo, any_value(r.x_hi) x_hi, any_value(r.y_lo) y_lo, any_value(r.y_hi) y_hi, min(n.x) e1, max(n.x) e2, min(n.y) e3, max(n.y) e4 from reg r left join nt n on n.x between r.x_lo and r.x_hi and n.y between r.y_lo and r.y_hi group by 1)
    select region, round(count(*) filter (where (x between x_lo and x_hi and y between y_lo and y_hi) <> coalesce(x between e1 and e2 and y between e3 and e4, false)) / count(*)::double, 9) error from shape, pts group by 1""")
def coverage_error_rect(spark, sf_dir):
    p = src.p_orders(spark, sf_dir)
    return measures.coverage_error(p, sampling.draw(p, 60, "cover"), hashed_regions(p, 10)).select("region", r9(F.col("error"), "error"))


@query()
def coverage_error_disk(spark, sf_dir):
    p = src.p_orders(spark, sf_dir)
    regions = [Region("disk", (r.x_lo + r.x_hi) / 2, (r.y_lo + r.y_hi) / 2, 0.04) for r in hashed_regions(p, 6)]
    return measures.coverage_error(p, sampling.draw(p, 60, "cover"), regions)


@query(f"""with {view_sql('p_orders')}, {REGIONS_SQL}, hit as (select r1.region a, r2.region b, count(*) filter (where i1 and i2) bo, count(*) filter (where i1 or i2) ei from
    (select *, x between x_lo and x_hi and y between y_lo and y_hi i1 from reg, pts) r1 join (select region, pid p2, x between x_lo and x_hi and y between y_lo and y_hi i2 from reg, pts) r2 on r1.pid = r2.p2 and r1.region < r2.region where r1.region < 4 and r2.region < 4 group by 1, 2)
    select a, b, round(case when ei = 0 then 0 else 1.0 - bo / ei::double end, 9) jaccard from hit""")
def jaccard_pairs(spark, sf_dir):
    p = src.p_orders(spark, sf_dir)
    regions = hashed_regions(p, 10)[:4]
    ids = [(a, b) for a in range(4) for b in range(a + 1, 4)]
    d = workloads.jaccard_many(p, [(regions[a], regions[b]) for a, b in ids])
    return spark.createDataFrame([(a, b, float(v)) for (a, b), v in zip(ids, d)], "a int, b int, jaccard double").select("a", "b", r9(F.col("jaccard"), "jaccard"))


@query(f"""with {planted_sql('p_lineitem')}, {draws_sql(40, 1000)}, states as ({CENTRED_STATES.format(centres='net')}), bst as (with {best_sql('select * from states', 'c, radius2', 'c, radius2')}),
    f as (select n.x fx, n.y fy, bst.radius2 fr from bst join net n on n.k = bst.c), flag as (select (x - fx) * (x - fx) + (y - fy) * (y - fy) <= fr a, (x - cx) * (x - cx) + (y - cy) * (y - cy) <= radius2 d from pts, f, disk)
    select round(1.0 - count(*) filter (where a and d) / count(*) filter (where a or d)::double, 9) jaccard from flag""")
def jaccard_found_vs_planted(spark, sf_dir):
    pts, region = planted(spark, sf_dir, src.p_lineitem)
    row = disks.net_centred_disks(*drawn(pts, 40, 1000), LIMITS).first()
    return spark.createDataFrame([(round(measures.jaccard_distance(pts, disks.region_of(row) if row else None, region), 9),)], "jaccard double")


STABLE_CUTS = [0.2 + i / 50 for i in range(30)]


@query(f"""with {shares_sql(STABLE_CUTS)}, g as (select a.k i, c.k j, a.m, c.b from sh a, sh c), d as (select *, least(m + 0.01, 0.8) m2, least(b + 0.01, 0.8) b2 from g),
    v as (select i, j, m, b, m * ln(m / b) + (1 - m) * ln((1 - m) / (1 - b)) p1, m2 * ln(m2 / b2) + (1 - m2) * ln((1 - m2) / (1 - b2)) p2 from d)
    select i::int i, j::int j, round(m, 9) m, round(b, 9) b, round(abs(p1 - p2), 9) change, abs(p1 - p2) <= 0.01 * ln(1 / (0.15 * 0.15)) + 0.01 / 0.15 "within" from v""")
def stability_check(spark, sf_dir):
    """Change of the score when the shares of the orders before two dates move a little, against its bound."""
    sh = cut(axis_shares(src.p_orders(spark, sf_dir), STABLE_CUTS))
    g = sh.select(F.col("k").alias("i"), "m").crossJoin(F.broadcast(sh.select(F.col("k").alias("j"), "b")))
    m2, b2 = F.least(F.col("m") + 0.01, F.lit(0.8)), F.least(F.col("b") + 0.01, F.lit(0.8))
    change = F.abs(phi_poisson(F.col("m"), F.col("b")) - phi_poisson(m2, b2))
    return g.select("i", "j", r9(F.col("m"), "m"), r9(F.col("b"), "b"), r9(change, "change"), (change <= theory.stability_bound(0.01, 0.01, 0.15, 0.15)).alias("within"))


RING_H, RING_LEVEL = 0.02, (Q + P) / 2
CURVE_SQL = f"""{planted_sql('p_orders')}, cv as materialized (select (floor(sqrt((x - cx) * (x - cx) + (y - cy) * (y - cy)) * 100) + 0.5) / 100.0::double x, avg(m) y from pts, disk group by 1),
    sm as (select a.x, a.y, sum(exp(-0.5 * pow((a.x - b.x) / {RING_H}, 2)) * b.y) / sum(exp(-0.5 * pow((a.x - b.x) / {RING_H}, 2))) smooth from cv a, cv b group by 1, 2)"""


def curve(spark, sf_dir):
    """Measured share of the planted orders by their distance from the planted centre, in rings of 0.01."""
    pts, region = planted(spark, sf_dir)
    dx, dy = F.col("x") - region.cx, F.col("y") - region.cy
    ring = (F.floor(F.sqrt(dx * dx + dy * dy) * 100) + F.lit(0.5)) / F.lit(100.0)
    return cut(pts.select(ring.alias("x"), "m").groupBy("x").agg(F.avg("m").alias("y")))


@query(f"with {CURVE_SQL} select round(x, 9) x, round(smooth, 9) smooth from sm")
def smooth_curve(spark, sf_dir):
    return smoothing.kernel_smooth(curve(spark, sf_dir), "x", "y", RING_H).select(r9(F.col("x"), "x"), r9(F.col("smooth"), "smooth"))


@query(f"with {CURVE_SQL}, l as (select x, smooth, lag(x) over (order by x) x0, lag(smooth) over (order by x) s0 from sm) select round(x0 + ({RING_LEVEL} - s0) / (smooth - s0) * (x - x0), 8) \"at\", smooth > {RING_LEVEL} rising from l where (s0 > {RING_LEVEL} and smooth <= {RING_LEVEL}) or (s0 <= {RING_LEVEL} and smooth > {RING_LEVEL})")
def curve_crossing(spark, sf_dir):
    """Where the share falls through the middle of the planted rates: the edge of the region."""
    return smoothing.crossing(smoothing.kernel_smooth(curve(spark, sf_dir), "x", "y", RING_H), RING_LEVEL).select(F.round("at", 8).alias("at"), "rising")


@query(f"with {CURVE_SQL} select round(avg(abs(y - smooth)), 9) residual from sm")
def curve_residual(spark, sf_dir):
    return smoothing.mean_abs_residual(smoothing.kernel_smooth(curve(spark, sf_dir), "x", "y", RING_H)).select(r9(F.col("residual"), "residual"))


# --- variants -----------------------------------------------------------------------------------------------


@query(f"with {planted_sql('p_orders', q=0.02, p=0.16)}, {draws_sql()}, {best_sql(CENTRED_STATES.format(centres='net'), 'c::bigint c, round(radius2, 9) radius2', 'c, radius2', direction='low')}")
def direction_low_scan(spark, sf_dir):
    return centred_result(disks.net_centred_disks(*drawn(planted(spark, sf_dir, q=0.02, p=0.16)[0]), LIMITS, direction="low"))


@query(f"with {view_sql('p_orders')}, {draws_sql()}, {best_sql(CENTRED_STATES.format(centres='net'), 'c::bigint c, round(radius2, 9) radius2', 'c, radius2', Bounds(0.499, 0.499))}")
def admissible_none(spark, sf_dir):
    return centred_result(disks.net_centred_disks(*drawn(src.p_orders(spark, sf_dir)), Bounds(0.499, 0.499)))


@query(f"with {view_sql('p_lineitem_w')} select round(sum(case when x between 0.2 and 0.5 and y between 0.1 and 0.6 then m else 0 end) / sum(m), 9) m_frac, round(sum(case when x between 0.2 and 0.5 and y between 0.1 and 0.6 then b else 0 end) / sum(b), 9) b_frac from pts")
def weighted_fractions(spark, sf_dir):
    p = src.p_lineitem(spark, sf_dir, True)
    return score.fractions(p, Region("rect", x_lo=0.2, x_hi=0.5, y_lo=0.1, y_hi=0.6).member()).select(r9(F.col("m_frac"), "m_frac"), r9(F.col("b_frac"), "b_frac"))


def weighted_draws_sql(n: int = N, s: int = S, salt: str = "0") -> str:
    """The CTEs of draws_sql with draws in proportion to the weights."""
    n_m, n_b, s_m, s_b = sampling.split_sizes(n, s, 0.5)
    take = {k: f"select pid, x, y from pts where {w} > 0 order by -ln(greatest({u(k + salt)}, 1e-300)) / {w}, pid limit {size}" for k, size, w in (("nm", n_m, "m"), ("nb", n_b, "b"), ("sm", s_m, "m"), ("sb", s_b, "b"))}
    return f"""netp as (select distinct * from (select * from ({take['nm']}) union all select * from ({take['nb']}))),
    net as (select x, y, row_number() over (order by pid) k from (select x, y, min(pid) pid from netp group by x, y)),
    samp as (select pid, x, y, sum(mc)::bigint mc, sum(bc)::bigint bc from (select *, 1 mc, 0 bc from ({take['sm']}) union all select *, 0, 1 from ({take['sb']})) group by pid, x, y),
    sam as (select x, y, sum(mc)::bigint mc, sum(bc)::bigint bc from samp group by x, y),
    tot as (select sum(mc) ms, sum(bc) bs from sam)"""


@query(f"with {view_sql('p_lineitem_w')}, {weighted_draws_sql()}, {best_sql(CENTRED_STATES.format(centres='net'), 'c::bigint c, round(radius2, 9) radius2', 'c, radius2')}")
def weighted_scan(spark, sf_dir):
    """The net-centred scan of points whose b and m are quantities."""
    return centred_result(disks.net_centred_disks(*drawn(src.p_lineitem(spark, sf_dir, True)), LIMITS))


@query(f"with {planted_sql('p_orders')} select pid from pts, disk where abs(sqrt((x - cx) * (x - cx) + (y - cy) * (y - cy)) - sqrt(radius2)) <= 0.002")
def boundary_follow_up(spark, sf_dir):
    pts, region = planted(spark, sf_dir)
    return measures.boundary_points(pts, region, 0.002).select("pid")


NEAR = "(p.cx - f.cx) * (p.cx - f.cx) + (p.cy - f.cy) * (p.cy - f.cy) < (sqrt(p.radius2) + sqrt(f.radius2)) * (sqrt(p.radius2) + sqrt(f.radius2))"


@query(f"""with {planted_sql('p_orders')}, {draws_sql()}, sc as (select t.*, m_cnt::double / ms m_frac, b_cnt::double / bs b_frac from ({CENTRED_STATES.format(centres='net')}) t, tot),
    ok as (select c, radius2, round({phi_poisson_sql('m_frac', 'b_frac')}, 9) phi from sc where {LIMITS.sql('m_frac', 'b_frac')}),
    per as materialized (select x cx, y cy, o.radius2, o.phi from (select *, row_number() over (partition by c order by phi desc, radius2) place from ok) o join net on net.k = o.c where place = 1),
    f1 as materialized (select * from per order by phi desc, cx, cy, radius2 limit 1),
    f2 as materialized (select * from per p where not exists (select 1 from f1 f where {NEAR}) order by phi desc, cx, cy, radius2 limit 1),
    f3 as materialized (select * from per p where not exists (select 1 from (select * from f1 union all select * from f2) f where {NEAR}) order by phi desc, cx, cy, radius2 limit 1)
    select round(cx, 9) cx, round(cy, 9) cy, round(radius2, 9) radius2, phi from (select * from f1 union all select * from f2 union all select * from f3)""")
def top_disks(spark, sf_dir):
    """Runners-up whose disks do not overlap the better ones."""
    net, sample = drawn(planted(spark, sf_dir)[0])
    from scanspark.operators.common import best, scored

    per_centre = best(scored(disks.centred_states(net, sample), sample, LIMITS), ["radius2"], ["cx", "cy", "radius2"], ("rep", "c"))
    apart = lambda a, b: (a["cx"] - b["cx"]) ** 2 + (a["cy"] - b["cy"]) ** 2 < (math.sqrt(a["radius2"]) + math.sqrt(b["radius2"])) ** 2
    rows = measures.top_regions(per_centre, 3, apart, ties=("cx", "cy", "radius2"))
    found = spark.createDataFrame([(r["cx"], r["cy"], r["radius2"], r["phi"]) for r in rows], "cx double, cy double, radius2 double, phi double")
    return found.select(*[r9(F.col(c), c) for c in ("cx", "cy", "radius2")], "phi")


# --- surrounding operators ------------------------------------------------------------------------------------


@query("""select toxic, count(*)::bigint n, sum(n_chars)::bigint chars from documents d join labels l on d.doc_id = l.doc_id group by 1
    union all select -1, (select count(*) from documents where doc_id in (select doc_id from labels))::bigint, null union all select -2, (select count(*) from documents where doc_id not in (select doc_id from labels))::bigint, null""")
def input_joins(spark, sf_dir):
    d, lab = src.table(spark, sf_dir, "documents").select("doc_id", "n_chars"), src.table(spark, sf_dir, "labels").select("doc_id", "toxic")
    joined = d.join(lab, "doc_id").groupBy("toxic").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))
    other = lambda how, code: d.join(lab, "doc_id", how).agg(F.lit(code).alias("toxic"), F.count("*").alias("n"), F.lit(None).cast("long").alias("chars"))
    return joined.unionByName(other("left_semi", -1)).unionByName(other("left_anti", -2))


@query("""select o.o_orderkey, e.event_id from (select o_orderkey, o_custkey, date_diff('day', date '1995-01-01', cast(o_orderdate as date)) * 1080.0::double since from orders) o
    asof join (select user_id, event_id, epoch(ts) - epoch(timestamp '2024-01-01') since from events) e on e.user_id = o.o_custkey and o.since >= e.since""")
def input_asof(spark, sf_dir):
    """Latest event of the customer at or before each order, by time: order days are laid over the events' month."""
    from pyspark.sql import Window

    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    o = src.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k"), (day * F.lit(1080.0)).alias("at"), F.lit(1).alias("side"), F.col("o_orderkey").alias("id"))
    since = F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(1e6) - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))
    e = src.table(spark, sf_dir, "events").select(F.col("user_id").alias("k"), since.alias("at"), F.lit(0).alias("side"), F.col("event_id").alias("id"))
    w = Window.partitionBy("k").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = o.unionByName(e).withColumn("event_id", F.last(F.when(F.col("side") == 0, F.col("id")), ignorenulls=True).over(w))
    return last.where("side = 1 and event_id is not null").select(F.col("id").alias("o_orderkey"), "event_id")


@query(f"with {view_sql('p_orders')}, {draws_sql(40, 400)} select 'union' op, count(*)::bigint n from (select pid from netp union select pid from samp) union all select 'both', count(*)::bigint from (select pid from netp intersect select pid from samp) union all select 'net_only', count(*)::bigint from (select pid from netp except select pid from samp)")
def input_sets(spark, sf_dir):
    net, sample = drawn(src.p_orders(spark, sf_dir), 40, 400)
    a, b = net.select("pid"), sample.select("pid")
    count = lambda d, op: d.agg(F.lit(op).alias("op"), F.count("*").alias("n")).select("op", "n")
    return count(a.union(b).distinct(), "union").union(count(a.intersect(b), "both")).union(count(a.exceptAll(b).distinct(), "net_only"))


@query("select cast(json_extract_string(props, '$.k') as bigint) % 10 k, count(*)::bigint n, round(sum(value), 2) value from events group by 1")
def input_json(spark, sf_dir):
    e = src.table(spark, sf_dir, "events")
    return e.groupBy((F.get_json_object("props", "$.k").cast("long") % 10).alias("k")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("value"))


@query("select date_trunc('day', ts) \"start\", count(*)::bigint n, sum(case when event_type = 'error' then 1.0 else 0.0 end)::double m from events group by 1")
def stream_window_totals(spark, sf_dir):
    """The events replayed as a stream into daily windows; a far late row closes the last window."""
    import uuid

    schema = src.table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet")
    pts = stream.select(F.col("ts").cast("timestamp").alias("ts"), F.lit(1.0).alias("b"), F.when(F.col("event_type") == "error", 1.0).otherwise(0.0).alias("m"))
    totals = windows.window_totals(pts, late="1 hour")
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    found = totals.select("start", "n", "m")

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={batch_id}")

    found.writeStream.outputMode("update").option("checkpointLocation", f"{base}/state").foreachBatch(keep).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.option("basePath", f"{base}/out").parquet(f"{base}/out/batch=*")
    latest = rows.groupBy("start").agg(F.max_by(F.struct("n", "m"), "batch").alias("r"))
    return latest.select(F.col("start").cast("timestamp_ntz").alias("start"), "r.n", "r.m")


# --- workloads on the given tables ------------------------------------------------------------------------------


def _workload(name: str, f: Callable):
    QUERIES[name] = f


DEFAULTS = workloads.Config()  # n = 100, s = 4000, q = .08, p = .04, r = .05
CURVES = {
    "n": [10, 25, 50, 100, 150], "s": [500, 1000, 2000, 4000, 6000], "q": [0.04, 0.05, 0.06, 0.07, 0.08], "p": [0.02, 0.03, 0.04, 0.06, 0.08], "r": [0.01, 0.02, 0.03, 0.04, 0.05],
}
for _param, _values in CURVES.items():
    _workload(f"workload_jaccard_{_param}", lambda s, d, k=_param, v=_values: workloads.jaccard_curves(src.p_lineitem(s, d), k, v, 1, base=DEFAULTS))
_workload("workload_power_n", lambda s, d: workloads.power_curves(src.p_lineitem(s, d), "n", [25, 50, 100], 3, 99, ("net_centred_disks", "net_rectangles"), DEFAULTS))
for _param, _values in {"s": [500, 2000, 4000], "q": [0.04, 0.06, 0.08, 0.16], "p": [0.02, 0.04, 0.06], "r": [0.01, 0.03, 0.05]}.items():
    _workload(f"workload_power_{_param}", lambda s, d, k=_param, v=_values: workloads.power_curves(src.p_lineitem(s, d), k, v, 4, 99, ("net_centred_disks",), DEFAULTS))
_workload("workload_tied_sizes", lambda s, d: workloads.run_trials(src.p_lineitem(s, d), workloads.tied((16, 32, 64, 90)), workloads.FIVE, "tied_sizes"))
_workload("workload_runtime", lambda s, d: workloads.runtime(planted(s, d, src.p_lineitem)[0], [(25, 1000), (50, 2000), (100, 4000)]))
_workload("workload_time_to_tau", lambda s, d: s.createDataFrame([workloads.time_to_tau(src.p_lineitem(s, d), "net_rectangles", trials=2, most=64)]))
_workload("workload_grid", lambda s, d: workloads.grid_sweep(src.p_events(s, d, True), [4, 8, 16]))
_workload("workload_rare_labels", lambda s, d: workloads.separate_or_pooled(src.p_lineitem(s, d), [1]))


def _smoothed(spark, sf_dir):
    """A curve over q with its kernel regression, mean absolute residual and crossing of the closeness threshold."""
    rows = workloads.jaccard_curves(src.p_lineitem(spark, sf_dir), "q", [0.04 + 0.005 * k for k in range(17)], 1, ("net_centred_disks",), DEFAULTS)
    smooth = smoothing.kernel_smooth(rows.select(F.col("value").alias("x"), F.col("jaccard").alias("y")), "x", "y", 0.01)
    residual = smoothing.mean_abs_residual(smooth)
    return smooth.crossJoin(F.broadcast(residual)).select("x", "y", "smooth", "residual")


_workload("workload_smoothed_q", _smoothed)


def _by_points(spark, sf_dir):
    """Seconds to a close region and of the grid on hash prefixes of one table."""
    out = []
    whole = src.p_lineitem(spark, sf_dir)
    for share in (0.1, 1.0):
        pts = whole.where(unit_hash("pid", "prefix") < share).cache()
        n = pts.count()
        for alg in ("net_centred_disks", "net_rectangles"):
            got = workloads.time_to_tau(pts, alg, trials=2, most=64)
            out.append((alg, n, float(got["seconds"]), float(got["jaccard"])))
        for g, seconds, found in workloads.tuned_grid(pts, (8, 16, 32)):
            out.append((f"grid_bnb_rectangles g={g}", n, seconds, found))
        pts.unpersist()
    return spark.createDataFrame(out, "alg string, points long, seconds double, jaccard double")


_workload("workload_time_by_points", _by_points)


def _time_by_region_size(spark, sf_dir):
    """Seconds to a close region by planted share r."""
    pts = src.p_lineitem(spark, sf_dir)
    return spark.createDataFrame([{"r": r} | workloads.time_to_tau(pts, "net_centred_disks", r=r, trials=2, most=64) for r in (0.1, 0.05)])


def _independence(spark, sf_dir):
    """The same sample sizes on hash prefixes of one planted table: scan seconds and scores do not follow |X|."""
    whole, out = planted(spark, sf_dir, src.p_lineitem)[0], None
    for share in (0.1, 0.3, 1.0):
        pts = whole.where(unit_hash("pid", "prefix") < share)
        one = workloads.runtime(pts, [(50, 2000)], ("net_centred_disks", "net_rectangles")).withColumn("points", F.lit(pts.count()))
        out = one if out is None else out.unionByName(one)
    return out


PHI_SIZES = ((8, 40), (16, 80), (64, 400))


def phi_errors_sql() -> str:
    def best_phi(**draw) -> str:
        return f"(select phi from (with {draws_sql(**draw)}, {SAMPLE_PLACES}, {best_sql(CENTRED_STATES.format(centres='places'), 'c, radius2', 'c, radius2')}))"

    sampled = " union all ".join(f"select {n} n, {s} s, {best_phi(n=n, s=s)} found" for n, s in PHI_SIZES)
    return f"with {view_sql('p_suppliers')}, top as materialized (select {best_phi(whole=True)} phi), each as ({sampled}) select n, s, phi, round(abs(phi - coalesce(found, 0)), 9) error from each, top"


def _phi_errors(spark, sf_dir):
    """Difference between the maximum over all points and over growing samples."""
    pts = p_suppliers(spark, sf_dir)
    full = baselines.full_data_centred_disks(pts, LIMITS).first()["phi"]
    rows = []
    for n, s in PHI_SIZES:
        row = disks.sample_centred_disks(drawn(pts, n, s)[1], LIMITS).first()
        rows.append((n, s, full, measures.phi_error(full, row["phi"] if row else 0.0)))
    return spark.createDataFrame(rows, "n int, s int, phi double, error double").select("n", "s", "phi", r9(F.col("error"), "error"))


_workload("workload_time_by_r", _time_by_region_size)
_workload("workload_independence", _independence)
_workload("workload_phi_error", _phi_errors)
ORACLE_SQL["workload_phi_error"] = phi_errors_sql()


def _baseline_workload(spark, sf_dir):
    pts, region = planted(spark, sf_dir)
    return workloads.baseline_times(pts, region, planting.labels(p_suppliers(spark, sf_dir), region, Q, P, SEED))


_workload("workload_baselines", _baseline_workload)


def _unplanted(spark, sf_dir):
    """Real labels without a planted region: not expected to be significant."""
    out = []
    for name, view in (("p_events", src.p_events), ("p_orders", src.p_orders), ("p_docs", src.p_docs)):
        t = significance.significance_test(view(spark, sf_dir), "net_centred_disks", N, S, LIMITS, reps=19)
        out.append((name, float(t.phi), float(t.p_value), bool(t.significant)))
    return spark.createDataFrame(out, "points string, phi double, p_value double, significant boolean")


_workload("workload_real_labels", _unplanted)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted orders, pair sweep, found region with its score and Jaccard distance: one row."""
    pts, region = planted(spark, sf_dir)
    row = disks.pair_sweep_disks(*drawn(pts, 24, 600), LIMITS).first()
    found = disks.region_of(row) if row else None
    values = (found.kind, found.cx, found.cy, found.radius2, float(row["phi"])) if row else (None, None, None, None, 0.0)
    return spark.createDataFrame([(*values, measures.jaccard_distance(pts, found, region))], "kind string, cx double, cy double, radius2 double, phi double, jaccard double")


QUERIES["flagship"] = flagship
