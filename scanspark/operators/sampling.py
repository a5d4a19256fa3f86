"""Two-level sampling by hashed bottom-k draws.

A draw keeps the k rows of least (u(pid, salt), pid). The rows that can win are cut out of the scan by
a threshold on u just above k/N, so that a job over any number of tasks merges about k rows; if the
threshold was too tight, the draw falls back to the full order and gives the same rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scanspark.functions.hashing import unit_hash, unit_hash_py
from scanspark.sources.points import totals

NET = "rep int, pid string, x double, y double"
SAMPLE = "rep int, pid string, x double, y double, m_cnt long, b_cnt long"


def threshold(k: int, count: int) -> float:
    """A cut on u that at least k of ``count`` uniforms fall under, but for a chance of about 1e-9."""
    return min(1.0, (k + 6 * math.sqrt(k) + 10) / max(count, 1))


def draw(df: DataFrame, k: int, salt: str, count: int | None = None) -> DataFrame:
    """k rows without replacement, uniformly by hash; all rows if there are fewer."""
    keyed = df.withColumn("u", unit_hash("pid", salt))
    best = lambda d: d.orderBy("u", "pid").limit(k).drop("u")
    if count is None or count <= k:
        return best(keyed)
    cut = keyed.where(F.col("u") < threshold(k, count))
    return best(cut) if cut.count() >= k else best(keyed)


def draw_rate(df: DataFrame, rate: float, salt: str) -> DataFrame:
    """Bernoulli rows at a rate: a feed, or a sample of a sample."""
    return df.where(unit_hash("pid", salt) < rate)


def draw_weighted(df: DataFrame, k: int, salt: str, weight: str = "b") -> DataFrame:
    """k rows with probability proportional to weight: least exponential keys -ln(u) / w."""
    u = unit_hash("pid", salt)
    return df.where(F.col(weight) > 0).withColumn("u", -F.ln(F.greatest(u, F.lit(1e-300))) / F.col(weight)).orderBy("u", "pid").limit(k).drop("u")


@dataclass(frozen=True)
class Samples:
    """Net and count sample on the driver (their sizes are parameters) and as small relations."""

    net: list[tuple]  #: (rep, pid, x, y)
    sample: list[tuple]  #: (rep, pid, x, y, m_cnt, b_cnt)

    def frames(self, spark: SparkSession) -> tuple[DataFrame, DataFrame]:
        return spark.createDataFrame(self.net, NET), spark.createDataFrame(self.sample, SAMPLE)


def split_sizes(n: int, s: int, share: float) -> tuple[int, int, int, int]:
    """(n_m, n_b, s_m, s_b): totals split between the measured and all points."""
    n_m, s_m = round(n * share), round(s * share)
    return n_m, n - n_m, s_m, s - s_m


def two_level(points: DataFrame, n: int | None, s: int | None, salt: str = "0", share: float = 0.5, nested: bool = False, separate: bool = True) -> Samples:
    """Net N = N_m + N_b and sample S = S_m + S_b, drawn apart from measured and from all points.

    ``separate=False`` draws one pooled sample from all points and carries its labels (ablation).
    ``nested`` takes the net as the first rows of the sample. ``n=None`` or ``s=None`` keeps all points.
    One aggregate and one scan that returns about n + s rows. Points with weights (b other than 1, m other than 0 or 1)
    are drawn in proportion to them, which nested, pooled and full draws do not allow.
    """
    t = totals(points)
    if t["weighted"]:
        if nested or not separate or n is None or s is None:
            raise ValueError("weighted points take separate draws of given sizes")
        return weighted_samples(points, n, s, salt, share, t)
    m_rows, b_rows = t["n_m"], t["n"]
    if s is None:
        s_m, s_b = m_rows, b_rows
    else:
        _, _, s_m, s_b = split_sizes(0, s, share)
    if n is None:
        n_m, n_b = m_rows, b_rows
    else:
        n_m, n_b, _, _ = split_sizes(n, 0, share)
    if not separate:
        n_m, n_b, s_m, s_b = 0, n if n is not None else b_rows, 0, s if s is not None else b_rows
    net_salt = ("sm", "sb") if nested else ("nm", "nb")
    wanted = [("sm", s_m, True), ("sb", s_b, False), (net_salt[0], n_m, True), (net_salt[1], n_b, False)]
    caught = _catch(points, wanted, salt, m_rows, b_rows)
    sm, sb, nm, nb = caught
    if not separate:
        sm = [p for p in sb if p[3] > 0]
    return _merged(*([p[:3] for p in rows] for rows in (sm, sb, nm, nb)))


def weighted_samples(points: DataFrame, n: int, s: int, salt: str, share: float, t: dict) -> Samples:
    """Draws with probability in proportion to m (measured) and to b: a share of draws estimates a share of weight.

    Keys -ln(u) / weight, least first; a threshold at about k over the total weight cuts the scan as for even draws.
    """
    n_m, n_b, s_m, s_b = split_sizes(n, s, share)
    wanted = [("sm", s_m, "m"), ("sb", s_b, "b"), ("nm", n_m, "m"), ("nb", n_b, "b")]
    rows_of = {"m": t["n_m"], "b": t["n_b"]}

    def scan(full: bool) -> list:
        test = F.lit(False)
        for name, k, w in wanted:
            cut = float("inf") if full or 2 * k >= rows_of[w] else 2 * (k + 6 * math.sqrt(k) + 10) / t[w]
            test = test | ((F.col(w) > 0) & (-F.ln(F.greatest(unit_hash("pid", f"{name}{salt}"), F.lit(1e-300))) < F.col(w) * cut))
        return points.where(test).select("pid", "x", "y", "m", "b").collect()

    def pick(rows: list) -> list[list[tuple]]:
        out = []
        for name, k, w in wanted:
            keyed = sorted((-math.log(max(unit_hash_py(r["pid"], f"{name}{salt}"), 1e-300)) / r[w], r["pid"], r["x"], r["y"]) for r in rows if r[w] > 0)
            out.append([x[1:] for x in keyed[:k]])
        return out

    found = pick(scan(False))
    if any(len(f) < min(k, rows_of[w]) for f, (_, k, w) in zip(found, wanted)):
        found = pick(scan(True))
    return _merged(*found)


def _merged(sm: list, sb: list, nm: list, nb: list) -> Samples:
    """Draws by point: net places, and how often each point was drawn in either role."""
    counts: dict[str, list] = {}
    for k, rows in ((0, sm), (1, sb)):
        for pid, x, y in rows:
            counts.setdefault(pid, [x, y, 0, 0])[2 + k] += 1
    net = {pid: (x, y) for pid, x, y in [*nm, *nb]}
    return Samples([(0, p, *v) for p, v in sorted(net.items())], [(0, p, *v) for p, v in sorted(counts.items())])


def _catch(points: DataFrame, wanted: list[tuple[str, int, bool]], salt: str, m_rows: int, b_rows: int) -> list[list[tuple]]:
    """All draws in one scan of the points: rows under any threshold come back and are ranked here."""
    keys = sorted({(name, measured) for name, _, measured in wanted})
    most = {key: max(k for name, k, measured in wanted if (name, measured) == key) for key in keys}

    def scan(full: bool) -> list:
        test = F.lit(False)
        for name, measured in keys:
            k, total = most[(name, measured)], m_rows if measured else b_rows
            if k:
                cut = 1.1 if full or k >= total else threshold(k, total)
                own = unit_hash("pid", f"{name}{salt}") < cut
                test = test | (own & (F.col("m") > 0) if measured else own)
        return points.where(test).select("pid", "x", "y", "m").collect()

    def pick(rows: list) -> list[list[tuple]]:
        out = []
        for name, k, measured in wanted:
            keyed = sorted((unit_hash_py(r["pid"], f"{name}{salt}"), r["pid"], r["x"], r["y"], r["m"]) for r in rows if not measured or r["m"] > 0)
            out.append([x[1:] for x in keyed[:k]])
        return out

    found = pick(scan(False))
    short = any(len(f) < min(k, m_rows if measured else b_rows) for f, (_, k, measured) in zip(found, wanted))
    return pick(scan(True)) if short else found


def replicated(points: DataFrame, reps: int, n: int, s: int, salt: str = "0", share: float = 0.5, label: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """Net and sample of ``reps`` null replicates in one plan, keyed by ``rep``; for small point sets.

    ``label``: measured value per (rep, point); default keeps m. Every draw is ranked inside its replicate.
    """
    from pyspark.sql import Window

    spark = points.sparkSession
    every = points.crossJoin(F.broadcast(spark.range(reps).select(F.col("id").cast("int").alias("rep"))))
    if label is not None:
        every = every.withColumn("m", label)
    n_m, n_b, s_m, s_b = split_sizes(n, s, share)

    def ranked(name: str, k: int, measured: bool) -> DataFrame:
        rows = every.where("m > 0") if measured else every
        key = unit_hash(F.col("pid"), F.concat(F.lit(f"{name}{salt}:"), F.col("rep").cast("string")))
        w = Window.partitionBy("rep").orderBy("u", "pid")
        return rows.withColumn("u", key).withColumn("k", F.row_number().over(w)).where(F.col("k") <= k).select("rep", "pid", "x", "y")

    net = ranked("nm", n_m, True).unionByName(ranked("nb", n_b, False)).distinct()
    one = lambda d, m, b: d.withColumn("m_cnt", F.lit(m)).withColumn("b_cnt", F.lit(b))
    both = one(ranked("sm", s_m, True), 1, 0).unionByName(one(ranked("sb", s_b, False), 0, 1))
    sample = both.groupBy("rep", "pid", "x", "y").agg(F.sum("m_cnt").cast("long").alias("m_cnt"), F.sum("b_cnt").cast("long").alias("b_cnt"))
    return net, sample


def indexed(points: DataFrame, salt: str, buckets: int = 4096) -> tuple[DataFrame, int]:
    """Points with a dense number ``idx`` in the order of (u(pid, salt), pid), and their count.

    The hash deals them into even buckets whose sizes (a bounded number) give each its first number.
    """
    from pyspark.sql import Window

    keyed = points.select("pid", "x", "y", unit_hash("pid", salt).alias("u")).withColumn("bucket", F.floor(F.col("u") * buckets).cast("int"))
    sizes = {r["bucket"]: r["n"] for r in keyed.groupBy("bucket").agg(F.count("*").alias("n")).collect()}
    first, total = [], 0
    for k in range(buckets):
        first.append((k, total))
        total += sizes.get(k, 0)
    starts = points.sparkSession.createDataFrame(first, "bucket int, start long")
    w = Window.partitionBy("bucket").orderBy("u", "pid")
    return keyed.withColumn("k", F.row_number().over(w)).join(F.broadcast(starts), "bucket").select((F.col("start") + F.col("k") - 1).alias("idx"), "pid", "x", "y"), total


def fresh_enough(count: int, n: int, s: int, share: float = 0.5) -> bool:
    """Whether the points are many enough for draws of numbers with few repeats."""
    n_m, n_b, s_m, s_b = split_sizes(n, s, share)
    return count >= 8 * max(n_m + s_m, n_b, s_b)


def null_fresh(points: DataFrame, reps: int, n: int, s: int, salt: str = "0", share: float = 0.5, measured: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Net and sample of null replicates, keyed by ``rep``, without a row per point and replicate.

    A uniform subset of a uniform label set is a uniform subset of the points, so no labels are drawn: a replicate is
    three sequences of distinct random point numbers, and all of them together meet the numbered points in one join of
    reps * (n + s) rows. The net and the sample of the measured points come from one label set: their overlap is
    hypergeometric, and the net is a stretch of the sequence that begins that far before the sample's end. Sizes are
    capped at the ``measured`` points. Small point sets are refused; take ``replicated`` there.
    """
    spark = points.sparkSession
    if measured is None:
        measured = points.where("m > 0").count()
    numbered, total = indexed(points, f"index{salt}")
    n_m, n_b, s_m, s_b = split_sizes(n, s, share)
    n_m, s_m = min(n_m, measured), min(s_m, measured)
    if not fresh_enough(total, n, s, share):
        raise ValueError(f"{total} points are too few for fresh draws of {n} and {s}")
    rep = F.col("rep").cast("string")
    tries = lambda k: 6 * k // 5 + 60

    def drawn(role: str, k: int) -> DataFrame:
        """rep, idx, k: the first k distinct numbers of each replicate's sequence."""
        from pyspark.sql import Window

        at = spark.range(reps).select(F.col("id").cast("int").alias("rep")).select("rep", F.explode(F.sequence(F.lit(0), F.lit(tries(k)))).alias("j"))
        number = F.floor(unit_hash(F.col("j"), F.concat(F.lit(f"{role}{salt}:"), rep)) * total).cast("long")
        once = at.select("rep", "j", number.alias("idx")).groupBy("rep", "idx").agg(F.min("j").alias("j"))
        return once.withColumn("k", F.row_number().over(Window.partitionBy("rep").orderBy("j")) - 1).where(F.col("k") < k).select("rep", "idx", "k", F.lit(role).alias("role"))

    both = drawn("fm", n_m + s_m).unionByName(drawn("fs", s_b)).unionByName(drawn("fn", n_b))
    placed = both.join(numbered, "idx")
    # The overlap: each of n_m draws from the label set is one of the sample's with the chance that is left.
    u = lambda j: unit_hash(j, F.concat(F.lit(f"fo{salt}:"), rep))
    overlap = F.aggregate(F.sequence(F.lit(0), F.lit(n_m - 1)), F.lit(0), lambda h, j: h + F.when(u(j) * (F.lit(measured) - j) < F.lit(s_m) - h, 1).otherwise(0)) if n_m else F.lit(0)
    placed = placed.withColumn("begin", F.lit(s_m) - overlap)
    k, role = F.col("k"), F.col("role")
    net = placed.where((role == "fn") | ((role == "fm") & (k >= F.col("begin")) & (k < F.col("begin") + n_m))).select("rep", "pid", "x", "y").distinct()
    rows = placed.where((role == "fs") | ((role == "fm") & (k < s_m))).select("rep", "pid", "x", "y", (role == "fm").cast("long").alias("m"), (role == "fs").cast("long").alias("b"))
    return net, rows.groupBy("rep", "pid", "x", "y").agg(F.sum("m").alias("m_cnt"), F.sum("b").alias("b_cnt"))
