"""What all scans share: totals per replicate, scoring of counted states, the best state."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scanspark.functions.score import Bounds, direction_column, phi_poisson

DIGITS = 9


def sample_totals(sample: DataFrame) -> DataFrame:
    return sample.groupBy("rep").agg(F.sum("m_cnt").alias("m_all"), F.sum("b_cnt").alias("b_all"))


def scored(states: DataFrame, sample: DataFrame, bounds: Bounds, score: Callable[[Column, Column], Column] = phi_poisson, direction: str = "both") -> DataFrame:
    """Admissible states with m_frac, b_frac and phi. ``states`` has rep, m_cnt, b_cnt."""
    with_totals = states.join(F.broadcast(sample_totals(sample)), "rep")
    m, b = F.col("m_frac"), F.col("b_frac")
    out = with_totals.withColumn("m_frac", F.try_divide(F.col("m_cnt").cast("double"), "m_all")).withColumn("b_frac", F.try_divide(F.col("b_cnt").cast("double"), "b_all"))
    return out.where(bounds.column(m, b) & direction_column(m, b, direction)).drop("m_all", "b_all").withColumn("phi", score(m, b))


def only_default(engine: str, score: Callable) -> None:
    """The Arrow engine has the default score built in; another one must not be taken for it."""
    if engine == "arrow" and score is not phi_poisson:
        raise ValueError("engine 'arrow' takes the default score only; use engine 'sql'")


def best(states: DataFrame, order: list[str], keep: list[str], by: tuple[str, ...] = ("rep",)) -> DataFrame:
    """One row per replicate: greatest score rounded to nine digits, then least ``order`` columns (numeric).

    A partial aggregate: no sort, one record per task and replicate is shuffled.
    """
    rounded = F.round("phi", DIGITS)
    key = F.struct(rounded.alias("phi"), *[(-F.col(c)).alias(c) for c in order])
    return states.groupBy(*by).agg(F.max_by(F.struct(*keep, "m_cnt", "b_cnt", "m_frac", "b_frac"), key).alias("r"), F.max(rounded).alias("phi")).select(*by, "r.*", "phi")
