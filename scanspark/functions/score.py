"""Score models of a region from its measured fraction m and baseline fraction b, bounds and directions.

Every score is written once over an algebra of four operations, so that the Spark column, the NumPy
kernel and the SQL text of the oracle come from the same formula.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

INF = float("inf")


def _term(p: Column, q: Column) -> Column:
    """p ln(p / q) with 0 ln 0 = 0, infinite where q = 0 < p; guarded before the division (ANSI mode)."""
    safe_p, safe_q = F.when(p > 0, p).otherwise(1.0), F.when(q > 0, q).otherwise(1.0)
    return F.when(p <= 0, 0.0).when(q <= 0, INF).otherwise(p * F.ln(safe_p / safe_q))


def phi_poisson(m: Column, b: Column) -> Column:
    """Default score: the Bernoulli divergence of the measured from the baseline fraction."""
    return _term(m, b) + _term(1.0 - m, 1.0 - b)


def phi_poisson_np(m: np.ndarray, b: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore", invalid="ignore"):
        first = np.where(m <= 0, 0.0, np.where(b <= 0, INF, m * np.log(m / b)))
        second = np.where(m >= 1, 0.0, np.where(b >= 1, INF, (1 - m) * np.log((1 - m) / (1 - b))))
    return first + second


def phi_poisson_sql(m: str, b: str) -> str:
    """The same score in DuckDB for arguments strictly between 0 and 1 (the admissible ones)."""
    return f"(({m}) * ln(({m}) / ({b})) + (1.0 - ({m})) * ln((1.0 - ({m})) / (1.0 - ({b}))))"


def phi_value(m: float, b: float) -> float:
    return float(phi_poisson_np(np.float64(m), np.float64(b)))


def phi_grad(m: Column, b: Column) -> tuple[Column, Column]:
    """Gradient of the default score inside the open unit square."""
    return F.ln(m / b) - F.ln((1.0 - m) / (1.0 - b)), (b - m) / ((1.0 - b) * b)


def llr(m: Column, b: Column, total_m: Column | float) -> Column:
    """Log-likelihood ratio that is not divided by the measured total."""
    return phi_poisson(m, b) * total_m


# --- further published models (extensions): all take counts c of n inside and totals C of N ---------


def _xlog(x: Column, y: Column) -> Column:
    return F.when(x <= 0, 0.0).otherwise(x * F.ln(F.when(y > 0, y).otherwise(1.0)))


def bernoulli(c: Column, n: Column, big_c: Column, big_n: Column) -> Column:
    """Log-likelihood ratio of different case rates inside and outside against one rate."""
    out_c, out_n = big_c - c, big_n - n
    rate = lambda a, k: F.when(k > 0, a / F.when(k > 0, k).otherwise(1.0)).otherwise(0.0)
    part = lambda a, k: _xlog(a, rate(a, k)) + _xlog(k - a, 1.0 - rate(a, k))
    return part(c, n) + part(out_c, out_n) - part(big_c, big_n)


def expectation_poisson(c: Column, n: Column, big_c: Column, big_n: Column) -> Column:
    """Counts against their expectation, only where they exceed it."""
    mu = big_c * n / big_n
    safe = F.when(mu > 0, mu).otherwise(1.0)
    return F.when((c > mu) & (mu > 0), _xlog(c, c / safe) + mu - c).otherwise(0.0)


def gaussian(c: Column, n: Column, big_c: Column, big_n: Column) -> Column:
    """Difference of means of unit-variance values inside and outside."""
    out_n = big_n - n
    inside, outside = c / F.when(n > 0, n).otherwise(1.0), (big_c - c) / F.when(out_n > 0, out_n).otherwise(1.0)
    return F.when((n > 0) & (out_n > 0), 0.5 * n * out_n / big_n * F.pow(inside - outside, F.lit(2.0))).otherwise(0.0)


def exponential(c: Column, n: Column, big_c: Column, big_n: Column) -> Column:
    """Rates of exponential waiting times: c events in exposure n inside, the rest outside."""
    out_c, out_n = big_c - c, big_n - n
    ok = (c > 0) & (out_c > 0) & (n > 0) & (out_n > 0)
    one = lambda k: F.when(k > 0, k).otherwise(1.0)
    return F.when(ok, c * F.ln(one(c) / one(n)) + out_c * F.ln(one(out_c) / one(out_n)) - big_c * F.ln(big_c / big_n)).otherwise(0.0)


def gamma(c: Column, n: Column, big_c: Column, big_n: Column, shape: float = 1.0) -> Column:
    """Scale change of gamma values of one shape: n values with sum c inside."""
    return F.lit(shape) * exponential(n, c, big_n, big_c)


COUNT_SCORES: dict[str, Callable] = {"bernoulli": bernoulli, "expectation_poisson": expectation_poisson, "gaussian": gaussian, "exponential": exponential, "gamma": gamma}


@dataclass(frozen=True)
class Bounds:
    """Closed intervals of admissible fractions: b in [beta, 1-beta], m in [beta_m, 1-beta_m]."""

    beta: float
    beta_m: float

    def column(self, m: Column, b: Column) -> Column:
        return b.between(self.beta, 1.0 - self.beta) & m.between(self.beta_m, 1.0 - self.beta_m)

    def mask(self, m: np.ndarray, b: np.ndarray) -> np.ndarray:
        return (b >= self.beta) & (b <= 1.0 - self.beta) & (m >= self.beta_m) & (m <= 1.0 - self.beta_m)

    def sql(self, m: str, b: str) -> str:
        return f"(({b}) between {self.beta!r} and {1.0 - self.beta!r} and ({m}) between {self.beta_m!r} and {1.0 - self.beta_m!r})"


def bounds(rho: float = 0.02, eps: float = 0.01) -> Bounds:
    """Bounds from the region-size parameter rho and the error eps."""
    return Bounds(rho + eps, math.exp(-1.0 / rho) + eps)


def direction_column(m: Column, b: Column, direction: str) -> Column:
    return {"both": F.lit(True), "high": m > b, "low": m < b}[direction]


def direction_mask(m: np.ndarray, b: np.ndarray, direction: str) -> np.ndarray:
    return {"both": np.ones(np.shape(m), bool), "high": m > b, "low": m < b}[direction]


def direction_sql(m: str, b: str, direction: str) -> str:
    return {"both": "true", "high": f"({m}) > ({b})", "low": f"({m}) < ({b})"}[direction]


def fractions(points: DataFrame, member: Column) -> DataFrame:
    """One row: measured and baseline counts and fractions of the points that satisfy ``member``."""
    inside = lambda c: F.sum(F.when(member, F.col(c)).otherwise(0.0))
    row = points.agg(inside("m").alias("m_in"), inside("b").alias("b_in"), F.sum("m").alias("m_all"), F.sum("b").alias("b_all"))
    return row.select("m_in", "b_in", F.try_divide("m_in", "m_all").alias("m_frac"), F.try_divide("b_in", "b_all").alias("b_frac"))
