"""Sample sizes, their inverses, error bounds and predicted costs; all O() constants are parameters."""

from __future__ import annotations

import math


def net_size(nu: float, eps: float, delta: float, c: float = 1.0) -> int:
    """Points that hit every range of at least an eps share, with probability 1 - delta."""
    return math.ceil(c * nu / eps * math.log(1 / (eps * delta)))


def sample_size(nu: float, eps: float, delta: float, c: float = 1.0) -> int:
    """Points that keep every range's share up to eps."""
    return math.ceil(c / eps**2 * (nu + math.log(1 / delta)))


def relative_size(nu: float, rho: float, eps: float, delta: float, c: float = 1.0) -> int:
    """Points that keep shares up to eps * max(rho, share)."""
    return math.ceil(c / (eps**2 * rho) * (nu * math.log(1 / rho) + math.log(1 / delta)))


def recommended_sizes(eps: float, rho: float, delta: float, c: float = 1.0) -> tuple[int, int]:
    """(n, s) for additive error of the score at resolution eps * rho."""
    res = eps * rho
    return math.ceil(c / res * math.log(1 / (res * delta))), math.ceil(c / res**2 * math.log(1 / delta))


def theorem_sizes(nu: float, eps: float, delta: float, c: float = 1.0) -> tuple[int, int]:
    """(n, s) with the dimension of symmetric differences in the net."""
    d = symdiff_dim(nu)
    return math.ceil(c * d / eps * math.log(d / (eps * delta))), sample_size(nu, eps, delta, c)


def symdiff_dim(nu: float) -> float:
    """Growth of the dimension of symmetric differences: nu log nu."""
    return nu * math.log(nu)


def tied_sizes(n: int) -> tuple[int, int]:
    return n, n * n // 2


def achievable_eps(n: int, s: int, nu: float, delta: float) -> float:
    """Least error that both a net of n and a sample of s reach (bisection on the size formulas)."""
    low, high = 1e-9, 1.0
    for _ in range(200):
        mid = (low + high) / 2
        if net_size(nu, mid, delta) <= n and sample_size(nu, mid, delta) <= s:
            high = mid
        else:
            low = mid
    return high


def min_region_fraction(n: int, s: int, nu: float, delta: float) -> float:
    """Region share below which a sample of these sizes says nothing."""
    return 2 * achievable_eps(n, s, nu, delta)


def stability_bound(eps_m: float, eps_b: float, alpha: float, rho: float, safe: bool = True) -> float:
    """Change of the score when the fractions move by eps_m and eps_b.

    The printed bound drops a factor rho in the logarithm and can be exceeded; ``safe`` keeps it.
    """
    return eps_m * math.log(1 / (alpha * rho) if safe else 1 / alpha) + eps_b / rho


def predicted_cost(algorithm: str, n: int, s: int) -> float:
    """Operation counts of the five scans, up to constants."""
    log = lambda k: math.log(max(k, 2))
    return {
        "net_centred_disks": n * s * log(s), "sample_centred_disks": s * s * log(s), "net_triple_disks": n * n * s * log(n),
        "pair_sweep_disks": n * n * s * log(s), "net_rectangles": n**4 + s * log(n),
    }[algorithm]


def conservative_reject(phi: float, eta: float, eps: float) -> bool:
    """Rejection on sampled data at the full data's threshold raised by the error."""
    return phi > eta + eps


def bonferroni_threshold(family_size: float, sigma: float, total_m: float) -> float:
    """Score above which a union bound over the whole family already rejects (Chernoff tail of each region)."""
    return math.log(family_size / sigma) / total_m
