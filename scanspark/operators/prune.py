"""Upper bounds of the score over ranges of counts, and the size from which the full scans search by them."""

from __future__ import annotations

import numpy as np

from scanspark.functions.score import Bounds, phi_poisson_np

#: States above which a scan searches by bounds; below it counts every state.
SEARCH_FROM = 1e8
#: Scores this close to the best are kept: more than the rounding of results and of their arithmetic.
SLACK = 2e-9


class Ceiling:
    """Greatest score that counts between given ones can have, and none (-inf) where none of them is admissible.

    The score is convex, so its maximum over a box of counts is at a corner. Where every point counts as baseline, the box of measured
    and unmeasured counts bounds it as well, and more tightly: a measured point adds to both fractions.
    """

    def __init__(self, bounds: Bounds, all_m: float, all_b: float, nested: bool):
        self.bounds, self.all_m, self.all_b, self.nested = bounds, float(all_m), float(all_b), nested

    def __call__(self, m_lo: np.ndarray, m_hi: np.ndarray, b_lo: np.ndarray, b_hi: np.ndarray) -> np.ndarray:
        k, far = self.bounds, 1e-12
        m0, m1 = np.maximum(m_lo / self.all_m, k.beta_m - far), np.minimum(m_hi / self.all_m, 1 - k.beta_m + far)
        b0, b1 = np.maximum(b_lo / self.all_b, k.beta - far), np.minimum(b_hi / self.all_b, 1 - k.beta + far)
        none = (m0 > m1) | (b0 > b1)
        top = np.maximum(np.maximum(phi_poisson_np(m0, b0), phi_poisson_np(m0, b1)), np.maximum(phi_poisson_np(m1, b0), phi_poisson_np(m1, b1)))
        if self.nested:
            with np.errstate(invalid="ignore"):
                share = lambda m, r: np.minimum((m * self.all_m + r) / self.all_b, 1.0)
                r0, r1 = b_lo - m_lo, b_hi - m_hi
                tight = [phi_poisson_np(m, share(m, r)) for m in (m0, m1) for r in (r0, r1)]
            top = np.minimum(top, np.maximum(np.maximum(*tight[:2]), np.maximum(*tight[2:])))
        return np.where(none, -np.inf, top)
