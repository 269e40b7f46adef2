"""Sample sizes, lowered thresholds and miss probabilities (driver-side, standard library only)."""

from __future__ import annotations

import math
from functools import lru_cache
from statistics import NormalDist

import numpy as np


def binom_logpmf(c: int, w: int, p: float) -> float:
    if p <= 0 or p >= 1:
        return 0.0 if c == (w if p >= 1 else 0) else -math.inf
    return math.lgamma(w + 1) - math.lgamma(c + 1) - math.lgamma(w - c + 1) + c * math.log(p) + (w - c) * math.log1p(-p)


def binom_pmf(c: int, w: int, p: float) -> float:
    return math.exp(binom_logpmf(c, w, p))


@lru_cache(maxsize=256)
def _cdf_table(w: int, p: float) -> np.ndarray:
    """Pr[m <= c] for c = 0.. until it is 1 to double precision."""
    top = min(w, int(w * p + 12 * math.sqrt(w * p * (1 - p)) + 40))
    return np.minimum(np.cumsum([binom_pmf(c, w, p) for c in range(top + 1)]), 1.0)


def binom_cdf(c: int, w: int, p: float) -> float:
    if c < 0:
        return 0.0
    t = _cdf_table(w, p)
    return float(t[c]) if c < len(t) else 1.0


def low_count_binomial(w: int, min_fr: float, delta: float, tail: str = "one") -> int:
    """Largest c with Pr[m < c] < delta (delta/2 for tail='two') when the true frequency is min_fr."""
    limit = delta / 2 if tail == "two" else delta
    return int(np.searchsorted(_cdf_table(w, float(min_fr)), limit, "left"))


def low_fr_binomial(w: int, min_fr: float, delta: float, tail: str = "one") -> float:
    return low_count_binomial(w, min_fr, delta, tail) / w


def low_fr_normal(w: int, min_fr: float, delta: float) -> float:
    p = float(min_fr)
    return max(0.0, p + NormalDist().inv_cdf(delta) * math.sqrt(p * (1 - p) / w))


def low_fr_chernoff(w: int, min_fr: float, delta: float) -> tuple[float, bool]:
    """Lowered threshold, and whether the bound is vacuous (below zero, so clamped)."""
    low = float(min_fr) - math.sqrt(math.log(1 / delta) / (2 * w))
    return max(0.0, low), low <= 0


def lowered(rule: str, w: int, min_fr: float, delta: float) -> float:
    return {"binomial": low_fr_binomial, "normal": low_fr_normal, "chernoff": lambda *a: low_fr_chernoff(*a)[0]}[rule](w, float(min_fr), delta)


def sample_size(eps: float, delta: float) -> int:
    """Rows for one set: error above eps with probability at most delta."""
    return math.ceil(math.log(2 / delta) / (2 * eps * eps))


def sample_size_many(eps: float, max_miss: float, n_sets: int) -> int:
    """Rows for a collection of sets, by the union bound."""
    return math.ceil(math.log(2 * n_sets / max_miss) / (2 * eps * eps))


def sample_size_normal(eps: float, delta: float, fr: float) -> int:
    z = NormalDist().inv_cdf(1 - delta / 2)
    return math.ceil(z * z * fr * (1 - fr) / (eps * eps))


def _outside(w: int, eps: float, fr: float) -> float:
    lo, hi = math.ceil(w * (fr - eps) - 1e-9), math.floor(w * (fr + eps) + 1e-9)
    return binom_cdf(lo - 1, w, fr) + 1 - binom_cdf(hi, w, fr)


def sample_size_exact(eps: float, delta: float, fr: float) -> int:
    """Smallest power-of-two bracket refined by bisection; tails are saw-toothed, so the last steps scan."""
    hi = 16
    while _outside(hi, eps, fr) > delta:
        hi *= 2
    lo = hi // 2
    while hi - lo > 32:
        mid = (lo + hi) // 2
        lo, hi = (mid, hi) if _outside(mid, eps, fr) > delta else (lo, mid)
    return next((w for w in range(lo, hi) if _outside(w, eps, fr) <= delta), hi)


def miss_probability(m: int, w: int, min_fr: float, rule: str = "exact") -> float:
    """Chance that a set seen m times in w rows is frequent: the tail at frequency min_fr, its worst case."""
    p = float(min_fr)
    if rule == "exact":
        return binom_cdf(m, w, p)
    if rule == "normal":
        return NormalDist(w * p, math.sqrt(w * p * (1 - p)) or 1e-9).cdf(m + 0.5)
    gap = p - m / w
    return 1.0 if gap <= 0 else math.exp(-2 * gap * gap * w)


class MissBound:
    """Bound on any of several misses as if independent; certain ones are counted apart from the log sum."""

    def __init__(self) -> None:
        self.log, self.certain = 0.0, 0

    def add(self, p: float, times: int = 1) -> None:
        if p >= 1:
            self.certain += times
        else:
            self.log += times * math.log1p(-p)

    def value(self) -> float:
        return 1.0 if self.certain > 0 else -math.expm1(min(self.log, 0.0))


def any_miss_bound(counts: dict[int, int], w: int, min_fr: float, rule: str = "exact") -> float:
    """counts: sample count -> number of border sets with it."""
    b = MissBound()
    for m, times in counts.items():
        b.add(miss_probability(m, w, min_fr, rule), times)
    return b.value()


def joint_miss(delta: float, n: int) -> float:
    return delta**n
