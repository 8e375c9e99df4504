"""Binomial tails, the regularised incomplete beta function, cut-offs and accuracy."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np

_LGAMMA = np.vectorize(math.lgamma, otypes=[float])


def log_gamma(x):
    return _LGAMMA(np.asarray(x, dtype=float))


def beta_reg(d, a, b):
    """I_d(a, b) for real a, b > 0; d is clamped to [0, 1]. b <= 0 counts as the limit: all mass at 1."""
    d, a, b = np.broadcast_arrays(np.asarray(d, float), np.asarray(a, float), np.asarray(b, float))
    d = np.clip(d, 0.0, 1.0)
    out = np.where(d >= 1, 1.0, 0.0)
    out = np.where((a <= 0) & (d > 0), 1.0, out)
    inner = (d > 0) & (d < 1) & (a > 0) & (b > 0)
    if inner.any():
        x, p, q = d[inner], a[inner], b[inner]
        swap = x >= (p + 1) / (p + q + 2)
        x, p, q = np.where(swap, 1 - x, x), np.where(swap, q, p), np.where(swap, p, q)
        front = np.exp(log_gamma(p + q) - log_gamma(p) - log_gamma(q) + p * np.log(x) + q * np.log1p(-x)) / p
        value = front * _fraction(x, p, q)
        out = out.copy()
        out[inner] = np.where(swap, 1 - value, value)
    return out if out.ndim else float(out)


def _fraction(x, a, b, rounds: int = 10_000, tiny: float = 1e-300):
    """The continued fraction of the incomplete beta function, by modified Lentz steps."""
    guard = lambda v: np.where(np.abs(v) < tiny, tiny, v)
    c, d = np.ones_like(x), 1 / guard(1 - (a + b) * x / (a + 1))
    h = d.copy()
    for m in range(1, rounds):
        even = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        d, c = 1 / guard(1 + even * d), guard(1 + even / c)
        h = h * d * c
        odd = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
        d, c = 1 / guard(1 + odd * d), guard(1 + odd / c)
        step = d * c
        h = h * step
        if np.all(np.abs(step - 1) < 1e-14):
            break
    return h


def lower_tail(k, n, x):
    """P(Bin(n, x) <= k)."""
    k, n = np.asarray(k, float), np.asarray(n, float)
    return np.where(k < 0, 0.0, np.where(k >= n, 1.0, beta_reg(1 - np.asarray(x, float), np.maximum(n - k, 1e-12), k + 1)))


def upper_tail(k, n, x):
    """P(Bin(n, x) >= k)."""
    k, n = np.asarray(k, float), np.asarray(n, float)
    return np.where(k <= 0, 1.0, np.where(k > n, 0.0, beta_reg(x, np.maximum(k, 1e-12), np.maximum(n - k + 1, 1e-12))))


def prune_pvalue(k, sigma, x):
    """Bound of the p-value that a cell with k hits is an iceberg."""
    return lower_tail(k, sigma, x)


def accept_pvalue(k, sigma, x, trials: str = "sigma"):
    """Bound of the p-value that a cell with k hits is none; ``sigma_minus_1`` is the tighter bound."""
    return upper_tail(k, sigma if trials == "sigma" else np.asarray(sigma) - 1, x)


def kmv_estimate(k, u):
    """(k - 1) / u; 0 for no hit, 1 for one."""
    k, u = np.asarray(k, float), np.asarray(u, float)
    return np.where(k <= 1, k, (k - 1) / np.where(u > 0, u, 1.0))


def accuracy_prob(k, d, eps):
    """Probability that the estimate from k hits is within eps of the count d (k >= 1)."""
    k, d = np.asarray(k, float), np.asarray(d, float)
    safe = np.maximum(d, 1e-12)
    b = d - k + 1
    up = np.minimum((k - 1) / ((1 - eps) * safe), 1.0)
    low = np.minimum((k - 1) / ((1 + eps) * safe), 1.0)
    inside = beta_reg(up, np.maximum(k, 1e-12), np.maximum(b, 1e-9)) - beta_reg(low, np.maximum(k, 1e-12), np.maximum(b, 1e-9))
    return np.where(k < 1, 0.0, inside)


@dataclass(frozen=True)
class Cutoffs:
    """A cell is pruned at ``prune`` hits or fewer, accepted at ``accept`` or more; ``zero_hit_safe``: unseen cells are pruned."""

    prune: int
    accept: int

    @property
    def zero_hit_safe(self) -> bool:
        return self.prune >= 0


def cutoffs(sigma: int, theta: float, x: float, trials: str = "sigma") -> Cutoffs:
    """Both tests as one integer comparison each, by bisection (the bounds are monotone in k)."""
    level = 1 - theta
    lo, hi = -1, sigma  # lower_tail(lo) <= level < lower_tail(hi)
    while hi - lo > 1:
        mid = (lo + hi) // 2
        lo, hi = (mid, hi) if float(prune_pvalue(mid, sigma, x)) <= level else (lo, mid)
    prune = lo
    lo, hi = 0, sigma + 1
    while hi - lo > 1:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if float(accept_pvalue(mid, sigma, x, trials)) <= level else (mid, hi)
    return Cutoffs(prune, hi)


def fdr_cutoffs(hits: list[int], cells: list[int], sigma: int, theta: float, x: float, trials: str = "sigma") -> Cutoffs:
    """Cut-offs that keep the false discovery rate of each test at 1 - theta, over cells counted by hits (ascending).

    Step-up rule: with m cells, the largest group of the smallest p-values whose
    worst one is at most (size of the group / m) * (1 - theta) is rejected.
    """
    k, n, level = np.asarray(hits, float), np.asarray(cells, float), 1 - theta
    if not len(k):
        return Cutoffs(-1, sigma + 1)
    m = n.sum()
    low = np.flatnonzero(prune_pvalue(k, sigma, x) <= np.cumsum(n) / m * level)
    up = np.flatnonzero(accept_pvalue(k, sigma, x, trials) <= np.cumsum(n[::-1])[::-1] / m * level)
    return Cutoffs(int(k[low[-1]]) if len(low) else -1, int(k[up[0]]) if len(up) else sigma + 1)


def least_accurate_hits(u: float, eps: float, alpha: float, most: int = 10_000_000) -> int:
    """Fewest hits whose estimate passes the accuracy test when the largest hash is u."""
    ok = lambda k: float(accuracy_prob(k, kmv_estimate(k, u), eps)) >= alpha
    lo, hi = 1, 2
    while hi < most and not ok(hi):
        lo, hi = hi, hi * 2
    while hi - lo > 1:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if ok(mid) else (mid, hi)
    return hi


def required_rate(sigma: int, theta: float, eps: float, alpha: float) -> float:
    """Smallest sampling rate at which a cell of sigma is expected to pass the accuracy test and unseen cells are safe (our formula)."""
    def enough(x: float) -> bool:
        return cutoffs(sigma, theta, x).zero_hit_safe and math.ceil(sigma * x) >= least_accurate_hits(x, eps, alpha)

    lo, hi = 0.0, 1.0
    for _ in range(20):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if enough(mid) else (mid, hi)
    return hi


def normal_quantile(p: float) -> float:
    from statistics import NormalDist

    return NormalDist().inv_cdf(p)
