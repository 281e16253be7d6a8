"""Thresholds that stale weights call for, and windows of length. Each takes floats or columns.

rho bounds how far any idf may be off, as a factor either way; sigma is the largest such deviation
over all tokens, lam over the tokens of one query.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Scores are sums of doubles, whose order may vary: thresholds are tested with this much slack.
EPS = 1e-9

Number = float | Column


def _sqrt(x: Number) -> Number:
    return F.sqrt(x) if isinstance(x, Column) else math.sqrt(x)


def _check(tau: Number, *factors: Number) -> None:
    if not isinstance(tau, Column) and not 0 < tau <= 1:
        raise ValueError("tau must lie in (0, 1]")
    if any(not isinstance(f, Column) and f < 1 for f in factors):
        raise ValueError("a deviation factor is at least 1")


def tau_loose(tau: Number, rho: Number) -> Number:
    _check(tau, rho)
    return tau / rho**4


def tau_tight(tau: Number, rho: Number) -> Number:
    _check(tau, rho)
    return tau / (tau + rho**4 * (1 - tau))


def tau_adaptive(tau: Number, lam: Number, sigma: Number) -> Number:
    """The least stale score of a true answer when query tokens are off by lam and all others by sigma."""
    _check(tau, lam, sigma)
    a, b = lam**2 * sigma**2, lam**4
    corner = tau / _sqrt(tau**2 + a * (1 - tau**2))
    if isinstance(a, Column) or isinstance(tau, Column):
        inner = tau / (lam**3 * sigma - tau * _sqrt(F.greatest((a - 1) * (b - 1), F.lit(0.0))))
        return F.when((b > 1) & ((1 - 1 / a) * tau**2 <= (1 - 1 / b)), inner).otherwise(corner)
    if b > 1 and (1 - 1 / a) * tau**2 <= 1 - 1 / b:
        return tau / (lam**3 * sigma - tau * math.sqrt((a - 1) * (b - 1)))
    return corner


def tau_certain(tau: Number, rho: Number) -> Number:
    """A stale score from which on the true score certainly reaches tau."""
    _check(tau, rho)
    return rho**4 * tau / (1 - tau + rho**4 * tau)


def length_window(tau: Number, lq: Number, norm: str = "l2") -> tuple[Number, Number]:
    """Lengths outside cannot score tau: [tau L, L / tau], for L1 [tau^2 L, L / tau^2]."""
    t = tau * tau if norm == "l1" else tau
    return t * lq * (1 - EPS), lq / t * (1 + EPS)


def weight_window(tau: Number, lq: Number, idf: Number) -> tuple[Number, Number]:
    low, high = length_window(tau, lq)
    return idf / high, idf / low


def n_band(n_b: float, df_max: float, rho: float) -> tuple[float, float]:
    """Collection sizes at which the commonest token's idf is off by rho when df stays put."""
    x = 1 + n_b / df_max
    return df_max * (x ** (1 / rho) - 1), df_max * (x**rho - 1)


def df_band(idf_p: Number, n: float, rho: float) -> tuple[Number, Number]:
    """Document frequencies between which a token's idf stays within rho of idf_p."""
    two = lambda x: F.pow(F.lit(2.0), x) if isinstance(x, Column) else 2.0**x
    return n / (two(idf_p * rho) - 1), n / (two(idf_p / rho) - 1)


def deviation(idf_p: Column, idf_now: Column) -> Column:
    return F.greatest(idf_now / idf_p, idf_p / idf_now)
