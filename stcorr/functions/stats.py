"""Pearson coefficients from sums, p-values, critical values."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def clean(c: Column, places: int = 6) -> Column:
    """Rounded for reports, without a negative zero; a small shift keeps decimal ties from falling either way."""
    return F.round(c + F.lit(0.0031 * 10.0**-places), places) + F.lit(0.0)


def _ratio(num: Column, den: Column) -> Column:
    """num / den within [-1, 1]; null where the denominator vanishes."""
    r = F.try_divide(num, F.nullif(den, F.lit(0.0)))
    return F.when(r.isNotNull(), F.greatest(F.lit(-1.0), F.least(F.lit(1.0), r)))  # greatest skips nulls


def spread(n: Column, s: Column, ss: Column) -> Column:
    """n * ss - s^2, with what is only rounding set to zero."""
    x = n * ss - s * s
    return F.when(x > F.lit(1e-11) * n * ss, x).otherwise(F.lit(0.0))


def pearson_from_sums(n: Column, sx: Column, sy: Column, sxx: Column, syy: Column, sxy: Column) -> Column:
    """Pearson r of n pairs from their six sums; null for a constant side or fewer than two pairs."""
    r = _ratio(n * sxy - sx * sy, F.sqrt(spread(n, sx, sxx)) * F.sqrt(spread(n, sy, syy)))
    return F.when(n >= 2, r)


def pearson(x: Column, y: Column) -> Column:
    """Aggregate: Pearson r that is null, and no error, for a constant side."""
    return _ratio(F.regr_sxy(y, x), F.sqrt(F.regr_sxx(y, x) * F.regr_syy(y, x)))


def _beta_fraction(a: np.ndarray, b: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Continued fraction of the incomplete beta function by the modified Lentz scheme (public algorithm)."""
    tiny = 1e-300
    c, d = np.ones_like(x), 1 - (a + b) * x / (a + 1)
    d = 1 / np.where(np.abs(d) < tiny, tiny, d)
    out = d.copy()
    for m in range(1, 400):
        for k in (0, 1):
            t = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)) if k == 0 else -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
            d = 1 + t * d
            d = 1 / np.where(np.abs(d) < tiny, tiny, d)
            c = 1 + t / c
            c = np.where(np.abs(c) < tiny, tiny, c)
            out = out * d * c
        if np.all(np.abs(d * c - 1) < 1e-15):
            break
    return out


def beta_regularised(a: np.ndarray, b: np.ndarray, x: np.ndarray) -> np.ndarray:
    a, b, x = np.broadcast_arrays(*(np.asarray(v, float) for v in (a, b, x)))
    lg = np.vectorize(math.lgamma, otypes=[float])
    if x.size == 0:
        return np.zeros(0)
    inner = np.clip(x, 1e-300, 1 - 1e-16)
    front = np.exp(lg(a + b) - lg(a) - lg(b) + a * np.log(inner) + b * np.log1p(-inner))
    flip = inner > (a + 1) / (a + b + 2)
    aa, bb, xx = np.where(flip, b, a), np.where(flip, a, b), np.where(flip, 1 - inner, inner)
    out = front * _beta_fraction(aa, bb, xx) / aa
    out = np.where(flip, 1 - out, out)
    return np.where(x <= 0, 0.0, np.where(x >= 1, 1.0, out))


def p_values(r: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Two-sided p of Pearson r under t with n - 2 degrees of freedom; NaN for n < 3 or no r."""
    r, n = np.asarray(r, float), np.asarray(n, float)
    out = np.full(r.shape, np.nan)
    ok = (n >= 3) & ~np.isnan(r)
    out[ok] = beta_regularised((n[ok] - 2) / 2, np.full(ok.sum(), 0.5), 1 - r[ok] ** 2)
    return out


def p_value(r: Column, n: Column) -> Column:
    """The same as a column, in Arrow batches."""
    import pandas as pd

    @F.pandas_udf("double")
    def run(r, n):
        p = p_values(r.to_numpy(float, na_value=np.nan), n.to_numpy(float, na_value=np.nan))
        return pd.Series(p).where(~np.isnan(p), None)

    return run(r.cast("double"), n.cast("double"))


def least_r_bound(alpha: float, n: Column) -> Column:
    """A value that the least significant |r| at ``n`` pairs never falls below.

    With z the normal quantile of 1 - alpha / 2, t quantiles are at least z, and |r| = t / sqrt(n - 2 + t^2) grows
    with t.
    """
    from statistics import NormalDist

    z = NormalDist().inv_cdf(1 - alpha / 2)
    return F.lit(z * (1 - 1e-9)) / F.sqrt(n - F.lit(2) + F.lit(z * z))


def critical_r(alpha: float, n: int) -> float:
    """The least |r| with p <= alpha at n pairs, by bisection; above 1 where no r is significant."""
    if n < 3:
        return 2.0
    low, high = 0.0, 1.0
    for _ in range(60):
        mid = (low + high) / 2
        if p_values(np.array([mid]), np.array([n]))[0] <= alpha:
            high = mid
        else:
            low = mid
    return high


def critical_value(alpha: float, n: Column) -> Column:
    """The same as a column, in Arrow batches; each distinct n is worked out once per batch."""
    import pandas as pd

    @F.pandas_udf("double")
    def run(n):
        return pd.Series(n.map({x: critical_r(alpha, int(x)) for x in n.dropna().unique()}), dtype=float)

    return run(n)
