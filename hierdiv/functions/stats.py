"""Student's t tail, vectorised: by continued fraction, as no statistics library is at hand."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


def _log_beta(a: np.ndarray, b: float) -> np.ndarray:
    gamma = np.vectorize(math.lgamma, otypes=[float])
    return gamma(a) + math.lgamma(b) - gamma(a + b)


def incomplete_beta(a: np.ndarray, b: float, x: np.ndarray) -> np.ndarray:
    """Regularised incomplete beta function, for arrays a and x and a number b."""
    a, x = np.broadcast_arrays(np.asarray(a, float), np.asarray(x, float))
    turn = x > (a + 1) / (a + b + 2)

    def fraction(p, q, z):
        tiny = 1e-300
        c = np.ones_like(z)
        d = 1 - (p + q) * z / (p + 1)
        d = 1 / np.where(np.abs(d) < tiny, tiny, d)
        h = d.copy()
        for m in range(1, 300):
            for step in (m * (q - m) * z / ((p + 2 * m - 1) * (p + 2 * m)), -(p + m) * (p + q + m) * z / ((p + 2 * m) * (p + 2 * m + 1))):
                d = 1 + step * d
                d = 1 / np.where(np.abs(d) < tiny, tiny, d)
                c = 1 + step / c
                c = np.where(np.abs(c) < tiny, tiny, c)
                h = h * d * c
        return h

    with np.errstate(all="ignore"):
        front = np.exp(a * np.log(x) + b * np.log1p(-x) - _log_beta(a, b))
        direct = front * fraction(a, np.full_like(x, b), x) / a
        other = 1 - front * fraction(np.full_like(x, b), a, 1 - x) / b
    out = np.where(turn, other, direct)
    return np.where(x <= 0, 0.0, np.where(x >= 1, 1.0, out))


def two_sided_p(t: np.ndarray, dof: np.ndarray) -> np.ndarray:
    t, dof = np.abs(np.asarray(t, float)), np.asarray(dof, float)
    out = np.full(t.shape, np.nan)
    some = np.isfinite(t) & np.isfinite(dof) & (dof > 0)
    small, large = some & (dof <= 1e5), some & (dof > 1e5)
    if small.any():
        out[small] = incomplete_beta(dof[small] / 2, 0.5, dof[small] / (dof[small] + t[small] ** 2))
    out[large] = [math.erfc(v / math.sqrt(2)) for v in t[large]]
    return out


@F.pandas_udf(DoubleType())
def welch_p(t: pd.Series, dof: pd.Series) -> pd.Series:
    """Two-sided p of Welch's t with its degrees of freedom."""
    return pd.Series(two_sided_p(t.to_numpy(dtype=float, na_value=np.nan), dof.to_numpy(dtype=float, na_value=np.nan))).where(lambda p: p.notna(), None)
