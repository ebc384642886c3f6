"""Cumulants and moments of sums of independent Bernoulli variables."""

from __future__ import annotations

from functools import cache
from math import comb

from pyspark.sql import Column
from pyspark.sql import functions as F


@cache
def bernoulli(k: int) -> tuple[int, ...]:
    """Coefficients (of p^0, p^1 ...) of the k-th cumulant of a Bernoulli variable: next = p (1 - p) d/dp of the one before."""
    if k == 1:
        return (0, 1)
    slope = [i * c for i, c in enumerate(bernoulli(k - 1))][1:]
    out = [0] * (len(slope) + 2)
    for i, c in enumerate(slope):
        out[i + 1] += c
        out[i + 2] -= c
    return tuple(out)


def poly(coefficients, x):
    """Horner's rule, for numbers and columns."""
    out = coefficients[-1] * (x * 0 + 1) if not isinstance(x, Column) else F.lit(float(coefficients[-1]))
    for c in reversed(coefficients[:-1]):
        out = out * x + c
    return out


def bernoulli_col(k: int, p: Column) -> Column:
    return poly(bernoulli(k), p)


def bernoulli_sql(k: int, p: str) -> str:
    return "(" + " + ".join(f"({c}) * ({p}) ** {i}" for i, c in enumerate(bernoulli(k)) if c) + ")"


def central_moments(kappa: list) -> list:
    """Central moments of order 0..n of cumulants kappa[0..n-1] (kappa[0] is the mean); for numbers and columns alike."""
    n = len(kappa)
    out = [1, 0]
    for m in range(2, n + 1):
        total = kappa[m - 1]
        for i in range(2, m - 1):
            total = total + comb(m - 1, i - 1) * kappa[i - 1] * out[m - i]
        out.append(total)
    return out[: n + 1]


def raw_moments(kappa: list) -> list:
    """Moments about zero of order 0..n."""
    out = [1]
    for m in range(1, len(kappa) + 1):
        total = kappa[m - 1]
        for i in range(1, m):
            total = total + comb(m - 1, i - 1) * kappa[i - 1] * out[m - i]
        out.append(total)
    return out


def cumulants_of_raw(m: list) -> list:
    """Cumulants of order 1..n of the moments about zero m[0..n]."""
    out = []
    for n in range(1, len(m)):
        total = m[n]
        for i in range(1, n):
            total = total - comb(n - 1, i - 1) * out[i - 1] * m[n - i]
        out.append(total)
    return out


def distinct_cumulant(k: int) -> dict[int, int]:
    """The k-th cumulant of the distinct count, as a sum of c[m] E_m, where E_m is its mean on the m-th derived stream.

    An item is absent with probability q, so its cumulant is (-1)^k times the Bernoulli one at q, and the sum over the
    items of q^m is M - E_m; the constants cancel.
    """
    return {m: (-1) ** (k + 1) * c for m, c in enumerate(bernoulli(k)) if c and m}
