"""Closed-form guarantees: how likely a pattern survives a fold, and how many rounds a wanted certainty takes."""

from __future__ import annotations

import math
from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from graphfold.functions.codes import Code


def keep_probability(hist: dict[int, int], quota: dict[int, int]) -> float:
    """The chance that one embedding's equal labels fall into different slots: for each label x (x-1) ... / x^m."""
    q = 1.0
    for label, m in hist.items():
        x = quota.get(label, 0)
        for j in range(m):
            q *= max(x - j, 0) / x if x > 0 else 0.0
    return q


def keep_probability_col(m: Column, x: Column) -> Column:
    """One label's factor as a native expression: m vertices of the label in the pattern, x slots."""
    i, y = m.cast("int"), x.cast("double")
    steps = F.sequence(F.lit(0), i - 1)
    return F.when(i <= 0, F.lit(1.0)).when(y <= 0, F.lit(0.0)).otherwise(F.aggregate(steps, F.lit(1.0), lambda q, j: q * F.greatest(y - j, F.lit(0.0)) / y))


def is_safe(code: Code) -> bool:
    """A pattern without repeated labels is never lost."""
    return all(n == 1 for n in code.histogram.values())


def binom_cdf(k: int, n: int, q: float) -> float:
    """Pr[B(n, q) <= k], summed from the smallest term up, in logarithms so that no term underflows."""
    if k < 0:
        return 0.0
    if k >= n or q <= 0:
        return 1.0
    if q >= 1:
        return 0.0
    terms = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(q) + (n - i) * math.log1p(-q) for i in range(k + 1)]
    top = max(terms)
    return min(1.0, math.exp(top) * math.fsum(math.exp(t - top) for t in terms))


def support_drop_bound(s: int, s_low: int, q: float) -> float:
    """Bound on the chance that a pattern of support s has support s_low or less in the folds."""
    return binom_cdf(s_low, s, q)


def miss_bound(min_sup: int, lo_sup: int, q: float) -> float:
    """Bound on the chance that a frequent pattern stays below lo_sup in one round."""
    return binom_cdf(lo_sup - 1, min_sup, q)


def overall_miss(miss: float, rounds: int) -> float:
    return miss**rounds


def rounds_needed(eps: float, miss: float) -> int:
    """Rounds after which a pattern that one round misses with probability `miss` is missed with eps at most."""
    if not 0 < eps < 1:
        raise ValueError("eps is between 0 and 1")
    if miss <= 0:
        return 1
    if miss >= 1 - 1e-12:
        raise ValueError("every round may miss the pattern; lower lo_sup or keep more vertices")
    return max(1, math.ceil(math.log(eps) / math.log(miss) - 1e-12))


def rounds_column(eps: Column, miss: Column) -> Column:
    """rounds_needed as a native expression, for a miss below 1."""
    return F.when(miss <= eps, 1).otherwise(F.ceil(F.ln(eps) / F.ln(miss) - 1e-12).cast("int"))


def poisson_binomial_cdf(k: int, qs: Sequence[float]) -> float:
    """Pr[at most k of independent events], for graphs whose quotas, and so keep-probabilities, differ."""
    if k < 0:
        return 0.0
    dist = [1.0] + [0.0] * min(k, len(qs))
    for n, q in enumerate(qs, 1):
        for i in range(min(n, len(dist) - 1), 0, -1):
            dist[i] = dist[i] * (1 - q) + dist[i - 1] * q
        dist[0] *= 1 - q
    return min(1.0, math.fsum(dist))


def schedule(min_sup: float | int, n: int, eps: float, theta: float, grid: Sequence[float | int]) -> list[tuple[int, float, int | None]]:
    """(lo_sup, miss bound, rounds) for each lowered threshold of a grid; rounds is None where no number suffices."""
    from graphfold.plans.engine import threshold

    out = []
    for g in grid:
        lo = threshold(n, g)
        miss = miss_bound(threshold(n, min_sup), lo, theta)
        try:
            out.append((lo, miss, rounds_needed(eps, miss)))
        except ValueError:
            out.append((lo, miss, None))
    return out


#: ln n! less the leading terms of its series, for n up to 15; beyond these the series below holds to the last digit.
_SMALL = [0.0, *(math.lgamma(n + 1) - (n + 0.5) * math.log(n) + n - 0.5 * math.log(2 * math.pi) for n in range(1, 16))]


def _correction(x: Column) -> Column:
    z = 1 / (x * x)
    series = (1 / 12 - (1 / 360 - (1 / 1260 - z / 1680) * z) * z) / x
    return F.when(x <= 15, F.get(F.array(*[F.lit(v) for v in _SMALL]), x.cast("int"))).otherwise(series)


def _term(k: Column, n: Column, q: Column) -> Column:
    """Pr[B(n, q) = k]. The large parts of the logarithm cancel within k ln(k / nq) + nq - k, so none is lost."""
    off = lambda x, mean: x * F.ln(x / mean) + mean - x
    log = _correction(n) - _correction(k) - _correction(n - k) - off(k, n * q) - off(n - k, n * (1 - q))
    inner = F.exp(log) * F.sqrt(n / (2 * math.pi * k * (n - k)))
    return F.when(k <= 0, F.exp(n * F.log1p(-q))).when(k >= n, F.exp(n * F.ln(q))).otherwise(inner)


def cdf_column(k: Column, n: Column, q: Column) -> Column:
    """binom_cdf as a native expression: one exact term at the end of the smaller tail, the others by recurrence from it.

    Each term is the one before times a ratio below 1 on that side of the mode, so nothing under- or overflows; terms
    more than 40 deviations away are left out, which no double shows."""
    k, n, q = (c.cast("double") for c in (k, n, q))
    odds, far = q / (1 - q), 40 * F.sqrt(n) + 100
    first = F.struct(F.lit(1.0).alias("t"), F.lit(1.0).alias("s"))
    walk = lambda most: F.when(most >= 1, F.sequence(F.lit(1), F.least(most, far).cast("int"))).otherwise(F.array().cast("array<int>"))
    down = lambda a, j: F.struct((a["t"] * (k - j + 1) / ((n - k + j) * odds)).alias("t"), (a["s"] + a["t"] * (k - j + 1) / ((n - k + j) * odds)).alias("s"))
    up = lambda a, j: F.struct((a["t"] * (n - k - j) * odds / (k + 1 + j)).alias("t"), (a["s"] + a["t"] * (n - k - j) * odds / (k + 1 + j)).alias("s"))
    low = _term(k, n, q) * F.aggregate(walk(k), first, down, lambda a: a["s"])
    high = 1 - _term(k + 1, n, q) * F.aggregate(walk(n - k - 1), first, up, lambda a: a["s"])
    inner = F.when(k <= n * q, low).otherwise(high)
    return F.when(k < 0, 0.0).when(k >= n, 1.0).when(q <= 0, 1.0).when(q >= 1, 0.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), inner)))


def register(spark) -> None:
    """Functions for SQL: binom_cdf(k, n, q), poisson_binomial_cdf(k, qs), is_min_code(text), canonical_code(text)."""
    from graphfold.functions.codes import is_min, min_code, parse

    @F.pandas_udf("double")
    def binom(k: pd.Series, n: pd.Series, q: pd.Series) -> pd.Series:
        return pd.Series([binom_cdf(int(a), int(b), float(c)) for a, b, c in zip(k, n, q, strict=True)])

    @F.pandas_udf("double")
    def poisson(k: pd.Series, qs: pd.Series) -> pd.Series:
        return pd.Series([poisson_binomial_cdf(int(a), list(b)) for a, b in zip(k, qs, strict=True)])

    @F.pandas_udf("boolean")
    def minimal(text: pd.Series) -> pd.Series:
        return text.map(lambda t: is_min(parse(t)))

    @F.pandas_udf("string")
    def canonical(text: pd.Series) -> pd.Series:
        return text.map(lambda t: min_code(*parse(t).graph()).text)

    for name, f in (("binom_cdf", binom), ("poisson_binomial_cdf", poisson), ("is_min_code", minimal), ("canonical_code", canonical)):
        spark.udf.register(name, f)
