"""Efficiency, precision, recall, quality, goodness, F-measure, rank correlation, t quantiles."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W


def check_weight(w: float) -> float:
    if not 0.0 <= w <= 1.0:
        raise ValueError(f"w must lie between 0 and 1, not {w}")
    return float(w)


def efficiency(seconds: float) -> float:
    """Inverse of the execution time."""
    if seconds <= 0:
        raise ValueError("an execution takes time")
    return 1.0 / seconds


def precision(result: DataFrame, ideal: DataFrame) -> float:
    """Share of the distinct result tuples that are in ideal; 0 for an empty result."""
    return precision_recall(result, ideal)[0]


def recall(result: DataFrame, ideal: DataFrame) -> float:
    """Share of the distinct ideal tuples that are found; 0 if there are none."""
    return precision_recall(result, ideal)[1]


def precision_recall(result: DataFrame, ideal: DataFrame) -> tuple[float, float]:
    """Both in one pass: tuples are tagged by side and met by grouping, nulls being equal to nulls."""
    cols = result.columns
    both = result.select(*cols, F.lit(1).alias("_r"), F.lit(0).alias("_i")).unionByName(
        ideal.select(*cols, F.lit(0).alias("_r"), F.lit(1).alias("_i"))
    )
    each = both.groupBy(*cols).agg(F.max("_r").alias("r"), F.max("_i").alias("i"))
    n = each.agg(F.sum("r").alias("r"), F.sum("i").alias("i"), F.sum(F.col("r") * F.col("i")).alias("both")).first()
    r, i, hit = (n[k] or 0 for k in ("r", "i", "both"))
    return (hit / r if r else 0.0), (hit / i if i else 0.0)


def quality(p: float, r: float, alpha: float = 0.5) -> float:
    """Weighted geometric mean of precision and recall; alpha is precision's weight."""
    if p <= 0 or r <= 0:
        return 0.0
    return p**alpha * r ** (1 - alpha)


def goodness(q: float, e: float, w: float) -> float:
    """quality ** w * efficiency ** (1 - w); an answer without quality is worth 0 even at w = 0."""
    check_weight(w)
    return 0.0 if q <= 0 else q**w * e ** (1 - w)


def f_measure(p: float, r: float, beta: float = 1.0) -> float:
    b = beta * beta
    return 0.0 if p + r <= 0 else (1 + b) * p * r / (b * p + r) if b * p + r else 0.0


def spearman(df: DataFrame, est: str, act: str, by: list[str] | None = None) -> DataFrame:
    """Rank correlation, ties at their average rank, for each group of by."""
    by = by or []
    part = W.Window.partitionBy(*by) if by else W.Window.partitionBy(F.lit(1))

    def ranked(c):
        # Mean of the first and the last place of the ties, from one sort.
        upto = part.orderBy(c)
        return (F.rank().over(upto) + F.count(F.lit(1)).over(upto)) / 2.0

    r = df.select(*by, ranked(est).alias("re"), ranked(act).alias("ra"))
    # Null where one side has a single rank.
    spread = F.sqrt(F.var_pop("re") * F.var_pop("ra"))
    agg = F.try_divide(F.covar_pop("re", "ra"), spread).alias("spearman")
    return r.groupBy(*by).agg(agg, F.count(F.lit(1)).alias("n")) if by else r.agg(agg, F.count(F.lit(1)).alias("n"))


def t_quantile(p: float, df: int) -> float:
    """Quantile of Student's t, by bisection on its distribution function."""
    lo, hi = -1e3, 1e3
    for _ in range(200):
        mid = (lo + hi) / 2
        if t_cdf(mid, df) < p:
            lo = mid
        else:
            hi = mid
    return (lo + hi) / 2


def t_cdf(t: float, df: int) -> float:
    x = df / (df + t * t)
    tail = 0.5 * incomplete_beta(df / 2, 0.5, x)
    return 1 - tail if t > 0 else tail


def incomplete_beta(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta function, by its continued fraction."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - incomplete_beta(b, a, 1 - x)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) / a
    c, d, tiny = 1.0, 1 - (a + b) * x / (a + 1), 1e-30
    d = 1 / (d if abs(d) > tiny else tiny)
    f = d
    for m in range(1, 300):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            d = 1 / (d if abs(d) > tiny else tiny)
            c = 1 + num / c
            c = c if abs(c) > tiny else tiny
            f *= c * d
        if abs(c * d - 1) < 1e-13:
            break
    return front * f


def z_quantile(p: float) -> float:
    """Quantile of the normal distribution."""
    from statistics import NormalDist

    return NormalDist().inv_cdf(p)
