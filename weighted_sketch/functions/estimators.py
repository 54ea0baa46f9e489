"""Estimates from sketches with their errors.

(m - 1) / sum is unbiased for the total weight; its relative standard error is 1 / sqrt(m - 2).
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def ordered_sum() -> Column:
    """Sum of v in the order of k, the same for any partitioning."""
    return F.aggregate(F.transform(F.array_sort(F.collect_list(F.struct("k", "v"))), lambda s: s["v"]), F.lit(0.0), lambda a, x: a + x)


def totals(sketch: DataFrame, m: int, keys: tuple[str, ...] = ("set_id",)) -> DataFrame:
    """(keys, filled, sum_v) of long sketches."""
    return sketch.groupBy(*keys).agg(F.count("*").alias("filled"), ordered_sum().alias("sum_v"))


def unbiased(sum_v: Column, m: int, filled: Column | None = None) -> Column:
    """The total weight; an incomplete sketch is an empty set's."""
    est = F.lit(float(m - 1)) / sum_v
    return est if filled is None else F.when(filled < m, 0.0).otherwise(est)


def estimate_total(sketch: DataFrame, m: int, keys: tuple[str, ...] = ("set_id",)) -> DataFrame:
    return totals(sketch, m, keys).select(*keys, unbiased(F.col("sum_v"), m, F.col("filled")).alias("estimate"))


def estimate_total_mle(sketch: DataFrame, m: int) -> DataFrame:
    """The plain maximum-likelihood estimate m / sum, biased upwards."""
    return totals(sketch, m).select("set_id", (F.lit(float(m)) / F.col("sum_v")).alias("estimate"))


def log_likelihood(m: int, sum_v: Column, rate: Column) -> Column:
    return m * F.ln(rate) - rate * sum_v


def likelihood_slope(m: int, sum_v: Column, rate: Column) -> Column:
    """Derivative of the log-likelihood; zero at m / sum."""
    return m / rate - sum_v


def se_total(m: int) -> float:
    """Relative standard error of a total."""
    if m < 3:
        raise ValueError("a variance needs m >= 3")
    return 1 / math.sqrt(m - 2)


def total_variance(total: Column, m: int) -> Column:
    return total * total / (m - 2)


def normal_quantile(level: float) -> float:
    """z with P(|Z| < z) = level, by bisection."""
    lo, hi = 0.0, 40.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if math.erf(mid / math.sqrt(2)) < level else (lo, mid)
    return lo


def confidence(estimate: Column, relative_se: float, level: float = 0.95) -> Column:
    """struct<lo, hi> from the normal law of the estimate."""
    z = normal_quantile(level) * relative_se
    return F.struct((estimate * (1 - z)).alias("lo"), (estimate * (1 + z)).alias("hi"))


def gamma_interval(m: int, level: float = 0.95) -> tuple[float, float]:
    """Factors (lo, hi) of m - 1 over the total's exact interval: quantiles of a gamma(m) sum, divided into estimate units."""

    def cdf(x: float) -> float:
        if x <= 0:
            return 0.0
        total, log_term = 0.0, -x
        for j in range(m):
            total += math.exp(log_term)
            log_term += math.log(x) - math.log(j + 1)
        return 1 - total

    def quantile(p: float) -> float:
        lo, hi = 0.0, 10.0 * m + 50
        for _ in range(200):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if cdf(mid) < p else (lo, mid)
        return lo

    return quantile((1 - level) / 2) / (m - 1), quantile((1 + level) / 2) / (m - 1)


def jaccard_variance(j: Column, m: int) -> Column:
    return j * (1 - j) / m


def product_variance(part: Column, universe: Column, m: Column | int, exact: bool = True) -> Column:
    """Variance of hits / m times the union's estimate; approximately part x universe / m."""
    if not exact:
        return part * universe / m
    return part * part / ((m - 2) * m) + (m - 1) * part * universe / ((m - 2) * m)


def expr_se(part: Column, universe: Column, m: Column | int, exact: bool = True) -> Column:
    """Relative standard error of a set expression's estimate; null for an empty one."""
    ok = part > 0
    return F.when(ok, F.sqrt(product_variance(part, universe, m, exact)) / part)


def exp_ks_statistic(sketch: DataFrame, m: int) -> DataFrame:
    """Kolmogorov-Smirnov distance of a sketch's values from the exponential law with the estimated rate."""
    from pyspark.sql import Window

    rate = totals(sketch, m).select("set_id", (F.lit(float(m - 1)) / F.col("sum_v")).alias("rate"))
    ranked = sketch.withColumn("r", F.row_number().over(Window.partitionBy("set_id").orderBy("v", "k"))).join(rate, "set_id")
    cdf = 1 - F.exp(-F.col("rate") * F.col("v"))
    gap = F.greatest(F.abs(cdf - F.col("r") / m), F.abs(cdf - (F.col("r") - 1) / m))
    return ranked.groupBy("set_id").agg(F.max(gap).alias("distance"))
