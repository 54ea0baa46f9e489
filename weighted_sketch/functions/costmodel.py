"""Expected comparisons of the early-stop builder."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def expected_comparisons(ratio: Column, m: int) -> Column:
    """For an element whose weight is `ratio` times the weight before it; a null ratio is the first element, which costs m."""
    logs = F.aggregate(F.sequence(F.lit(1), F.lit(m)), F.lit(0.0), lambda a, j: a + F.ln(j / (j + ratio)))
    return F.when(ratio.isNull(), F.lit(float(m))).otherwise(m * (1 - F.exp(logs)))


def expected_comparisons_gamma(ratio: float, m: int) -> float:
    """The same with gamma functions."""
    return m * (1 - math.exp(math.lgamma(m + 1) + math.lgamma(1 + ratio) - math.lgamma(m + 1 + ratio)))


def weight_before(df: DataFrame, block: int = 1 << 12) -> DataFrame:
    """df(i, weight) of one set with whole numbers as weights, with the sum of those before each; blocks of `i` are summed first, so that
    the windows of rows are bounded."""
    rows = df.withColumn("block", F.floor(F.col("i") / block))
    upto = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    sums = rows.groupBy("block").agg(F.sum("weight").alias("own")).select("block", F.coalesce(F.sum("own").over(upto), F.lit(0)).alias("earlier"))
    inside = F.sum("weight").over(Window.partitionBy("block").orderBy("i").rowsBetween(Window.unboundedPreceding, -1))
    return rows.join(sums, "block").withColumn("before", F.col("earlier") + F.coalesce(inside, F.lit(0))).drop("block", "earlier")


def weight_ratio(df: DataFrame, order: str = "i") -> DataFrame:
    """df(set_id, i, weight) with the ratio of each weight to the sum of those before it in its set."""
    before = Window.partitionBy("set_id").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("ratio", F.col("weight") / F.sum("weight").over(before))


def expected_curve(df: DataFrame, m: int) -> DataFrame:
    """df(set_id, i, weight) with each element's expected comparisons and their running total."""
    rows = weight_ratio(df).withColumn("expected", expected_comparisons(F.col("ratio"), m))
    upto = Window.partitionBy("set_id").orderBy("i").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.withColumn("expected_total", F.sum("expected").over(upto))


def expected_curve_repeats(df: DataFrame, m: int) -> DataFrame:
    """df(set_id, elem, i, weight): only an element's first occurrence adds to the weight before later ones."""
    first = F.row_number().over(Window.partitionBy("set_id", "elem").orderBy("i")) == 1
    rows = df.withColumn("adds", F.when(first, F.col("weight")).otherwise(0.0))
    before = Window.partitionBy("set_id").orderBy("i").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("ratio", F.col("weight") / F.sum("adds").over(before))
    return rows.withColumn("expected", expected_comparisons(F.col("ratio"), m))


def harmonic(n: int) -> float:
    return sum(1 / j for j in range(1, n + 1))


def comparison_bound(m: int, n: int, factor: int = 1) -> float:
    """Upper bound of all comparisons: factor 1 for equal weights, 2 for weights 1, 2, 3, ..."""
    return factor * m * harmonic(m) * harmonic(n)


def doubling_cost(m: int, n: int) -> float:
    """All comparisons when each weight equals the sum of those before it."""
    return m * (1 + (n - 1) * m / (m + 1))


def small_ratio_cost(m: int, alpha):
    """Leading term of the expected comparisons at ratio m^-(alpha + 1)."""
    return harmonic(m) / m**alpha


def order_stat_cdf(x: float, weight: float, r: int, m: int) -> float:
    """P(r-th smallest of m variates <= x)."""
    p = 1 - math.exp(-weight * x)
    return sum(math.comb(m, j) * p**j * (1 - p) ** (m - j) for j in range(r, m + 1))


def max_pdf(x: float, total: float, m: int) -> float:
    """Density of a sketch's largest value for sets of the given total weight."""
    return m * total * math.exp(-total * x) * (1 - math.exp(-total * x)) ** (m - 1)


def fit_time_model(points: list[tuple[int, int, float, float]]) -> tuple[float, float]:
    """(t1, t2) of dense seconds = t1 m n and early-stop seconds = t2 n, by least squares over (m, n, dense, early-stop)."""
    t1 = sum(m * n * d for m, n, d, _ in points) / sum((m * n) ** 2 for m, n, _, _ in points)
    t2 = sum(n * e for _, n, _, e in points) / sum(n * n for _, n, _, _ in points)
    return t1, t2
