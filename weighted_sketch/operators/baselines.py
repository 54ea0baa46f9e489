"""Baselines: exact answers, k minimum values, HyperLogLog and theta sketches, sampling by element."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import uniform_draw
from ..plans import setexpr as sx


def membership(df: DataFrame, sets: list[str]) -> DataFrame:
    """(elem, weight, mask): one shuffle of the elements; bit i belongs to sets[i]."""
    bit = F.coalesce(*[F.when(F.col("set_id") == s, F.lit(1 << i)) for i, s in enumerate(sets)], F.lit(0)).cast("long")
    return df.groupBy("elem").agg(F.max("weight").alias("weight"), F.bit_or(bit).alias("mask"))


def exact_exprs(df: DataFrame, exprs: dict[str, str]) -> DataFrame:
    """(expr, distinct, total) exactly."""
    sets = sorted({s for e in exprs.values() for s in sx.names(e)})
    conds = {n: sx.compile_mask(e, F.col("mask"), sets) & (F.col("mask") != 0) for n, e in exprs.items()}
    one = membership(df.where(F.col("set_id").isin(sets)), sets).agg(
        *[F.coalesce(F.sum(c.cast("long")), F.lit(0)).alias(f"n_{i}") for i, c in enumerate(conds.values())], *[F.coalesce(F.sum(F.when(c, F.col("weight"))), F.lit(0.0)).alias(f"w_{i}") for i, c in enumerate(conds.values())]
    )
    return one.select(F.explode(F.array(*[F.struct(F.lit(n).alias("expr"), F.col(f"n_{i}").alias("distinct"), F.col(f"w_{i}").alias("total")) for i, n in enumerate(exprs)])).alias("x")).select("x.*")


def exact_setops(df: DataFrame, expr: str) -> DataFrame:
    """The elements of an expression by INTERSECT, EXCEPT and UNION."""
    one = lambda n: df.where(F.col("set_id") == n).select("elem").distinct()
    every = df.where(F.col("set_id").isin(sx.names(expr))).select("elem").distinct()
    return sx.fold(sx.parsed(expr), one, lambda x: every.exceptAll(x), lambda x, y: x.intersect(y), lambda x, y: x.union(y).distinct())


def kmv_sketch(df: DataFrame, k: int, seed: str = "") -> DataFrame:
    """(set_id, r, h): each set's k smallest distinct hashes.

    Ranks are taken within slices first, so that no task sees all of a set's elements.
    """
    rows = df.select("set_id", uniform_draw(F.col("elem"), 0, "h", seed).alias("h")).distinct()
    part = F.floor(F.col("h") * (1 << 20)) % 64
    local = rows.withColumn("slice", part).withColumn("r", F.row_number().over(Window.partitionBy("set_id", "slice").orderBy("h"))).where(F.col("r") <= k)
    return local.withColumn("r", F.row_number().over(Window.partitionBy("set_id").orderBy("h"))).where(F.col("r") <= k).select("set_id", "r", "h")


def kmv_distinct(sketch: DataFrame, k: int) -> DataFrame:
    """(set_id, estimate): (k - 1) / k-th value, or the count itself of sets with fewer elements."""
    own = sketch.groupBy("set_id").agg(F.count("*").alias("n"), F.max("h").alias("h"))
    return own.select("set_id", F.when(F.col("n") < k, F.col("n").cast("double")).otherwise((k - 1) / F.col("h")).alias("estimate"))


def kmv_pair(sketch: DataFrame, a: str, b: str, k: int) -> DataFrame:
    """(union_total, jaccard, intersection_total) of two sets from the k smallest of their union."""
    both = sketch.where(F.col("set_id").isin(a, b)).groupBy("h").agg(F.count("*").alias("n"))
    low = both.orderBy("h").limit(k)
    one = low.agg(F.count("*").alias("c"), F.max("h").alias("h"), F.sum((F.col("n") == 2).cast("long")).alias("shared"))
    union = F.when(F.col("c") < k, F.col("c").cast("double")).otherwise((k - 1) / F.col("h"))
    j = F.col("shared") / F.col("c")
    return one.select(union.alias("union_total"), j.alias("jaccard"), (j * union).alias("intersection_total"))


def hll_distinct(df: DataFrame, rsd: float = 0.02) -> DataFrame:
    return df.groupBy("set_id").agg(F.approx_count_distinct("elem", rsd).alias("estimate"))


def theta_setops(df: DataFrame, a: str, b: str) -> DataFrame:
    """(union_total, intersection_total, difference_total) from Spark's own theta sketches."""
    own = lambda s: F.theta_sketch_agg(F.when(F.col("set_id") == s, F.col("elem")))
    one = df.where(F.col("set_id").isin(a, b)).agg(own(a).alias("a"), own(b).alias("b"))
    est = F.theta_sketch_estimate
    return one.select(est(F.theta_union("a", "b")).alias("union_total"), est(F.theta_intersection("a", "b")).alias("intersection_total"), est(F.theta_difference("a", "b")).alias("difference_total"))


def sample_exprs(df: DataFrame, exprs: dict[str, str], p: float, seed: str = "") -> DataFrame:
    """exact_exprs on a sample of elements (not rows), scaled up."""
    kept = df.where(uniform_draw(F.col("elem"), 0, "s", seed) < p)
    return exact_exprs(kept, exprs).select("expr", (F.col("distinct") / p).alias("distinct"), (F.col("total") / p).alias("total"))


def relative_error(estimate: Column, exact: Column) -> Column:
    """Percent."""
    return 100 * F.abs(estimate / exact - 1)
