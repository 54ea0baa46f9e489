"""Stored sketches: Parquet partitioned by builder, m and seed; sketches of different builds never meet."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

KEYS = ("builder", "profile", "m", "seed")


def save_sketch(sketch: DataFrame, path: str, *, builder: str, profile: str, m: int, seed: str = "", mode: str = "append") -> None:
    marked = sketch.select("set_id", "k", "v", F.lit(builder).alias("builder"), F.lit(profile).alias("profile"), F.lit(m).alias("m"), F.lit(seed or "none").alias("seed"))
    marked.write.partitionBy(*KEYS).mode(mode).parquet(path)


def load_sketch(spark: SparkSession, path: str, *, builder: str, profile: str, m: int, seed: str = "", sets: list[str] | None = None) -> DataFrame:
    """One build's sketches; partitions of other builds and sets that are not asked for are not read."""
    rows = spark.read.parquet(path).where((F.col("builder") == builder) & (F.col("profile") == profile) & (F.col("m") == m) & (F.col("seed") == (seed or "none")))
    if sets is not None:
        rows = rows.where(F.col("set_id").isin(sets))
    return rows.select("set_id", "k", "v")


def same_build(a: dict, b: dict) -> None:
    """Raise if two sketches' metadata forbid comparing them."""
    odd = [key for key in KEYS if a.get(key) != b.get(key)]
    if odd:
        raise ValueError("sketches differ in " + ", ".join(f"{k} ({a.get(k)!r}, {b.get(k)!r})" for k in odd))
