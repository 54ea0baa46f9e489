"""The element relation (set_id, elem, weight): one row for each occurrence of an element in a set."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def elements(df: DataFrame, elem: Column, weight: Column | float = 1.0, set_id: Column | str = "all") -> DataFrame:
    """An element relation; rows with a null element are left out."""
    w = weight if isinstance(weight, Column) else F.lit(float(weight))
    s = set_id if isinstance(set_id, Column) else F.lit(set_id)
    return df.select(s.cast("string").alias("set_id"), elem.alias("elem"), w.cast("double").alias("weight")).where("elem is not null")


def usable(df: DataFrame, domain: str = "drop") -> DataFrame:
    """Rows whose weight is positive and finite; other rows are dropped, clamped to zero weight (which adds nothing), or an error."""
    good = F.col("weight").isNotNull() & ~F.isnan("weight") & (F.col("weight") > 0) & (F.col("weight") < float("inf"))
    if domain in ("drop", "clamp"):
        return df.where(good)
    if domain == "error":
        return df.where(F.when(good, F.lit(True)).otherwise(F.raise_error(F.lit("weight is not positive and finite")).cast("boolean")))
    raise ValueError(f"unknown weight domain {domain!r}")


def resolved(df: DataFrame, conflict: str = "max") -> DataFrame:
    """One weight for each element, over all sets: the largest, the smallest, the first in order of size, or an error."""
    own = df.groupBy("elem").agg(F.min("weight").alias("low"), F.max("weight").alias("high"))
    if conflict == "error":
        w = F.when(F.col("low") == F.col("high"), F.col("low")).otherwise(F.raise_error(F.lit("an element has two weights")).cast("double"))
    else:
        w = {"max": F.col("high"), "min": F.col("low"), "first": F.col("low")}[conflict]
    return df.drop("weight").join(own.select("elem", w.alias("weight")), "elem").select("set_id", "elem", "weight")


def validate_weights(df: DataFrame) -> DataFrame:
    """(elem, low, high, occurrences) of elements that come with more than one weight."""
    own = df.groupBy("elem").agg(F.min("weight").alias("low"), F.max("weight").alias("high"), F.count("*").alias("occurrences"))
    return own.where(~F.col("low").eqNullSafe(F.col("high")))


def tagged(df: DataFrame, tags: dict[str, Column], elem: str = "elem", weight: str = "weight") -> DataFrame:
    """An element relation of many sets from one scan: a row goes to every set whose condition it meets."""
    names = F.array_compact(F.array(*[F.when(cond, F.lit(name)) for name, cond in tags.items()]))
    return df.select(F.explode(names).alias("set_id"), F.col(elem).alias("elem"), F.col(weight).cast("double").alias("weight"))


def features(df: DataFrame, weights: dict[str, Column], elem: Column, set_id: Column | str = "all") -> DataFrame:
    """(set_id, feature, elem, weight): a row for each weight column of an element."""
    s = set_id if isinstance(set_id, Column) else F.lit(set_id)
    table = F.create_map(*[x for name, w in weights.items() for x in (F.lit(name), w.cast("double"))])
    return df.select(s.cast("string").alias("set_id"), elem.alias("elem"), F.explode(table).alias("feature", "weight"))
