"""Merging, truncating and reshaping sketches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def merge_sketches(sketch: DataFrame, keys: dict[str, Column] | list[str]) -> DataFrame:
    """Position-wise minima over all rows of a key: the sketch of the union of the sets."""
    columns = [c.alias(n) for n, c in keys.items()] if isinstance(keys, dict) else [F.col(k) for k in keys]
    names = list(keys)
    return sketch.select(*columns, "k", "v").groupBy(*names, "k").agg(F.min("v").alias("v"))


def to_wide(sketch: DataFrame, m: int, keys: tuple[str, ...] = ("set_id",)) -> DataFrame:
    """(keys, v ARRAY): positions in order, infinite where nothing was drawn."""
    table = F.map_from_entries(F.collect_list(F.struct("k", "v")))
    filled = F.transform(F.sequence(F.lit(1), F.lit(m)), lambda k: F.coalesce(F.element_at("t", k.cast("int")), F.lit(float("inf"))))
    return sketch.groupBy(*keys).agg(table.alias("t")).select(*keys, filled.alias("v"))


def to_long(wide: DataFrame) -> DataFrame:
    keys = [c for c in wide.columns if c != "v"]
    return wide.select(*keys, F.posexplode("v").alias("p", "v")).select(*keys, (F.col("p") + 1).alias("k"), "v").where("v < double('Infinity')")


def sketch_union(a: Column, b: Column) -> Column:
    """Union of two wide sketches."""
    return F.zip_with(a, b, lambda x, y: F.least(x, y))


def truncate(sketch: DataFrame, m: int) -> DataFrame:
    """The first m positions, which are a sketch of their own."""
    return sketch.where(F.col("k") <= m)
