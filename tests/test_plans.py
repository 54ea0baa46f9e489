from __future__ import annotations

from pyspark.sql import functions as F

from weighted_sketch.operators import ordered
from weighted_sketch.operators.dense import dense_sketch
from weighted_sketch.sources import tables


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_rejection_stays_in_the_jvm_without_shuffle(spark, sf):
    rows = tables.parts_flat(spark, sf)
    bounds = spark.createDataFrame([("all", 1e-5)], f"set_id string, {ordered.BOUND} double")
    text = plan(ordered.reject(ordered.bounded(rows, bounds), 16, profile="wide64"))
    assert "Python" not in text and "MapInArrow" not in text
    assert "Exchange hashpartitioning" not in text


def test_scan_is_pruned(spark, sf):
    text = plan(tables.parts_flat(spark, sf))
    assert "ReadSchema: struct<p_partkey:bigint,p_retailprice:double>" in text
    day = plan(tables.events_day(spark, sf))
    assert "PushedFilters: [" in day and "props" not in day


def test_dense_builder_shuffles_partial_minima_once(spark, sf):
    text = plan(dense_sketch(tables.parts_flat(spark, sf), 16))
    assert text.count("Exchange hashpartitioning") == 1 and "partial_min" in text


def test_tags_share_one_scan(spark, sf):
    text = plan(tables.orders_year(spark, sf).groupBy("set_id").agg(F.count("*")))
    assert text.count("orders.parquet") == 1
