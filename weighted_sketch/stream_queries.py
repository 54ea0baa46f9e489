"""Queries over streams made from the given tables; each runs to the end of what is there."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import estimators as est
from .operators import merge
from .operators.relation import elements
from .sources import tables
from .streaming import sketch_streams as ss

S = 16
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def shown(sketch: DataFrame) -> DataFrame:
    return sketch.select("set_id", F.col("k").cast("int").alias("k"), F.round(F.col("v") * 1e9, 3).alias("v_nano"))


def event_values(spark, sf) -> DataFrame:
    """(set_id, elem, weight, ts) of events with a positive value, by type."""
    e = tables.table(spark, sf, "events").where("value > 0")
    return e.select(F.col("event_type").alias("set_id"), F.col("event_id").alias("elem"), F.col("value").alias("weight"), F.col("ts").cast("timestamp").alias("ts"))


def daily(spark, sf) -> DataFrame:
    return tables.events_day(spark, sf)


@query
def stream_sketch_final(spark, sf):
    """Batches update a stored sketch; after the last it equals the sketch of all rows."""
    store = ss.SketchStore(spark, S)
    return shown(store.run(ss.replayed(daily(spark, sf), 4, "elem")))


@query
def stream_replay_batches(spark, sf):
    """A batch that comes twice changes nothing."""
    store = ss.SketchStore(spark, S)
    rows = daily(spark, sf)
    store.add(rows.where("elem % 2 = 0"), 0)
    store.add(rows.where("elem % 2 = 1"), 1)
    store.add(rows.where("elem % 2 = 1"), 2)
    return shown(store.read())


@query
def stream_dense_aggregation(spark, sf):
    return shown(ss.finished(ss.streaming_dense(ss.replayed(daily(spark, sf), 3, "elem"), S)))


@query
def stream_stateful_sketch(spark, sf):
    """The early-stop kernel in keyed state, merged over shards and updates."""
    out = ss.finished(ss.stateful_sketch(ss.replayed(daily(spark, sf), 3, "elem"), S), "append")
    return shown(merge.merge_sketches(out, ["set_id"]))


def _panes(spark, sf, window, batches=3):
    out = ss.finished(ss.windowed_dense(ss.replayed(event_values(spark, sf), batches, "ts"), S, window))
    return est.estimate_total(out.select(F.concat_ws("/", "set_id", F.date_format("window.start", "yyyy-MM-dd HH:mm")).alias("set_id"), "k", "v"), S).select("set_id", F.round("estimate", 2).alias("estimate"))


@query
def stream_window_sketch(spark, sf):
    """Tumbling days."""
    return _panes(spark, sf, F.window("ts", "1 day"))


@query
def stream_sliding_panes(spark, sf):
    """Sliding two-day windows every day."""
    return _panes(spark, sf, F.window("ts", "2 days", "1 day"))


@query
def stream_panes_merged(spark, sf):
    """The same two-day windows from stored day sketches, without rescanning: a union is a minimum."""
    days = ss.finished(ss.windowed_dense(ss.replayed(event_values(spark, sf), 3, "ts"), S, F.window("ts", "1 day")))
    two = days.select(F.explode(F.array(F.col("window.start"), F.col("window.start") - F.expr("interval 1 day"))).alias("start"), "set_id", "k", "v")
    both = merge.merge_sketches(two, {"set_id": F.concat_ws("/", "set_id", F.date_format("start", "yyyy-MM-dd HH:mm"))})
    return est.estimate_total(both, S).select("set_id", F.round("estimate", 2).alias("estimate"))


@query
def stream_session_sketch(spark, sf):
    """A user's sessions, closed by an hour without events, counted and weighed by a small sketch."""
    e = tables.table(spark, sf, "events").where("value > 0")
    rows = e.select("user_id", F.col("value").alias("weight"), F.col("ts").cast("timestamp").alias("ts"))

    def sessions(stream: DataFrame) -> DataFrame:
        # rows that a whole gap parts would meet, and times are whole microseconds: a gap of an hour parts sessions
        window = F.session_window("ts", "59 minutes 59 seconds 999999 microseconds").alias("window")
        return stream.withWatermark("ts", "1 hour").groupBy(window, "user_id").agg(F.count("*").alias("events"), F.round(F.sum("weight"), 2).alias("value"))

    # a session ends an hour after its last event, the watermark an hour before the closing row
    out = ss.in_time_order(rows, "ts", sessions, "3 hours")
    return out.select("user_id", F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "events", "value")


@query
def stream_late_rows(spark, sf):
    """Rows out of order but within the watermark's delay join their day as if they had come in time."""
    rows = event_values(spark, sf).withColumn("arrival", F.pmod(F.xxhash64("elem"), F.lit(3)))
    stream = ss.replayed(rows, 3, "arrival").drop("arrival")
    out = ss.finished(ss.windowed_dense(stream, S, F.window("ts", "10 days"), delay="60 days"))
    return est.estimate_total(out.select(F.concat_ws("/", "set_id", F.date_format("window.start", "yyyy-MM-dd")).alias("set_id"), "k", "v"), S).select("set_id", F.round("estimate", 2).alias("estimate"))


@query
def stream_dedup(spark, sf):
    """Repeats removed within a watermark; a sketch does not need it."""
    rows = event_values(spark, sf)
    twice = rows.unionByName(rows.where("elem % 10 = 0"))
    stream = ss.replayed(twice, 2, "ts").withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["elem"])
    return ss.finished(stream.groupBy("set_id").agg(F.count("*").alias("events")))


@query
def stream_stream_join(spark, sf):
    """Clicks followed by a purchase of the same user within an hour."""
    e = tables.table(spark, sf, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    path = ss.scratch(spark, "events")
    e.coalesce(1).write.parquet(path)
    read = lambda kind, p: spark.readStream.schema(e.schema).parquet(path).where(F.col("event_type") == kind).select(F.col("event_id").alias(f"{p}_id"), F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts")).withWatermark(f"{p}_ts", "1 hour")
    both = read("click", "c").join(read("purchase", "p"), F.expr("c_user = p_user AND p_ts >= c_ts AND p_ts <= c_ts + interval 1 hour"))
    return ss.finished(both, "append").select("c_id", "p_id")


@query
def generated_stream_total(spark, sf):
    """All events with ascending weights, as a stream in ten batches, against the sum of their weights."""
    rows = elements(tables.table(spark, sf, "events"), F.col("event_id"), F.col("event_id") + 1.0)
    total = rows.distinct().agg(F.sum("weight").alias("total"))
    stream = ss.replayed(rows, 10, "elem").repartition(spark.sparkContext.defaultParallelism, "elem")
    sketch = ss.finished(ss.streaming_dense(stream, S))
    return est.estimate_total(sketch, S).crossJoin(total).select("set_id", F.round(F.col("estimate") / F.col("total"), 6).alias("ratio"))  # one row each


@query
def generated_source(spark, sf):
    """The Python data source's elements with ascending weights, for all events: it makes the blocks of ids that the table has, and those
    of its elements that are events count."""
    ss.register_generated(spark)
    events, size = tables.table(spark, sf, "events").select(F.col("event_id").alias("elem")), 1 << 16
    starts = [r["start"] for r in events.select((F.floor(F.col("elem") / size) * size).alias("start")).where("start is not null").distinct().orderBy("start").collect()]
    source = spark.read.format("generated_elements").option("starts", ",".join(map(str, starts))).option("block", size).option("weights", "ascending").load()
    return events.join(source, "elem").agg(F.count("*").alias("n"), F.sum("weight").alias("weight"), F.min("elem").alias("low"), F.max("elem").alias("high"))


@query
def stream_activity(spark, sf):
    """Seconds and share of waiting, fetching, processing and updating over the batches of a feed, and the batch times."""
    store = ss.SketchStore(spark, S)
    store.run(ss.replayed(daily(spark, sf), 5, "elem"))
    every = sum(store.activity.values())
    rows = [(k, v, v / every) for k, v in store.activity.items()] + [(f"batch_{k}", float(v), None) for k, v in store.timing().items()]
    return spark.createDataFrame(rows, "activity string, value double, share double")
