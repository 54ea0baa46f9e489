from __future__ import annotations

from weighted_sketch.operators.ordered import ordered_sketch
from weighted_sketch.sources import tables
from weighted_sketch.streaming import sketch_streams as ss


def values(sketch):
    return {(r.set_id, r.k): r.v for r in sketch.collect()}


def test_store_equals_batch_and_reports_times(spark, sf):
    rows = tables.events_day(spark, sf).where("set_id in ('all', 'click')")
    store = ss.SketchStore(spark, 8)
    assert store.read().count() == 0
    got = values(store.run(ss.replayed(rows, 3, "elem")))
    assert got == values(ordered_sketch(rows, 8))
    t = store.timing()
    assert t["batches"] >= 1 and t["max"] >= t["mean"] > 0


def test_store_goes_on_where_the_last_one_stopped(spark, sf, tmp_path):
    rows = tables.events_day(spark, sf).where("set_id in ('all', 'click')")
    even, odd = rows.where("elem % 2 = 0"), rows.where("elem % 2 = 1")
    even.repartition(3).write.parquet(f"{tmp_path}/feed")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/feed")
    first = ss.SketchStore(spark, 8, path=f"{tmp_path}/store")
    assert values(first.run(stream)) == values(ordered_sketch(even, 8))
    done = len(first.seconds)
    assert done == 3 and sorted(first._complete()) == [1, 2]  # the newest and the one before it
    (tmp_path / "store" / "version=9").mkdir()  # a write that was broken off
    odd.repartition(2).write.mode("append").parquet(f"{tmp_path}/feed")
    again = ss.SketchStore(spark, 8, path=f"{tmp_path}/store")
    assert again.version == 2 and values(again.read()) == values(ordered_sketch(even, 8))
    again.add(odd, 2)  # a batch number that is in the sketch already
    assert values(again.run(stream)) == values(ordered_sketch(rows, 8)) and len(again.seconds) == 2


def test_generated_stream_comes_in_batches(spark):
    ss.register_generated(spark)
    stream = spark.readStream.format("generated_elements").option("n", 2_500).option("batch", 1_000).option("slices", 2).option("weights", "ascending").load()
    sizes = []
    q = stream.writeStream.foreachBatch(lambda batch, n: sizes.append((batch.count(), batch.agg({"weight": "sum"}).first()[0]))).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert [n for n, _ in sizes if n] == [1_000, 1_000, 500] and sum(w for n, w in sizes if n) == 2_500 * 2_501 / 2


def test_sessions_of_many_slices_go_to_files(spark, tmp_path, monkeypatch):
    """Slices, open sessions across them, ties, null users, and no memory sink on the driver."""
    import datetime as dt
    import functools

    from weighted_sketch import stream_queries

    day = dt.datetime(2024, 1, 1)
    rows = [(i, u, float(1 + i % 3), day + dt.timedelta(minutes=m)) for i, (u, m) in enumerate([(u, m) for u in (1, 2, None) for m in (0, 30, 30, 89, 300, 359, 500, 501, 600)])]
    spark.createDataFrame(rows, "event_id long, user_id long, value double, ts timestamp_ntz").repartition(3).write.parquet(str(tmp_path / "events.parquet"))
    monkeypatch.setattr(ss, "in_time_order", functools.partial(ss.in_time_order, slice_rows=5))
    before = {t.name for t in spark.catalog.listTables() if t.name.startswith("sink_")}
    got = sorted((str(r.user_id), r.start[11:16], r.events) for r in stream_queries.stream_session_sketch(spark, str(tmp_path)).collect())
    one = [("00:00", 4), ("05:00", 2), ("08:20", 2), ("10:00", 1)]
    assert got == sorted((u, *x) for u in ("1", "2", "None") for x in one)
    assert {t.name for t in spark.catalog.listTables() if t.name.startswith("sink_")} == before


def test_sessions_of_no_events(spark, tmp_path):
    from weighted_sketch import stream_queries

    spark.createDataFrame([], "event_id long, user_id long, value double, ts timestamp_ntz").write.parquet(str(tmp_path / "events.parquet"))
    assert stream_queries.stream_session_sketch(spark, str(tmp_path)).collect() == []


def test_sessions_an_exact_gap_apart(spark, tmp_path):
    """An hour between two events parts them, as in the SQL."""
    import datetime as dt

    from weighted_sketch import stream_queries

    rows = [(i, 1, 1.0, dt.datetime(2024, 1, 1, h)) for i, h in enumerate((0, 1, 5))]
    spark.createDataFrame(rows, "event_id long, user_id long, value double, ts timestamp_ntz").write.parquet(str(tmp_path / "events.parquet"))
    assert sorted(r.start[11:16] for r in stream_queries.stream_session_sketch(spark, str(tmp_path)).collect()) == ["00:00", "01:00", "05:00"]
