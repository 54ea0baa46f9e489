"""Sketches over streams: update by batch, streaming aggregation, keyed state, windows, and generated streams.

A minimum is commutative and idempotent: replayed batches, duplicates and late rows that are still admitted leave the same sketch
as one batch over all rows. It can't be undone, so time windows are kept as panes of their own and merged.
"""

from __future__ import annotations

import sys
import time
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

from ..functions.hashing import PORTABLE, exp_variate, uniform_draw
from ..operators.dense import dense_sketch
from ..operators.kernel import INF, Kernel, PortableDraws
from ..operators.ordered import update_sketch
from ..operators.relation import usable
from ..sources.shared import scratch


def file_stream(spark: SparkSession, folder: str, name: str, files_per_trigger: int | None = None) -> DataFrame:
    """The Parquet table `name` below a folder as a stream of files."""
    schema = spark.read.parquet(f"{folder}/{name}").schema
    reader = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true")
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(f"{folder}/{name}")


def replayed(df: DataFrame, batches: int, order: str) -> DataFrame:
    """A batch table as a stream of files, one for each slice of its rows in the order of a column."""
    path = scratch(df.sparkSession, "replay")
    df.repartitionByRange(batches, order).write.parquet(path)
    schema = df.schema
    return df.sparkSession.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def written(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Append what a stream holds now to a table of files; a later call with the same checkpoint goes on from there."""
    stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()


def finished(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """All that a stream holds now. Rows that are appended go to files; a complete result goes through a memory sink on the driver, so it has
    to be small."""
    spark, name = stream.sparkSession, f"sink_{uuid.uuid4().hex}"
    if mode == "append":
        path = scratch(spark, "sink")
        written(stream, path, scratch(spark, "checkpoint"))
        return spark.read.schema(stream.schema).parquet(path)
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", scratch(spark, "checkpoint"))
    writer.trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def in_time_order(df: DataFrame, time_col: str, query: Callable[[DataFrame], DataFrame], close: str, slice_rows: int = 1 << 20) -> DataFrame:
    """All rows that the streaming query appends over a batch table whose rows come in the order of a time.

    The feed gets a slice of about `slice_rows` rows at a time, and each is done before the next comes, so no row is late and the
    state is that of one slice and what it leaves open. Last comes a row of nulls `close` after the last time, which moves the watermark past all that is open.
    """
    spark, at = df.sparkSession, F.unix_micros(F.col(time_col).cast("timestamp"))
    feed, sink, checkpoint = (scratch(spark, name) for name in ("feed", "sink", "checkpoint"))
    slices = max(1, -(-df.count() // slice_rows))
    cuts = df.agg(F.percentile_approx(at, [i / slices for i in range(1, slices)] or [0.5], max(1_000, 10 * slices)).alias("cuts")).first()["cuts"] or []
    cuts = [None, *(sorted(set(cuts)) if slices > 1 else []), None]
    last = df.agg((F.max(time_col) + F.expr(f"interval {close}")).alias("last"))
    parts = [df.where((at > low if low is not None else F.lit(True)) & (at <= high if high is not None else F.lit(True))) for low, high in zip(cuts[:-1], cuts[1:], strict=True)]
    parts.append(last.select(*[(F.col("last") if f.name == time_col else F.lit(None)).cast(f.dataType).alias(f.name) for f in df.schema]))
    for part in parts:
        part.write.mode("append").parquet(feed)
        stream = query(spark.readStream.schema(df.schema).parquet(feed))
        written(stream, sink, checkpoint)
    return spark.read.schema(stream.schema).parquet(sink)


class SketchStore:
    """A versioned sketch: every batch writes a new version, which counts once its write is complete, so readers never see half a batch.

    With a path, a later store on the same path goes on where the last one stopped: the newest complete version is its sketch, and
    the stream's own checkpoint, which stands beside it, says which batch comes next. The version before the newest stays for
    readers that have begun; older ones are deleted.
    """

    def __init__(self, spark: SparkSession, m: int, seed: str = "", path: str | None = None):
        self.spark, self.m, self.seed, self.path = spark, m, seed, path or scratch(spark, "store")
        self.seconds: list[float] = []
        self.activity = {"waiting": 0.0, "fetching": 0.0, "processing": 0.0, "updating": 0.0}
        self.ended: float | None = None
        self.version = max(self._complete(), default=None)

    def _folder(self, tail: str = ""):
        """(file system, path) of a folder of the store, in whatever store of files it is."""
        where = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}{tail}")
        return where.getFileSystem(self.spark._jsc.hadoopConfiguration()), where

    def _complete(self) -> list[int]:
        files, top = self._folder()
        if not files.exists(top):
            return []
        names = [s.getPath().getName() for s in files.listStatus(top)]
        numbers = [int(n.removeprefix("version=")) for n in names if n.startswith("version=")]
        return [n for n in numbers if files.exists(self._folder(f"/version={n}/_SUCCESS")[1])]

    def read(self) -> DataFrame:
        if self.version is None:
            return self.spark.createDataFrame([], "set_id string, k int, v double")
        return self.spark.read.schema("set_id string, k int, v double").parquet(f"{self.path}/version={self.version}")

    def add(self, batch: DataFrame, number: int) -> None:
        """One micro-batch; one that is in the sketch already, after a restart, is left out."""
        if self.version is not None and number <= self.version:
            return
        began = time.time()
        if self.ended is not None:
            self.activity["waiting"] += began - self.ended
        batch = batch.persist()
        batch.count()
        fetched = time.time()
        new = update_sketch(self.read(), batch, self.m, self.seed)
        planned = time.time()
        new.write.mode("overwrite").parquet(f"{self.path}/version={number}")
        batch.unpersist()
        last, self.version, self.ended = self.version, number, time.time()
        for old in self._complete():
            if last is not None and old < last:
                files, where = self._folder(f"/version={old}")
                files.delete(where, True)
        self.seconds.append(self.ended - began)
        for name, spent in (("fetching", fetched - began), ("processing", planned - fetched), ("updating", self.ended - planned)):
            self.activity[name] += spent

    def run(self, stream: DataFrame) -> DataFrame:
        q = stream.writeStream.foreachBatch(self.add).option("checkpointLocation", f"{self.path}/checkpoint").trigger(availableNow=True).start()
        q.awaitTermination()
        return self.read()

    def timing(self) -> dict[str, float]:
        s = np.array(self.seconds or [0.0])
        return {"batches": len(self.seconds), "mean": float(s.mean()), "sd": float(s.std()), "max": float(s.max())}


def streaming_dense(stream: DataFrame, m: int, seed: str = "") -> DataFrame:
    """(set_id, k, v) as a streaming aggregation; its state is one row for each set and position."""
    return dense_sketch(stream, m, seed)


def windowed_dense(stream: DataFrame, m: int, window, time_col: str = "ts", delay: str = "1 hour", seed: str = "") -> DataFrame:
    """(window, set_id, k, v) for a window column over an event-time stream(set_id, elem, weight, time)."""
    fan = usable(stream).withWatermark(time_col, delay).select(window.alias("window"), "set_id", "elem", "weight", F.explode(F.sequence(F.lit(1), F.lit(m))).alias("k"))
    return fan.groupBy("window", "set_id", "k").agg(F.min(exp_variate(uniform_draw(F.col("elem"), F.col("k"), "e", seed, PORTABLE), F.col("weight"))).alias("v"))


def stateful_sketch(stream: DataFrame, m: int, seed: str = "", shards: int = 4) -> DataFrame:
    """(set_id, k, v) updates of the early-stop kernel kept in keyed state; a set is spread over shards, merge by minimum."""

    def update(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        old = np.array(state.get[0]) if state.exists else np.full(m, INF)
        kernel = Kernel(m, values=old)
        for frame in frames:
            for elem, weight in zip(frame["elem"], frame["weight"], strict=True):
                kernel.add(PortableDraws(elem, seed), float(weight))
        state.update((kernel.v.tolist(),))
        changed = np.flatnonzero(kernel.v < old)
        yield pd.DataFrame({"set_id": [key[0]] * len(changed), "k": (changed + 1).astype("int32"), "v": kernel.v[changed]})

    rows = usable(stream).select("set_id", F.col("elem").cast("string").alias("elem"), "weight", F.pmod(F.xxhash64("elem"), F.lit(shards)).cast("int").alias("shard"))
    return rows.groupBy("set_id", "shard").applyInPandasWithState(update, "set_id string, k int, v double", "v array<double>", "append", "NoTimeout")


class GeneratedElements(DataSource):
    """Elements 0..n-1 in slices, with weights from a seeded generator or ascending ones (1..n); a batch source, and a stream in batches of
    `batch` elements that come `delay` seconds apart. A stream begins anew with each query. With `starts`, the batch source makes the
    blocks of `block` elements that begin there, one for each task."""

    @classmethod
    def name(cls) -> str:
        return "generated_elements"

    def schema(self) -> str:
        return "elem long, weight double"

    def reader(self, schema) -> DataSourceReader:
        return _GeneratedReader(dict(self.options))

    def streamReader(self, schema) -> DataSourceStreamReader:
        return _GeneratedStream(dict(self.options))


def register_generated(spark: SparkSession) -> None:
    """Make the format known; the class goes with its code, as the process that plans a stream may not find this package."""
    own = sys.modules[__name__]
    cloudpickle.register_pickle_by_value(own)
    try:
        spark.dataSource.register(GeneratedElements)
    finally:
        cloudpickle.unregister_pickle_by_value(own)


def _generated(low: int, high: int, seed: list[int], ascending: bool):
    import pyarrow as pa

    ids = np.arange(low, high, dtype=np.int64)
    w = ids + 1.0 if ascending else np.random.default_rng(seed).random(high - low) + 2.0**-53
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(w)], names=["elem", "weight"])


class _GeneratedReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.slices, self.seed = int(options.get("n", 1000)), int(options.get("slices", 4)), int(options.get("seed", 0))
        self.ascending = options.get("weights", "uniform") == "ascending"
        self.starts = [int(x) for x in options["starts"].split(",") if x] if "starts" in options else None
        self.block = int(options.get("block", 1 << 16))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.slices if self.starts is None else max(1, len(self.starts)))]

    def read(self, partition: InputPartition):
        i = partition.value
        if self.starts is None:
            low, high, seed = self.n * i // self.slices, self.n * (i + 1) // self.slices, [self.seed, i]
        else:
            low = self.starts[i] if self.starts else 0
            high, seed = low + (self.block if self.starts else 0), [self.seed, low % (1 << 63)]
        yield from _generated(low, high, seed, self.ascending)


class _GeneratedStream(DataSourceStreamReader):
    def __init__(self, options: dict):
        self.all = _GeneratedReader(options)
        self.batch, self.delay = int(options.get("batch", 1000)), float(options.get("delay", 0))
        self.next = 0

    def initialOffset(self) -> dict:
        return {"element": 0}

    def latestOffset(self) -> dict:
        if self.delay and 0 < self.next < self.all.n:
            time.sleep(self.delay)
        self.next = min(self.all.n, self.next + self.batch)
        return {"element": self.next}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        low, size = start["element"], end["element"] - start["element"]
        cuts = [low + size * i // self.all.slices for i in range(self.all.slices + 1)]
        return [InputPartition(x) for x in zip(cuts[:-1], cuts[1:], strict=True) if x[0] < x[1]]

    def read(self, partition: InputPartition):
        low, high = partition.value
        yield from _generated(low, high, [self.all.seed, low], self.all.ascending)
