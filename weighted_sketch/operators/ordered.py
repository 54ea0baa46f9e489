"""The early-stop builder on Spark, and the two-phase builder that rejects almost all rows inside the JVM."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import PORTABLE, element_hash, exp_variate, uniform_draw, unit
from .kernel import COUNTERS, INF, Kernel, PortableDraws, WideDraws
from .relation import usable

#: Slack of the JVM's rejection test; the kernel tests again, exactly.
SLACK = 1e-9
#: Bounds that are broadcast at most, and numbers that a task of the builder holds.
MOST_BOUNDS = 1 << 17
KEPT_VALUES = 1 << 23
BOUND = "_bound"


def first_draw(seed: str, profile: str):
    """The first uniform draw of an element as a column, equal to the kernel's."""
    if profile == PORTABLE:
        return uniform_draw(F.col("elem"), 1, "e", seed, profile)
    return unit(element_hash(F.col("elem"), seed))


def ordered_parts(df: DataFrame, m: int, seed: str = "", profile: str = PORTABLE, bound: str | None = None, permutation: str = "swap", seeds: DataFrame | None = None) -> DataFrame:
    """(set_id, k, v): each task's values for k >= 1, and its counters for k < 0 in the order of COUNTERS.

    bound names a column with a value that the row's finished sketch is known not to pass (null where none is known). A task holds
    KEPT_VALUES numbers at most: beyond them it tells off what it has and starts anew, so that many sets need no more memory.
    """
    draws = F.col("elem").cast("string") if profile == PORTABLE else element_hash(F.col("elem"), seed)
    most = max(1, KEPT_VALUES // m)

    def told(sets: dict[str, Kernel]):
        for s, kernel in sets.items():
            at = np.flatnonzero(kernel.v < INF)
            ks = np.concatenate([at + 1, -1 - np.arange(len(COUNTERS))])
            vs = np.concatenate([kernel.v[at], [float(kernel.counts[c]) for c in COUNTERS]])
            yield pa.RecordBatch.from_arrays([pa.array([s] * len(ks), pa.string()), pa.array(ks, pa.int32()), pa.array(vs)], names=["set_id", "k", "v"])

    def run(batches):
        sets: dict[str, Kernel] = {}
        for batch in batches:
            coded = batch.column(0).dictionary_encode(null_encoding="encode")
            names, code = coded.dictionary.to_pylist(), np.asarray(coded.indices)
            start, w, first, known = batch.column(1), np.asarray(batch.column(2)), np.asarray(batch.column(3)), np.asarray(batch.column(4))
            if len(sets) + len(names) > most:
                yield from told(sets)
                sets = {}
            at = np.zeros(len(names), np.int64)
            at[code] = np.arange(len(code))
            for s, i in zip(names, at.tolist(), strict=True):
                if s not in sets:
                    sets[s] = Kernel(m, float(known[i]), permutation=permutation)
            own = [sets[s] for s in names]
            keep = first / m <= np.array([kernel.limit for kernel in own])[code] * (1 + SLACK)  # the whole block's first values at once
            for i in np.flatnonzero(keep).tolist():
                one = start[i].as_py()
                own[code[i]].add(PortableDraws(one, seed) if profile == PORTABLE else WideDraws(one), float(w[i]))
            for kernel, n in zip(own, np.bincount(code[~keep], minlength=len(own)).tolist(), strict=True):
                kernel.counts["rows"] += n
                kernel.counts["draws"] += n
        yield from told(sets)

    e1 = exp_variate(first_draw(seed, profile), F.col("weight"), profile)
    limit = F.lit(INF) if bound is None else F.coalesce(F.col(bound), F.lit(INF))
    rows = usable(df).select("set_id", draws.alias("start"), "weight", e1.alias("first"), limit.alias("bound"))
    out = rows.mapInArrow(run, "set_id string, k int, v double")
    return out if seeds is None else out.unionByName(seeds.select("set_id", "k", "v"))


def ordered_sketch(df: DataFrame, m: int, seed: str = "", profile: str = PORTABLE, **how) -> DataFrame:
    """(set_id, k, v) of the early-stop builder; the same values for any partitioning, order and repetition of rows."""
    return ordered_parts(df, m, seed, profile, **how).where("k > 0").groupBy("set_id", "k").agg(F.min("v").alias("v"))


def build_metrics(parts: DataFrame) -> DataFrame:
    """(set_id, rows, draws, comparisons, improvements, refreshes) from ordered_parts."""
    columns = [F.sum(F.when(F.col("k") == -1 - i, F.col("v"))).cast("long").alias(c) for i, c in enumerate(COUNTERS)]
    return parts.where("k < 0").groupBy("set_id").agg(*columns)


def bounds_of(sketch: DataFrame, m: int) -> DataFrame:
    """(set_id, bound): the largest value of each complete set."""
    return sketch.groupBy("set_id").agg(F.max("v").alias(BOUND), F.count("*").alias("_n")).where(F.col("_n") == m).drop("_n")


def bounded(df: DataFrame, bounds: DataFrame, most: int = MOST_BOUNDS) -> DataFrame:
    """df with its set's bound, null where there is none. At most `most` bounds are broadcast; more of them meet the rows in a shuffle by set,
    whose hot sets adaptive execution splits."""
    few = bounds.limit(most + 1).count() <= most
    return df.join(F.broadcast(bounds) if few else bounds.hint("merge"), "set_id", "left")


def reject(df: DataFrame, m: int, seed: str = "", profile: str = PORTABLE) -> DataFrame:
    """Rows of a `bounded` table that can still change a sketch: one draw and one comparison for each row, in generated code.

    An element's smallest variate over all positions is its first draw divided by m. A set without a bound rejects nothing.
    """
    smallest = exp_variate(first_draw(seed, profile), F.col("weight"), profile) / m
    return df.where(F.col(BOUND).isNull() | (smallest <= F.col(BOUND) * (1 + SLACK)))


def pruned_sketch(df: DataFrame, m: int, seed: str = "", sample: float = 0.05, profile: str = PORTABLE, start: DataFrame | None = None) -> DataFrame:
    """The early-stop builder in two phases: a sample's (or stored) sketch bounds the result and rejects the rest in the JVM.

    Any subset's largest value bounds the final one, so the result equals ordered_sketch exactly.
    """
    rows = usable(df)
    if start is None:
        drawn = uniform_draw(F.col("elem"), 0, "s", seed, profile) < sample
        start = ordered_sketch(rows.where(drawn), m, seed, profile)
    start = start.select("set_id", "k", "v").persist()
    rest = reject(bounded(rows, bounds_of(start, m)), m, seed, profile)
    return ordered_parts(rest, m, seed, profile, bound=BOUND, seeds=start).where("k > 0").groupBy("set_id", "k").agg(F.min("v").alias("v"))


def update_sketch(stored: DataFrame, df: DataFrame, m: int, seed: str = "", profile: str = PORTABLE) -> DataFrame:
    """A stored sketch with new rows added; its largest values are the bounds."""
    return pruned_sketch(df, m, seed, profile=profile, start=stored)


def survivors(df: DataFrame, m: int, seed: str = "", sample: float = 0.05, profile: str = PORTABLE) -> DataFrame:
    """(set_id, rows, kept): how many rows the JVM's test lets through."""
    rows = usable(df)
    start = ordered_sketch(rows.where(uniform_draw(F.col("elem"), 0, "s", seed, profile) < sample), m, seed, profile)
    kept = reject(bounded(rows, bounds_of(start, m)), m, seed, profile).groupBy("set_id").agg(F.count("*").alias("kept"))
    return rows.groupBy("set_id").agg(F.count("*").alias("rows")).join(kept, "set_id", "left").select("set_id", "rows", F.coalesce("kept", F.lit(0)).alias("kept"))


def pruned_sketch_joined(occurrences: DataFrame, weights: DataFrame, m: int, seed: str = "", sample: float = 0.05, profile: str = PORTABLE) -> DataFrame:
    """The sketch of occurrences(set_id, elem) whose weights(elem, weight) stand in another, possibly large, table.

    Rows are rejected before the join, as if each had the largest weight: an element that cannot matter at that weight cannot
    matter at its own. Only survivors are joined, instead of every row.
    """
    largest = weights.agg(F.max("weight").alias("w")).first()["w"]
    if largest is None:
        return ordered_sketch(occurrences.withColumn("weight", F.lit(1.0)).where(F.lit(False)), m, seed, profile)
    drawn = uniform_draw(F.col("elem"), 0, "s", seed, profile) < sample
    start = ordered_sketch(occurrences.where(drawn).join(weights, "elem").select("set_id", "elem", "weight"), m, seed, profile).persist()
    rest = reject(bounded(occurrences.withColumn("weight", F.lit(float(largest))), bounds_of(start, m)), m, seed, profile).drop("weight")
    rows = usable(rest.join(weights, "elem").select("set_id", "elem", "weight", BOUND))
    return ordered_parts(reject(rows, m, seed, profile), m, seed, profile, bound=BOUND, seeds=start).where("k > 0").groupBy("set_id", "k").agg(F.min("v").alias("v"))


def pruned_sketch_levels(df: DataFrame, m: int, seed: str = "", samples: tuple[float, ...] = (1e-3, 1e-2), profile: str = PORTABLE) -> DataFrame:
    """Samples of growing size, each filtered with the bound of the one before; the last bound meets all rows."""
    rows, stored = usable(df), None
    for share in samples:
        part = rows.where(uniform_draw(F.col("elem"), 0, "s", seed, profile) < share)
        stored = ordered_sketch(part, m, seed, profile) if stored is None else pruned_sketch(part, m, seed, profile=profile, start=stored)
        stored = stored.persist()
    return pruned_sketch(rows, m, seed, profile=profile, start=stored)


def witnessed_sketch(df: DataFrame, m: int, seed: str = "", profile: str = PORTABLE) -> DataFrame:
    """(set_id, k, v, fp) of the dense builder: the winner's 64-bit fingerprint beside its value, so that a tie of values between
    different elements shows."""
    u = uniform_draw(F.col("elem"), F.col("k"), "e", seed, profile)
    fan = usable(df).select("set_id", "elem", "weight", F.explode(F.sequence(F.lit(1), F.lit(m))).alias("k"))
    won = F.min(F.struct(exp_variate(u, F.col("weight"), profile).alias("v"), F.xxhash64("elem").alias("fp")))
    return fan.groupBy("set_id", "k").agg(won.alias("w")).select("set_id", "k", "w.v", "w.fp")


def compact(sketch: DataFrame) -> DataFrame:
    """Positions as 32-bit numbers, for storage; different elements may then tie."""
    return sketch.withColumn("v", F.col("v").cast("float"))
