"""The dense builder: every element draws a variate for every position."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import PORTABLE, exp_variate, uniform_draw
from .kernel import md5_unit


def dense_sketch(df: DataFrame, m: int, seed: str = "", keys: tuple[str, ...] = ("set_id",), profile: str = PORTABLE, domain: str = "drop") -> DataFrame:
    """(keys, k, v): relational form. The fan-out stays inside generated code; partial minima are all that is shuffled."""
    from .relation import usable

    fan = usable(df, domain).select(*keys, "elem", "weight", F.explode(F.sequence(F.lit(1), F.lit(m))).alias("k"))
    v = exp_variate(uniform_draw(F.col("elem"), F.col("k"), "e", seed, profile), F.col("weight"), profile)
    return fan.groupBy(*keys, "k").agg(F.min(v).alias("v"))


def dense_sketch_block(df: DataFrame, m: int, seed: str = "", domain: str = "drop") -> DataFrame:
    """(set_id, k, v): blocks of elements against all positions in numpy, without a row for each pair."""
    from .relation import usable

    def run(batches):
        best: dict[str, np.ndarray] = {}
        for batch in batches:
            w = np.asarray(batch.column(2))
            for i, (s, e) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                u = np.array([md5_unit(f"e{seed}", e, k) for k in range(1, m + 1)])
                own = best.setdefault(s, np.full(m, np.inf))
                np.minimum(own, -np.log(u) / w[i], out=own)
        for s, v in best.items():
            yield pa.RecordBatch.from_arrays([pa.array([s] * m), pa.array(np.arange(1, m + 1), pa.int32()), pa.array(v)], names=["set_id", "k", "v"])

    rows = usable(df, domain).select("set_id", F.col("elem").cast("string").alias("elem"), "weight")
    return rows.mapInArrow(run, "set_id string, k int, v double").groupBy("set_id", "k").agg(F.min("v").alias("v"))
