"""User functions: a vectorised scalar, a grouped aggregate, and table functions, for SQL users.

The scalable forms are columns and plans: a grouped function sees all rows of a group in one task, so it is for
small groups of finished sketches only.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def sketch_total(v: pd.Series) -> pd.Series:
    """(m - 1) / sum of wide sketches, 0 for incomplete ones."""
    return v.map(lambda x: 0.0 if x is None or len(x) < 2 or not np.isfinite(np.sum(x)) else (len(x) - 1) / float(np.sum(x)))


@F.pandas_udf(T.DoubleType())
def sketch_jaccard(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([float(np.mean(np.asarray(x) == np.asarray(y))) for x, y in zip(a, b, strict=True)])


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def sketch_agg(v: pd.Series) -> np.ndarray:
    """Element-wise minimum of a small group of wide sketches."""
    return np.min(np.stack(v.to_list()), axis=0).tolist()


class SketchPositions:
    """(k, v) of the dense variates of one element."""

    def eval(self, elem: str, weight: float, m: int, seed: str):
        import math

        from weighted_sketch.operators.kernel import md5_unit

        for k in range(1, m + 1):
            yield k, -math.log(md5_unit(f"e{seed}", elem, k)) / weight


class SetCells:
    """The positions of the sets in a mask."""

    def eval(self, mask: int, d: int):
        for i in range(d):
            if mask >> i & 1:
                yield (i,)


def register_functions(spark: SparkSession) -> None:
    spark.udf.register("sketch_total", sketch_total)
    spark.udf.register("sketch_jaccard", sketch_jaccard)
    spark.udtf.register("sketch_positions", F.udtf(SketchPositions, returnType="k int, v double"))
    spark.udtf.register("set_cells", F.udtf(SetCells, returnType="bit int"))
