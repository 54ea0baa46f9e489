"""How many positions a sketch needs."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def required_m(share: float, target_se: float) -> int:
    """Positions for a relative standard error of a set whose share of the universe's weight is known."""
    if not 0 < share <= 1 or target_se <= 0:
        raise ValueError("share must be in (0, 1] and the target positive")
    return max(3, math.ceil(round(1 / (share * target_se**2), 9)))


def positions(share: Column, target_se: Column) -> Column:
    """`required_m` of columns; null without a share in (0, 1]."""
    return F.when((share > 0) & (share <= 1) & (target_se > 0), F.greatest(F.lit(3), F.ceil(F.round(1 / (share * target_se * target_se), 9)).cast("int")))


def sketch_bits(sets, m, width=32):
    """Of numbers or of columns."""
    return sets * m * width


def adaptive_estimate(df: DataFrame, expr: str, target_se: float, *, rough_m: int = 256, most_m: int = 1 << 14, seed: str = "") -> dict:
    """An estimate with m chosen from a rough one; two builds at most."""
    from ..operators.cells import estimate_expr
    from ..operators.ordered import ordered_sketch
    from .setexpr import names

    used = df.where(df["set_id"].isin(names(expr)))
    rough = estimate_expr(ordered_sketch(used, rough_m, seed), {"x": expr}, rough_m).first()
    share = max((rough["hits"] + 0.5) / rough_m, 1 / most_m)
    m = min(most_m, required_m(min(1.0, share), target_se))
    if m <= rough_m:
        return {"m": rough_m, "estimate": rough["estimate"], "hits": rough["hits"], "se_rel": rough["se_rel"]}
    fine = estimate_expr(ordered_sketch(used, m, seed), {"x": expr}, m).first()
    return {"m": m, "estimate": fine["estimate"], "hits": fine["hits"], "se_rel": fine["se_rel"]}
