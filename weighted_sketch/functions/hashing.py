"""Hash draws and exponential variates.

A draw is uniform in (0, 1) and depends on a stream tag, an element and a position only. Two profiles: `portable52`
takes 52 bits of an md5, which any SQL engine reproduces; `wide64` takes a 64-bit hash inside generated code and
keeps small variates apart on a fine grid, for inputs with very many elements.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PORTABLE, WIDE = "portable52", "wide64"


def element_key(*parts: Column) -> Column:
    """One string for an element of several parts; each part is preceded by its length, so parts can't run together."""
    if len(parts) == 1:
        return parts[0].cast("string")
    texts = [p.cast("string") for p in parts]
    return F.concat_ws("|", *[F.concat_ws(":", F.length(t).cast("string"), t) for t in texts])


def uniform_draw(elem: Column, k: Column | int, stream: str = "e", seed: str = "", profile: str = PORTABLE) -> Column:
    """The draw of element and position in a stream; never 0 or 1."""
    place = k if isinstance(k, Column) else F.lit(k)
    tag = F.lit(f"{stream}{seed}")
    if profile == PORTABLE:
        digits = F.substring(F.md5(F.concat_ws("|", tag, elem.cast("string"), place.cast("string"))), 1, 13)
        return (F.conv(digits, 16, 10).cast("double") + 0.5) / float(1 << 52)
    if profile == WIDE:
        return unit(F.xxhash64(tag, elem, place))
    raise ValueError(f"unknown hash profile {profile!r}")


def unit(h: Column) -> Column:
    """A 64-bit hash as a number in (0, 1); the grid is 2^-63."""
    return (F.shiftrightunsigned(h, 1).cast("double") + 0.5) / float(1 << 63)


def exp_variate(u: Column, weight: Column, profile: str = PORTABLE) -> Column:
    """An exponential variate with rate `weight`, by the inverse distribution function."""
    if profile == PORTABLE:
        return -F.ln(u) / weight
    return -F.log1p(-u) / weight


def element_hash(elem: Column, seed: str = "") -> Column:
    """The 64-bit hash that starts an element's draws in the early-stop builder's wide profile."""
    return F.xxhash64(F.lit(f"e{seed}"), elem)
