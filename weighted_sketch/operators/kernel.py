"""The early-stop kernel: an element's variates in increasing order, each sent to a position of a permutation of
its own, until they pass the largest value that the sketch still holds.

The r-th smallest of m exponential variates with rate w is the running sum of gaps -ln(u_t) / (w (m - t + 1)). The
permutation is built by swaps from left to right; swapped slots are kept in a dictionary, so an element that stops after
r steps costs r steps, not m.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np

_MASK = (1 << 64) - 1
INF = float("inf")


def md5_unit(tag: str, elem, k: int) -> float:
    """The portable draw, as uniform_draw computes it."""
    return (int(hashlib.md5(f"{tag}|{elem}|{k}".encode()).hexdigest()[:13], 16) + 0.5) / (1 << 52)


def split_mix(x: int) -> int:
    x = (x + 0x9E3779B97F4A7C15) & _MASK
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & _MASK
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & _MASK
    return x ^ (x >> 31)


class PortableDraws:
    def __init__(self, elem, seed: str = ""):
        self.elem, self.seed = elem, seed

    def gap(self, k: int) -> float:
        return -math.log(md5_unit(f"e{self.seed}", self.elem, k))

    def place(self, k: int) -> float:
        return md5_unit(f"p{self.seed}", self.elem, k)


class WideDraws:
    """Draws that start from the element's 64-bit hash, which the JVM has computed."""

    def __init__(self, base: int):
        self.base = base & _MASK

    def _unit(self, h: int) -> float:
        return ((h >> 1) + 0.5) / (1 << 63)

    def gap(self, k: int) -> float:
        return -math.log1p(-self._unit(self.base if k == 1 else split_mix(self.base + 2 * k)))

    def place(self, k: int) -> float:
        return self._unit(split_mix(self.base + 2 * k + 1))


def permuted_position(swaps: dict[int, int], u: float, k: int, m: int) -> int:
    """The k-th slot of the permutation: swap slot k with a random one not before it."""
    j = k + int(u * (m - k + 1))
    chosen, swaps[j] = swaps.get(j, j), swaps.get(k, k)
    return chosen


def shuffle_positions(draws, m: int) -> list[int]:
    """The whole permutation, by a full shuffle; the kernel's positions are its first entries."""
    slots = list(range(m + 1))
    for k in range(1, m + 1):
        j = k + int(draws.place(k) * (m - k + 1))
        slots[k], slots[j] = slots[j], slots[k]
    return slots[1:]


def next_order_stat(before: float, gap: float, weight: float, k: int, m: int) -> float:
    """The k-th smallest variate from the one before it."""
    return before + gap / (weight * (m - k + 1))


COUNTERS = ("rows", "draws", "comparisons", "improvements", "refreshes")


class Kernel:
    """One set's sketch under construction, with its counters.

    bound is a value that the finished sketch's largest value is known not to pass.
    """

    def __init__(self, m: int, bound: float = INF, values: np.ndarray | None = None, permutation: str = "swap"):
        self.m, self.bound, self.permutation = m, bound, permutation
        self.v = np.full(m, INF) if values is None else values.copy()
        self.largest = float(self.v.max())
        self.counts = dict.fromkeys(COUNTERS, 0)

    @property
    def limit(self) -> float:
        return min(self.largest, self.bound)

    def add(self, draws, weight: float) -> None:
        n, m, v = self.counts, self.m, self.v
        n["rows"] += 1
        value, swaps, lowered = 0.0, {}, False
        limit = self.limit
        for k in range(1, m + 1):
            value = next_order_stat(value, draws.gap(k), weight, k, m)
            n["draws"] += 1
            if value > limit:
                break
            at = (permuted_position(swaps, draws.place(k), k, m) if self.permutation == "swap" else k) - 1
            n["comparisons"] += 1
            if value < v[at]:
                n["improvements"] += 1
                lowered |= v[at] == self.largest
                v[at] = value
        if lowered:
            n["refreshes"] += 1
            self.largest = float(v.max())
