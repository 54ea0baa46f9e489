"""Vectorised tokenising and hashing of Arrow text columns.

Every function works on the UTF-8 bytes of whole texts. A word's hash is a polynomial in its bytes,
read off prefix sums modulo 2^64, so that no Python code runs for each word.
Null texts are empty texts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 20
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Words of digits, letters and everything beyond ASCII; applied to lower-cased bytes.
WORD = np.zeros(256, bool)
WORD[48:58] = WORD[97:123] = WORD[128:] = True
#: Tokens between ASCII white space.
TOKEN = np.ones(256, bool)
TOKEN[[9, 10, 11, 12, 13, 32]] = False

_P = 0x9E3779B97F4A7C15 | 1
_Q = 0xD6E8FEB86659FD93
_POWERS: dict[int, np.ndarray] = {}
_M64 = (1 << 64) - 1


def powers(base: int, n: int) -> np.ndarray:
    """base^0 .. base^(n-1) modulo 2^64."""
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        size = max(n, CHUNK_BYTES + (1 << 16))
        have = np.full(size, base & _M64, np.uint64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        _POWERS[base] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def spans_hash(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int = _P) -> np.ndarray:
    """Hashes of codes[start:end] for many spans; codes are integers, spans may overlap."""
    n = len(codes)
    prefix = np.zeros(n + 1, np.uint64)
    terms = codes.astype(np.uint64)
    terms += np.uint64(1)
    terms *= powers(base, n)
    np.cumsum(terms, out=prefix[1:])
    inverse = powers(pow(base, -1, 1 << 64), n + 1)
    return mix((prefix[ends] - prefix[starts]) * inverse[starts])


class Words:
    """Words of a run of documents: bytes, word starts and ends, the document of each word."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, table: np.ndarray):
        self.raw, self.offsets, self.n_docs = raw, offsets, len(offsets) - 1
        self.low = LOWER[raw]
        inside = np.zeros(len(raw) + 2, bool)
        inside[1:-1] = table[self.low]
        first = inside[1:] & ~inside[:-1]
        last = inside[:-1] & ~inside[1:]
        cut = offsets[1:-1]
        both = cut[inside[cut] & inside[cut + 1]]  # a word touches a word of the next document
        first[both] = True
        last[both] = True
        self.starts = np.flatnonzero(first)
        self.ends = np.flatnonzero(last)
        self.doc = np.searchsorted(offsets, self.starts, "right") - 1
        self.n_words = np.bincount(self.doc, minlength=self.n_docs)
        self.first = np.concatenate([[0], np.cumsum(self.n_words)])

    def hashes(self) -> np.ndarray:
        return spans_hash(self.low, self.starts, self.ends)

    def word(self, i: int) -> bytes:
        return self.low[self.starts[i] : self.ends[i]].tobytes()

    def grams(self, hashes: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(first word, hash) of all runs of k words inside a document."""
        n = len(hashes) - k + 1
        if n <= 0:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        at = np.flatnonzero(self.doc[: n] == self.doc[k - 1 :])
        total = hashes[k - 1 :].copy()
        for j in range(k - 2, -1, -1):
            total *= np.uint64(_Q)
            total += hashes[j : j + n]
        return at, mix(total[at])

    def fingerprints(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Two 64-bit hashes of each document's word sequence."""
        lo, hi = self.first[:-1], self.first[1:]
        return spans_hash(hashes, lo, hi, _P), spans_hash(mix(hashes ^ np.uint64(0x5851F42D4C957F2D)), lo, hi, _Q)


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a text or binary column, null as empty."""
    if pa.types.is_string(column.type) or pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    else:
        column = column.cast(pa.large_binary())
    if column.null_count:
        column = pc.fill_null(column, "" if pa.types.is_large_string(column.type) else b"")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


def pieces(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bytes, offsets) of runs of whole documents of about limit bytes."""
    raw, offsets = buffers(column)
    lo, n = 0, len(column)
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def words_of(column: pa.Array, table: np.ndarray = WORD, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, Words]]:
    for lo, hi, raw, offsets in pieces(column, limit):
        yield lo, hi, Words(raw, offsets, table)


def words_of_text(text: str | None, table: np.ndarray = WORD) -> list[bytes]:
    w = Words(np.frombuffer((text or "").encode(), np.uint8), np.array([0, len((text or "").encode())]), table)
    return [w.word(i) for i in range(len(w.starts))]


def lists(values: np.ndarray, counts: np.ndarray, kind: pa.DataType) -> pa.Array:
    """An Arrow list column from flat values and the length of each list."""
    offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values, type=kind))
