"""Vectorised numpy routines over Arrow text columns: words, rolling hashes and window minima.

A column is worked in slices of some hundred kilobytes, whatever the size of the Arrow batch, so memory
follows the slice or the longest single text. Rolling hashes are polynomials modulo 2**64 over
randomised digits: the hash of any span is a difference of two prefix sums.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE_BYTES = 256 << 10
U = np.uint64


class Roller:
    """Span hashes of a digit array. Two rollers of different seeds give independent hashes."""

    def __init__(self, seed: int):
        rng = np.random.default_rng(seed)
        self.digits = rng.integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
        self.base = int(rng.integers(1 << 40, 1 << 62)) * 8 + 5
        self.inverse = pow(self.base, -1, 1 << 64)
        self.salt = U(int(rng.integers(1 << 60, 1 << 62)))
        self._up = self._down = np.ones(1, np.uint64)

    def _powers(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self._up) < n:
            n = max(n, 2 * len(self._up))
            for name, base in (("_up", self.base), ("_down", self.inverse)):
                p = np.full(n, base & 0xFFFFFFFFFFFFFFFF, np.uint64)
                p[0] = 1
                setattr(self, name, np.multiply.accumulate(p))
        return self._up, self._down

    def prefix(self, digits: np.ndarray) -> np.ndarray:
        up, _ = self._powers(len(digits) + 1)
        out = np.zeros(len(digits) + 1, np.uint64)
        np.cumsum(digits * up[: len(digits)], out=out[1:])
        return out

    def span(self, prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        _, down = self._powers(len(prefix))
        return mix((prefix[end] - prefix[start]) * down[start] + (end - start).astype(np.uint64) * self.salt)

    def windows(self, prefix: np.ndarray, k: int) -> np.ndarray:
        """Hashes of the spans of k digits at each start."""
        n = len(prefix) - 1
        if n < k:
            return np.zeros(0, np.uint64)
        _, down = self._powers(len(prefix))
        return mix((prefix[k:] - prefix[: n - k + 1]) * down[: n - k + 1] + U(k * int(self.salt) & 0xFFFFFFFFFFFFFFFF))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads each bit over all others."""
    x = x ^ (x >> U(30))
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


FIRST, SECOND = Roller(11), Roller(29)


@dataclass
class Slice:
    """Some texts, one after another: bytes of text i are data[offsets[i]:offsets[i + 1]]."""

    lo: int
    hi: int
    data: np.ndarray
    offsets: np.ndarray

    def text(self, i: int) -> bytes:
        return self.data[self.offsets[i] : self.offsets[i + 1]].tobytes()


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; a null has no bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, at, raw = column.buffers()
    offsets = np.frombuffer(at, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(raw, np.uint8) if raw is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(column: pa.Array | pa.ChunkedArray, limit: int = SLICE_BYTES) -> Iterator[Slice]:
    """All texts of a column in order, in slices of about limit bytes; a longer text is a slice by itself."""
    data, offsets = buffers(column)
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = max(lo + 1, min(n, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1))
        yield Slice(lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        lo = hi


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return np.where((data >= 65) & (data <= 90), data + np.uint8(32), data)


@dataclass
class Words:
    """Maximal runs of bytes other than space and control white space, within one text each."""

    start: np.ndarray
    end: np.ndarray
    first: np.ndarray  # words of text i are first[i]:first[i + 1]

    @property
    def count(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.count)


def words(data: np.ndarray, offsets: np.ndarray) -> Words:
    solid = ~((data == 32) | ((data - np.uint8(9)) <= 4))
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    before = np.zeros(len(data), bool)
    before[1:] = solid[:-1]
    start = np.flatnonzero(solid & (~before | edge[:-1]))
    after = np.zeros(len(data), bool)
    after[:-1] = solid[1:]
    end = np.flatnonzero(solid & (~after | edge[1:])) + 1
    return Words(start, end, np.searchsorted(start, offsets))


def word_hashes(data: np.ndarray, w: Words, roller: Roller = FIRST) -> np.ndarray:
    return roller.span(roller.prefix(roller.digits[data]), w.start, w.end)


def in_one_text(first: np.ndarray, k: int) -> np.ndarray:
    """For each start of a window of k units over all units of a slice: does it stay within one text?"""
    n = int(first[-1])
    if n < k:
        return np.zeros(0, bool)
    last = np.repeat(first[1:], np.diff(first))
    return np.arange(n - k + 1) + k <= last[: n - k + 1]


def leftmost_minimum(v: np.ndarray, width: int) -> np.ndarray:
    """For each i, where the leftmost minimum of v[i:i + width] lies."""
    at, span = np.arange(len(v)), 1
    while span < width:
        step = min(span, width - span)
        left, right = at[: len(at) - step], at[step:]
        at = np.where(v[left] <= v[right], left, right)
        span += step
    return at


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)
