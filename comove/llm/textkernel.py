"""Vectorised tokenising and hashing of Arrow text columns, shared by the Arrow operators.

A word is a maximal run of bytes other than space and 0x09-0x0D; no byte of a multi-byte
UTF-8 character is among these, so bytes can stand for characters. Hashes are polynomial
prefix sums modulo 2^64 over random byte codes, finished by a 64-bit mixer; they are the
same in every process.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
SLICE_BYTES = 1 << 21
_WORD_BASE, _GRAM_BASE = 0x9E3779B97F4A7C15, 0xD1B54A32D192ED03
_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser: a bijection of 64-bit integers that spreads every input bit."""
    x = np.array(x, dtype=U64)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


_BYTE_CODE = mix(np.arange(1, 257, dtype=U64) * U64(_WORD_BASE))


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base^0..base^n and their inverses modulo 2^64."""
    have = _POWERS.get(base)
    if have is None or len(have[0]) <= n:
        size = 1 << max(16, int(n + 1).bit_length())
        made = []
        for b in (base, pow(base, -1, 1 << 64)):
            steps = np.full(size, b, U64)
            steps[0] = 1
            made.append(np.multiply.accumulate(steps))
        have = (made[0], made[1])
        if size <= 1 << 23:
            _POWERS[base] = have
    return have


class Sums:
    """Hash of any span of a sequence of codes in constant time."""

    def __init__(self, codes: np.ndarray, base: int):
        powers, self.inverse = _powers(base, len(codes))
        self.sums = np.zeros(len(codes) + 1, U64)
        np.cumsum(codes * powers[: len(codes)], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.inverse[start] + (end - start).astype(U64))


@dataclass
class Slice:
    """Some consecutive rows of a batch with their words; ``row`` is relative to ``lo``."""

    lo: int
    hi: int
    data: np.ndarray
    offsets: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray  # index of each row's first word; one more entry at the end
    hash: np.ndarray

    @property
    def n_words(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def row(self) -> np.ndarray:
        return np.repeat(np.arange(self.hi - self.lo), self.n_words)


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column, nulls as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "").cast(pa.large_string())
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, off


def cuts(off: np.ndarray, max_bytes: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``max_bytes`` (one row at least)."""
    lo, n = 0, len(off) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + max_bytes, side="right")) - 1)
        yield lo, hi
        lo = hi


def words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of each word, and the index of each row's first word."""
    gap = np.ones(len(data) + 2, bool)
    gap[1:-1] = _SEPARATOR[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[off] = True
    solid = ~gap[1:-1]
    starts = np.flatnonzero(solid & (gap[:-2] | edge[:-1]))
    ends = np.flatnonzero(solid & (gap[2:] | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, off)


def slices(column: pa.Array, lower: bool = False, max_bytes: int = SLICE_BYTES) -> Iterator[Slice]:
    raw, off = buffers(column)
    for lo, hi in cuts(off, max_bytes):
        data, own = raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
        if lower:
            data = _LOWER[data]
        starts, ends, first = words(data, own)
        yield Slice(lo, hi, data, own, starts, ends, first, Sums(_BYTE_CODE[data], _WORD_BASE).of(starts, ends))


def gram_sums(hashes: np.ndarray) -> Sums:
    return Sums(hashes, _GRAM_BASE)


def leftmost_min(values: np.ndarray, width: int) -> np.ndarray:
    """Index of the leftmost minimum of each run of ``width`` values."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    best, at, span = values, np.arange(len(values)), 1
    while span < width:
        step = min(span, width - span)
        right = best[step:] < best[: len(best) - step]
        at = np.where(right, at[step:], at[: len(at) - step])
        best = np.where(right, best[step:], best[: len(best) - step])
        span += step
    return at


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)
