"""Streams with equal readings as one member that counts as often as it has streams.

Two streams that have the same readings at all positions looked at belong to the same sets, so
sets are made of members and written out as streams at the end.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa


@dataclass
class Members:
    """Readings by position and member, and the streams of each member."""

    values: np.ndarray
    known: np.ndarray
    copies: np.ndarray  # streams a member has
    order: np.ndarray  # streams, member after member
    begin: np.ndarray  # where those of each member begin
    width: int  # streams there are

    def streams(self, of_set: np.ndarray, member: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(set, stream) of (set, member), sets in order and streams ascending within."""
        n = self.copies[member]
        place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n - self.begin[member], n)
        base = np.repeat(of_set * self.width, n)  # sets come in order
        return np.repeat(of_set, n), np.sort(base + self.order[place]) - base

    def size(self) -> Callable[[int], int]:
        """The streams of a set of members, given as bits."""
        return sizes(self.copies)


def sizes(copies: np.ndarray) -> Callable[[int], int]:
    kinds = np.unique(copies).tolist()
    if len(kinds) < 2:
        n = kinds[0] if kinds else 1
        return int.bit_count if n == 1 else lambda m: n * m.bit_count()
    bits = [copies >> b & 1 for b in range(kinds[-1].bit_length())]
    planes = [(b, int.from_bytes(np.packbits(on.astype(bool), bitorder="little").tobytes(), "little")) for b, on in enumerate(bits) if on.any()]
    return lambda m: sum((m & plane).bit_count() << b for b, plane in planes)


def read(batches: Iterable[pa.RecordBatch]) -> tuple[list[int], np.ndarray, np.ndarray]:
    """(positions, readings, whether they are there) of columns (tpos, vals), in order."""
    got = sorted(((t, v.values) for b in batches for t, v in zip(b.column("tpos").to_pylist(), b.column("vals"), strict=True)), key=lambda x: x[0])
    width = max((len(v) for _, v in got), default=0)
    values, known = np.zeros((len(got), width), np.int64), np.zeros((len(got), width), bool)
    for i, (_, v) in enumerate(got):
        values[i, : len(v)] = v.fill_null(0).to_numpy(zero_copy_only=False)
        known[i, : len(v)] = v.is_valid().to_numpy(zero_copy_only=False)
    return [t for t, _ in got], values, known


def collapse(values: np.ndarray, known: np.ndarray, kept: np.ndarray) -> Members:
    """Members of the streams that ``kept`` marks; the others are in no set."""
    own = np.flatnonzero(kept)
    values, known = np.where(known[:, own], values[:, own], 0), known[:, own]
    of = np.zeros(len(own), np.int64)
    for row in (*values, *known):
        _, code = np.unique(row, return_inverse=True)
        _, of = np.unique(of * (code.max(initial=0) + 1) + code, return_inverse=True)
    _, first, copies = np.unique(of, return_index=True, return_counts=True)
    return Members(values[:, first], known[:, first], copies, own[np.argsort(of, kind="stable")], np.cumsum(copies) - copies, len(kept))
