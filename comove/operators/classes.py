"""Significant clusters of many streams, by classes of equal directions.

The streams of a cluster go the same way between any two of its positions. A time key thus
splits the streams into classes that share no cluster, and every further position splits them
again; classes of fewer than ``nr`` streams are left. Within a class two streams are near if
their offsets differ by ``delta`` at most for every pair of positions, and a cluster is a set
of streams that are all near each other and that no other stream can join. Sets of shorter
keys are never built, so families that are large only below ``nc`` positions cost nothing.

A task has all keys that start at one position: the columns of one window, one shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import ClusterParams
from .copies import Members, collapse, read, sizes
from .incremental import BATCH, PATTERN_SCHEMA, batches, deal
from .kernel import Size, members

BLOCK = 1 << 22  # pairs of streams compared at once


def cliques(near: list[int], size: Size, least: int) -> Iterator[int]:
    """Maximal sets of members that are all near each other, of ``least`` streams at least.

    ``near`` has the bits of the others near each member. A member that all the rest are near to
    is taken at once; else branches by the one that most of the rest are near to."""
    stack = [(0, (1 << len(near)) - 1, 0)]
    while stack:
        taken, rest, seen = stack.pop()
        if size(taken | rest) < least:
            continue
        best, pivot, left = len(near) + 1, 0, rest
        while left:
            low = left & -left
            left ^= low
            place = low.bit_length() - 1
            far = rest & ~near[place]
            if far == low:
                taken, rest, seen = taken | low, rest ^ low, seen & near[place]
            elif (n := far.bit_count()) < best:
                best, pivot = n, place
        if not rest:
            if not seen:
                yield taken
            continue
        left = seen
        while left and best:
            low = left & -left
            left ^= low
            if (n := (rest & ~near[low.bit_length() - 1]).bit_count()) < best:
                best, pivot = n, low.bit_length() - 1
        left = rest & ~near[pivot]
        while left:
            low = left & -left
            left ^= low
            place = low.bit_length() - 1
            stack.append((taken | low, rest & near[place], seen & near[place]))
            rest, seen = rest ^ low, seen | low


def _packed(rows: np.ndarray) -> list[int]:
    width, data = -(-rows.shape[1] // 8), np.packbits(rows, axis=1, bitorder="little").tobytes()
    return [int.from_bytes(data[i : i + width], "little") for i in range(0, len(data), width)]


def _near(off: np.ndarray, p: ClusterParams) -> list[int]:
    """The others near each member of one class, a block of members at a time."""
    n, near = off.shape[1], []
    for a in range(0, n, step := max(1, BLOCK // n)):
        some = np.arange(a, min(n, a + step))
        close = np.ones((len(some), n), bool)
        for o in off:
            close &= np.abs(o[some, None] - o[None, :]) <= p.delta
        close[np.arange(len(some)), some] = False
        near += _packed(close)
    return near


def _families(off: np.ndarray, copies: np.ndarray, starts: np.ndarray, ends: np.ndarray, p: ClusterParams) -> Iterator[int]:
    """The clusters of classes as bits of members: ``off`` has a row a pair of positions and a
    column a member, ``copies`` the streams of each, a class reaches from a start to its end.
    Only members that have ``nr`` streams near them are looked at in classes of few."""
    n = ends - starts
    for a, z in zip(starts[n * n > BLOCK].tolist(), ends[n * n > BLOCK].tolist(), strict=True):
        yield from (m << a for m in cliques(_near(off[:, a:z], p), sizes(copies[a:z]), p.nr))
    starts, n = starts[n * n <= BLOCK], n[n * n <= BLOCK]
    parts = np.cumsum(n * n) // BLOCK
    for part in np.unique(parts):
        first, m = starts[parts == part], n[parts == part]
        row = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m - first, m)  # members
        m, a = np.repeat(m, m), np.repeat(first, m)
        i = np.repeat(row, m)
        j = np.arange(len(i)) - np.repeat(np.cumsum(m) - m - a, m)
        for o in off:
            close = np.abs(o[i] - o[j]) <= p.delta
            i, j = i[close], j[close]
        for _ in range(2):
            enough = np.bincount(i, copies[j], off.shape[1]) >= p.nr
            both = enough[i] & enough[j]
            i, j = i[both], j[both]
        own, at = np.unique(i, return_index=True)  # pairs come in order
        at, cut = np.append(at, len(i)), np.append(np.searchsorted(own, first), len(own))
        for x, y in zip(cut[:-1][np.diff(cut) > 0].tolist(), cut[1:][np.diff(cut) > 0].tolist(), strict=True):
            close = np.zeros((y - x, y - x), bool)
            some = slice(at[x], at[y])
            close[np.searchsorted(own[x:y], i[some]), np.searchsorted(own[x:y], j[some])] = True
            close[np.arange(y - x), np.arange(y - x)] = False
            a = int(own[x])
            found, dense = cliques(_packed(close), sizes(copies[own[x:y]]), p.nr), own[y - 1] - a == y - x - 1
            yield from (m << a if dense else sum(1 << int(own[x + k]) for k in members(m)) for m in found)


def _whole(off: np.ndarray, starts: np.ndarray, p: ClusterParams) -> np.ndarray:
    """Whether all members of each class are near each other."""
    if "difference" not in p.constraints:
        return np.ones(len(starts), bool)
    return (np.maximum.reduceat(off, starts, axis=1) - np.minimum.reduceat(off, starts, axis=1) <= p.delta).all(0)


def found(times: list[int], values: np.ndarray, known: np.ndarray, p: ClusterParams) -> Iterator[tuple[list[int], np.ndarray, np.ndarray]]:
    """(key, sizes, streams) of the significant clusters whose first position is ``times[0]``,
    from the columns of its window in order; ``streams`` has those of one set after the other.
    A key may come more than once, its sets do not."""
    m = collapse(values, known, known[0] & (known.sum(0) >= p.nc))
    values, known, copies, n = m.values, m.known, m.copies, len(m.copies)
    stack = [([0], np.arange(n), np.zeros(n, np.int64), np.zeros((0, n), np.int64))]
    n_keys = 0
    while stack:
        key, own, of_class, off = stack.pop()
        for r in range(key[-1] + 1, len(times)):
            if len(key) + len(times) - r < p.nc:
                break  # too few positions left
            raw = values[r, own] - values[np.ix_(key, own)]
            flat = np.where(np.abs(raw) > p.gamma, raw, 0)
            classes = of_class
            if "direction" in p.constraints:
                for i, sign in enumerate(np.sign(raw if p.direction_basis == "raw" else flat), 1):
                    classes = classes * 3 + sign + 1
                    if not i % 16:  # numbers stay small
                        classes = np.unique(classes, return_inverse=True)[1]
            here = np.flatnonzero(known[r, own])
            classes = np.unique(classes[here], return_inverse=True)[1]
            enough = np.bincount(classes, copies[own[here]])[classes] >= p.nr
            here, classes = here[enough], classes[enough]
            if not len(here):
                continue
            by_class = np.argsort(classes, kind="stable")
            here, classes = here[by_class], np.unique(classes[by_class], return_inverse=True)[1]
            wider, mine, offsets = [*key, r], own[here], np.concatenate([off[:, here], flat[:, here]])
            stack.append((wider, mine, classes, offsets))
            if len(wider) >= p.nc:
                n_keys += 1
                if n_keys > p.max_entries:
                    raise RuntimeError(f"over {p.max_entries} keys from position {times[0]}; lower delta or raise nr, nc or max_entries")
                for n_streams, streams in _of_key(mine, classes, offsets, m, p):
                    yield [times[i] for i in wider], n_streams, streams


def _of_key(own: np.ndarray, classes: np.ndarray, off: np.ndarray, m: Members, p: ClusterParams) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(sizes, streams) of the sets of one key; members are in the order of their classes."""
    starts = np.flatnonzero(np.diff(classes, prepend=-1))
    ends = np.append(starts[1:], len(own))
    copies = m.copies[own]
    most = int(copies.max())
    width, some, n = -(-len(own) // 8), [], 0

    def unpacked() -> tuple[np.ndarray, np.ndarray]:
        packed = np.frombuffer(b"".join(x.to_bytes(width, "little") for x in some), np.uint8).reshape(len(some), width)
        of_set, at = np.nonzero(np.unpackbits(packed, axis=1, bitorder="little"))
        of_set, streams = m.streams(of_set, own[at])
        return np.bincount(of_set, minlength=len(some)), streams

    whole = _whole(off, starts, p)
    sets = ((1 << z) - (1 << a) for a, z in zip(starts[whole].tolist(), ends[whole].tolist(), strict=True))
    for x in chain(sets, _families(off, copies, starts[~whole], ends[~whole], p)):
        some.append(x)
        n += width + x.bit_count() * most
        if n >= BATCH:
            yield unpacked()
            some, n = [], 0
    if some:
        yield unpacked()


def significant(columns: DataFrame, p: ClusterParams) -> DataFrame:
    """The significant clusters of ``columns`` (``PATTERN_SCHEMA``, one row a stream set)."""
    if p.keep_dominated:
        raise ValueError("sets that others contain are only kept by growth and by the kernel")

    def run(key: tuple[pa.Scalar, ...], got: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grp, start = (x.as_py() for x in key)
        times, values, known = read(got)
        if times and times[0] == start:  # else no column is there
            yield from batches(grp, found(times, values, known, p))

    own = columns.select("grp", F.explode(F.sequence(F.col("tpos") - (p.w - 1), F.col("tpos"))).alias("start"), "tpos", "vals")
    return deal(own, "grp", "start").groupBy("grp", "start").applyInArrow(run, PATTERN_SCHEMA)
