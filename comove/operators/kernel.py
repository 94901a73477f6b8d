"""Incremental maintenance of one group's pattern store, column by column.

Stream sets are Python integers, so any number of streams fits. Pair groups of a new column
with all columns of the window come from one sort of the offset matrix. The growth graph is
never stored: an edge is a first pair that some entry has, kept as a count. Entries are
indexed by their first position and by their first pair.
"""

from __future__ import annotations

from collections import defaultdict, deque
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

from ..config import ClusterParams

Key = tuple[int, ...]
Size = Callable[[int], int]
_NONE = np.zeros(0, np.int64)


def _column(values: list, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Readings and whether they are there, ``width`` of each."""
    known = np.zeros(width, bool)
    known[: len(values)] = [v is not None for v in values]
    out = np.zeros(width, np.int64)
    out[: len(values)] = [0 if v is None else v for v in values]
    return out, known


def _intervals(off: np.ndarray, sid: np.ndarray, p: ClusterParams) -> list[int]:
    """Maximal sets of streams (ascending by offset) whose offsets lie within delta."""
    union = [0]
    for s in sid.tolist():
        union.append(union[-1] | 1 << s)
    if "difference" not in p.constraints:
        return [union[-1]]
    end = np.searchsorted(off, off + p.delta, "right")
    lo = np.flatnonzero(np.concatenate([[True], end[1:] > end[:-1]]))  # ends later than the one before
    return [union[b] ^ union[a] for a, b in zip(lo.tolist(), end[lo].tolist(), strict=True)]


def families(early: np.ndarray, known: np.ndarray, values: np.ndarray, present: np.ndarray, p: ClusterParams, size: Size = int.bit_count) -> list[list[int]]:
    """Maximal stream sets of a new column with each row of ``early``, of ``p.least`` at least."""
    raw = values[None, :] - early
    off = np.where(np.abs(raw) > p.gamma, raw, 0)
    basis = raw if p.direction_basis == "raw" else off
    sign = np.sign(basis) if "direction" in p.constraints else np.zeros_like(basis)
    sign = np.where(known & present[None, :], sign, 2)  # missing ones last
    order = np.lexsort((off, sign), axis=1)
    sign, off = np.take_along_axis(sign, order, 1), np.take_along_axis(off, order, 1)
    cuts = np.stack([(sign < c).sum(1) for c in (-1, 0, 1, 2)], axis=1)
    out = []
    for i, (a, b, c, d) in enumerate(cuts.tolist()):
        found: list[int] = []
        for lo, hi in ((a, b), (b, c), (c, d)):
            if hi - lo >= p.least or size is not int.bit_count and hi > lo:
                found += _intervals(off[i, lo:hi], order[i, lo:hi], p)
        out.append([m for m in found if size(m) >= p.least])
    return out


def pair_masks(early: list, late: list, p: ClusterParams) -> list[int]:
    """Maximal stream sets of two columns (None: missing)."""
    a, known = _column(early, max(len(early), len(late)))
    b, present = _column(late, max(len(early), len(late)))
    return families(a[None, :], known[None, :], b, present, p)[0]


def maximal(found: set[int]) -> list[int]:
    """The sets that no other one contains, ascending. From the largest to the smallest, each is
    held against the kept ones, or in families of many small sets looked up in lists of the kept
    ones by stream, so that the cost is that of the members."""
    by_size = sorted(found, key=int.bit_count, reverse=True)
    kept: list[int] = []
    if len(found) <= 4 * sum(map(int.bit_count, by_size)) // max(1, len(found)):
        for m in by_size:
            if not any(m & k == m for k in kept):
                kept.append(m)
        return sorted(kept)
    having: dict[int, int] = defaultdict(int)
    for m in by_size:
        own, holders = members(m), (1 << len(kept)) - 1
        for s in own:
            holders &= having.get(s, 0)
            if not holders:
                break
        if not holders:
            for s in own:
                having[s] |= 1 << len(kept)
            kept.append(m)
    return sorted(kept)


def meet(a: list[int], b: list[int], p: ClusterParams, size: Size = int.bit_count) -> list[int]:
    """Pairwise intersections of two families, large enough, maximal ones only."""
    found = {x & y for x in a for y in b}
    found = {m for m in found if size(m) >= p.least}
    if p.keep_dominated or len(found) < 2:
        return sorted(found)
    return maximal(found)


@dataclass
class Counters:
    pair_groups: int = 0
    intersections: int = 0
    visited: int = 0
    dead: int = 0
    generated: int = 0
    pruned_size: int = 0
    pruned_budget: int = 0
    pruned_later: int = 0
    edges_dropped: int = 0
    stored: int = 0
    peak: int = 0


def _tally() -> dict[int, int]:
    return defaultdict(int)


def _index() -> dict[int, set[Key]]:
    return defaultdict(set)


@dataclass
class Store:
    """State of one group: entries by time key, both indexes, and the window's columns. ``size``
    counts a set's streams, where its bits are members that stand for several (``copies.py``)."""

    p: ClusterParams
    entries: dict[Key, list[int]] = field(default_factory=dict)
    by_first: dict[int, dict[int, set[Key]]] = field(default_factory=lambda: defaultdict(_index))
    edges: dict[int, dict[int, int]] = field(default_factory=lambda: defaultdict(_tally))
    columns: deque = field(default_factory=deque)
    work: Counters = field(default_factory=Counters)
    width: int = 0
    size: Size = int.bit_count

    def _put(self, key: Key, family: list[int]) -> None:
        self.entries[key] = family
        self.by_first[key[0]][key[1]].add(key)
        self.edges[key[1]][key[0]] += 1

    def _drop(self, key: Key) -> None:
        del self.entries[key]
        pairs = self.by_first[key[0]]
        pairs[key[1]].discard(key)
        if not pairs[key[1]]:
            del pairs[key[1]]
        here = self.edges[key[1]]
        here[key[0]] -= 1
        if not here[key[0]]:
            del here[key[0]]
            self.work.edges_dropped += 1

    def lookup(self, first: int, second: int | None = None) -> dict[Key, list[int]]:
        """Entries by their first position, or by their first pair of positions."""
        pairs = self.by_first.get(first, {})
        keys = pairs.get(second, set()) if second is not None else set().union(*pairs.values())
        return {key: self.entries[key] for key in sorted(keys)}

    def expire(self, end: int) -> None:
        """Forget what starts before the window that ends at ``end``."""
        while self.columns and self.columns[0][0] <= end - self.p.w:
            gone = self.columns.popleft()[0]
            for key in self.lookup(gone):
                self._drop(key)
            self.by_first.pop(gone, None)

    def _widen(self, width: int) -> None:
        """A stream that is met for the first time was missing before."""
        if width > self.width:
            self.columns = deque((t, np.pad(v, (0, width - len(v))), np.pad(k, (0, width - len(k)))) for t, v, k in self.columns)
            self.width = width

    def _pairs(self, values: np.ndarray, present: np.ndarray) -> dict[int, list[int]]:
        if not self.columns:
            return {}
        made = families(np.stack([v for _, v, _ in self.columns]), np.stack([k for _, _, k in self.columns]), values, present, self.p, self.size)
        self.work.pair_groups += sum(map(len, made))
        return {s: family for (s, _, _), family in zip(self.columns, made, strict=True) if family}

    def admit(self, t: int, values: list) -> list[tuple[Key, list[int]]]:
        """New entries that end at position ``t``."""
        p, made = self.p, []
        self._widen(len(values))
        column = _column(values, self.width)
        pairs = self._pairs(*column)
        dead_stop, all_edges = "dead_path" in p.pruning, "edge" not in p.pruning

        def earlier(node: int) -> list[int]:
            if all_edges:
                return [s for s, _, _ in self.columns if s < node]
            return sorted(self.edges.get(node, ()))

        stack: list[tuple[Key, list[int]]] = []
        for s, family in pairs.items():
            key = (s, t)
            self.work.generated += 1
            if t - s - 1 > p.budget:
                self.work.pruned_budget += 1
                continue
            made.append((key, family))
            stack.append((key, family))
        while stack:
            key, family = stack.pop()
            for s in earlier(key[0]):
                self.work.visited += 1
                pair, entry = pairs.get(s), self.entries.get((s, *key[:-1]))
                wider = (s, *key)
                if t - s + 1 - len(wider) > p.budget:
                    self.work.pruned_budget += 1
                    continue
                grown: list[int] = []
                if pair and entry and family:
                    self.work.intersections += len(family) * len(pair) + len(entry)
                    grown = meet(meet(family, pair, p, self.size), entry, p, self.size)
                if grown:
                    self.work.generated += 1
                    made.append((wider, grown))
                    stack.append((wider, grown))
                else:
                    self.work.dead += 1
                    if not dead_stop and t - s <= p.w - 1:
                        stack.append((wider, []))  # goes on along a path that cannot hold anything
        for key, family in made:
            self._put(key, family)
        self.columns.append((t, *column))
        if len(self.entries) > p.max_entries:
            raise RuntimeError(f"over {p.max_entries} entries at position {t}; lower delta or raise nr, nc or max_entries")
        self.work.stored += len(made)
        self.work.peak = max(self.work.peak, len(self.entries))
        return made

    def prune(self, end: int) -> None:
        """Drop entries that no later window can complete."""
        if "skip_budget" not in self.p.pruning:
            return
        for first in list(self.by_first):
            least = self.p.nc - (first + self.p.w - 1 - end)
            for key in [k for keys in self.by_first[first].values() for k in keys if len(k) < least]:
                self._drop(key)
                self.work.pruned_later += 1

    def step(self, t: int, values: list) -> list[tuple[Key, list[int]]]:
        """Expire, admit and prune for the column at ``t``; the new entries."""
        self.expire(t)
        made = self.admit(t, values)
        self.prune(t)
        return made

    def growth_graph(self) -> dict[tuple[int, int], int]:
        return {(late, early): n for late, row in self.edges.items() for early, n in row.items()}


def members(mask: int) -> list[int]:
    own = np.frombuffer(mask.to_bytes(mask.bit_length() // 8 + 1, "little"), np.uint8)
    return np.flatnonzero(np.unpackbits(own, bitorder="little")).tolist()
