"""Benchmark decontamination: random-walk embedding, bit sampling, exact verification.

A window as long as a benchmark item is walked through by ``WALKS`` random walks: at step j
the walk puts out the word it stands on and moves on if a random bit of (walk, step, word)
says so. Windows that differ by few edits walk in step again soon, so their outputs differ
in few places (edit distance becomes Hamming distance). ``BANDS`` times per walk, a few
output places are sampled; equal samples make a candidate, and repetition brings the
recall to its target. Candidates are verified by the exact word edit distance of the item
to the best-matching stretch of the text.

An item of more than ``PIECE`` words is walked in pieces: if the whole is within a rate of
edits, so is one of its pieces, and a window of one piece's size keeps in step with it.

Windows that cannot match are left out beforehand without loss: a piece of n words within
e edits shares at least n - q + 1 - q * e word q-grams with its window, with the largest
q up to ``GRAM`` for which that is one or more.

The benchmark is collected in blocks of at most ``BLOCK_WORDS`` words, so what is broadcast
is bounded; documents are never shuffled or collected.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .stage import row_key

GRAM, EDIT_RATE = 3, 0.2
WALKS, BANDS, SAMPLES, STRETCH = 8, 12, 2, 3
PIECE = 60
BLOCK_WORDS, SEED = 2_000_000, 31
MAX_STEPS = 2 * PIECE * STRETCH
_RNG = np.random.default_rng(SEED)
_STEP = _RNG.integers(0, 1 << 63, (WALKS, MAX_STEPS), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _RNG.random((WALKS, BANDS, SAMPLES))


def edits_allowed(n: np.ndarray, rate: float = EDIT_RATE) -> np.ndarray:
    """Word edits up to which an item of ``n`` words counts as found."""
    return np.floor(np.asarray(n) * rate).astype(np.int64)


def band_keys(words: np.ndarray, start: np.ndarray, length: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Sampled outputs (windows by walks * bands) of the windows of ``length`` words from
    ``start``; ``size`` is the item length that sets the number of steps."""
    n = len(start)
    steps = size * STRETCH
    out = np.empty((n, WALKS * BANDS), np.uint64)
    if not n:
        return out
    padded = np.append(words, np.uint64(0))
    for walk in range(WALKS):
        at = np.zeros(n, np.int64)
        trace = np.zeros((int(steps.max()), n), np.uint64)
        for j in range(len(trace)):
            on = at < length
            word = np.where(on, padded[np.minimum(start + at, len(words))], np.uint64(0))
            trace[j] = word
            at += on & ((word * _STEP[walk, j]) >> np.uint64(63) == 1)
        for band in range(BANDS):
            key = np.full(n, walk * BANDS + band + 1, np.uint64) ^ (size.astype(np.uint64) << np.uint64(20))
            for s in range(SAMPLES):
                place = np.floor(_PLACE[walk, band, s] * np.minimum(steps, np.maximum(1, length * 2))).astype(np.int64)
                key = tk.mix(key * np.uint64(0x9E3779B97F4A7C15) ^ trace[place, np.arange(n)])
            out[:, walk * BANDS + band] = key
    return out


def best_stretch(item: np.ndarray, text: np.ndarray) -> tuple[int, int, int]:
    """(edit distance, start, end) of the stretch of ``text`` nearest to ``item``."""
    m = len(text)
    cost, origin = np.zeros(m + 1, np.int64), np.arange(m + 1)
    places = np.arange(m + 1)
    for word in item:
        swap = cost[:-1] + (text != word)
        drop = cost + 1
        new = drop.copy()
        own = origin.copy()
        better = swap < new[1:]
        new[1:][better] = swap[better]
        own[1:][better] = origin[:-1][better]
        # insertions run along the row: the least of new[k] + (j - k) over k <= j
        shifted = new - places
        low = np.minimum.accumulate(shifted)
        lead = np.maximum.accumulate(np.where(shifted == low, places, 0))
        cost, origin = low + places, own[lead]
    end = int(np.argmin(cost))
    return int(cost[end]), int(origin[end]), end


@dataclass
class Grams:
    """The distinct q-grams of the pieces whose sizes ask for this q."""

    q: int
    values: np.ndarray  # sorted
    lengths: np.ndarray  # for each q-gram, the sizes of pieces that have it, as bits
    sieve: np.ndarray  # a bit table in front of the q-grams


@dataclass
class Items:
    """One block of the benchmark."""

    ids: list[int]
    words: np.ndarray
    first: np.ndarray
    size: np.ndarray
    pieces: np.ndarray  # (item, word offset in it, size) of each piece
    lengths: np.ndarray  # distinct sizes of pieces of GRAM words or more
    grams: list[Grams]
    keys: np.ndarray  # sorted band keys
    key_piece: np.ndarray
    sets: list[frozenset]  # distinct words of each item


def _bound(n: int, q: int) -> int:
    """q-grams that n words keep at least after the allowed edits."""
    return n - q + 1 - q * int(edits_allowed(n))


def gram_size(n: int) -> int:
    return next((q for q in range(GRAM, 1, -1) if _bound(n, q) >= 1), 1)


def _pieces(size: np.ndarray) -> np.ndarray:
    out = []
    for i, n in enumerate(size.tolist()):
        many = max(1, -(-n // PIECE))
        cut = [n * j // many for j in range(many + 1)]
        out += [(i, a, b - a) for a, b in zip(cut[:-1], cut[1:], strict=True)]
    return np.array(out, np.int64).reshape(-1, 3)


def prepare(ids: list[int], texts: list[str | None]) -> Items:
    parts = list(tk.slices(pa.array(texts, pa.string()), lower=True, max_bytes=1 << 40))
    words, first = (parts[0].hash, parts[0].first) if parts else (np.zeros(0, np.uint64), np.zeros(1, np.int64))
    size = np.diff(first)
    pieces = _pieces(size)
    start, many = first[pieces[:, 0]] + pieces[:, 1], pieces[:, 2]
    lengths = np.unique(many[many >= GRAM])
    qs = np.array([gram_size(n) if n >= GRAM else 0 for n in many.tolist()], np.int64)
    grams = []
    for q in np.unique(qs[qs > 0]).tolist():
        own = np.flatnonzero(qs == q)
        count = many[own] - q + 1
        piece = np.repeat(own, count)
        at = start[piece] + np.arange(len(piece)) - np.repeat(np.cumsum(count) - count, count)
        values, index = np.unique(tk.gram_sums(words).of(at, at + q), return_inverse=True)
        bits = np.zeros(len(values), np.uint64)
        # more than 64 sizes share bits, which only lets more windows through
        np.bitwise_or.at(bits, index, np.uint64(1) << (np.searchsorted(lengths, many[piece]) % 64).astype(np.uint64))
        sieve = np.zeros(1 << 20, bool)
        sieve[(values & np.uint64((1 << 20) - 1)).astype(np.int64)] = True
        grams.append(Grams(q, values, bits, sieve))
    some = np.flatnonzero(many)
    keys = band_keys(words, start[some], many[some], many[some])
    piece = np.repeat(some, keys.shape[1])
    order = np.argsort(keys.ravel(), kind="stable")
    sets = [frozenset(words[a:b].tolist()) for a, b in zip(first[:-1], first[1:], strict=True)]
    return Items(list(ids), words, first, size, pieces, lengths, grams, keys.ravel()[order], piece[order], sets)


def _hits(part: tk.Slice, grams: Grams) -> tuple[np.ndarray, np.ndarray]:
    """Positions whose q-gram some piece has, and those pieces' sizes as bits."""
    n = len(part.hash) - grams.q + 1
    if n <= 0 or not len(grams.values):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    gram = tk.gram_sums(part.hash).of(np.arange(n), np.arange(grams.q, n + grams.q))
    at = np.flatnonzero(grams.sieve[(gram & np.uint64((1 << 20) - 1)).astype(np.int64)])
    found = np.minimum(np.searchsorted(grams.values, gram[at]), len(grams.values) - 1)
    row = part.row
    good = (grams.values[found] == gram[at]) & (row[at] == row[at + grams.q - 1])
    return at[good], grams.lengths[found[good]]


def _windows(part: tk.Slice, items: Items) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, words, piece size, row) of the windows that may hold a piece: with enough
    q-grams of pieces of their size. Starts lie at most half the allowed edits apart."""
    met = {grams.q: _hits(part, grams) for grams in items.grams}
    row, out = part.row, []
    for place, n in enumerate(items.lengths.tolist()):
        q = gram_size(n)
        hits, bits = met[q]
        own = hits[(bits >> np.uint64(place % 64)) & np.uint64(1) == 1]
        e = int(edits_allowed(n))
        need, stride = max(1, _bound(n, q)), max(1, e // 2)
        if len(own) < need:
            continue
        r = row[own]
        fresh = np.flatnonzero(np.concatenate([[True], (np.diff(own) > n + e) | (r[1:] != r[:-1])]))
        last = np.append(fresh[1:], len(own)) - 1
        begin, end = part.first[r[fresh]], part.first[r[fresh] + 1]
        c = np.flatnonzero((last - fresh + 1 >= need) & (end - begin >= n - e))
        if not len(c):
            continue
        a = np.maximum(begin[c], own[fresh[c]] - e)
        z = np.maximum(a, np.minimum(end[c] - n, own[last[c]] + q - n + e))
        count = (z - a) // stride + 2  # the last one ends with the cluster
        start, which = np.minimum(np.repeat(a, count) + (np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)) * stride, np.repeat(z, count)), np.repeat(c, count)
        inside = np.searchsorted(own, np.minimum(start + n - q + 1 + stride, end[which])) - np.searchsorted(own, np.maximum(start - stride, begin[which]))
        good = inside >= need
        start, which = start[good], which[good]
        out.append((start, np.minimum(n, end[which] - start), np.full(len(start), n), r[fresh[which]]))
    if not out:
        return tuple(np.zeros(0, np.int64) for _ in range(4))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def find_in_slice(part: tk.Slice, items: Items) -> list[tuple[int, int, int, int, int]]:
    """(row, item, distance, first word, end word) of the items found in a slice."""
    row = part.row
    out: dict[tuple[int, int], tuple[int, int, int]] = {}
    for n in np.unique(items.size[(items.size > 0) & (items.size < GRAM)]).tolist():  # too short for q-grams: exact only
        own = np.flatnonzero(items.size == n)
        wanted = tk.gram_sums(items.words).of(items.first[own], items.first[own] + n)
        m = len(part.hash) - n + 1
        if m > 0:
            h = tk.gram_sums(part.hash).of(np.arange(m), np.arange(n, m + n))
            at = np.flatnonzero(np.isin(h, wanted))
            for p in at[row[at] == row[at + n - 1]].tolist():
                for i in own[wanted == h[p]].tolist():
                    out.setdefault((int(row[p]), i), (0, p, p + n))
    start, length, target, owner = _windows(part, items)
    tried: dict[tuple[int, int], list[int]] = {}
    for lo in range(0, len(start), 20_000):
        own = slice(lo, lo + 20_000)
        keys = band_keys(part.hash, start[own], length[own], target[own])
        a = np.searchsorted(items.keys, keys, "left")
        many = np.searchsorted(items.keys, keys, "right") - a
        window = np.repeat(np.arange(len(keys)), many.sum(1))
        flat, times = a.ravel(), many.ravel()
        place = np.repeat(flat, times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
        for pair in np.unique(window * len(items.pieces) + items.key_piece[place]).tolist():
            w, piece = divmod(pair, len(items.pieces))
            i, offset, _ = items.pieces[piece].tolist()
            _verify(part, items, i, int(start[lo + w]) - offset, int(owner[lo + w]), tried, out)
    return [(r, i, d, a - int(part.first[r]), b - int(part.first[r])) for (r, i), (d, a, b) in out.items()]


def _verify(part: tk.Slice, items: Items, i: int, start: int, row: int, tried: dict, out: dict) -> None:
    """Exact edit distance around ``start``, where the window puts the item's first word,
    unless too few of the item's distinct words are near: every edit takes away one of them
    at most."""
    n = int(items.size[i])
    e = int(n * EDIT_RATE)
    before = tried.setdefault((row, i), [])
    if out.get((row, i), (1,))[0] == 0 or any(abs(start - x) <= e for x in before):
        return  # a true start within e of here lies in the stretch tried before
    before.append(start)
    a, b = max(int(part.first[row]), start - 2 * e - 1), min(int(part.first[row + 1]), start + n + 2 * e + 1)
    near = part.hash[a:b]
    if len(items.sets[i].intersection(near.tolist())) < len(items.sets[i]) - e:
        return
    d, s, t = best_stretch(items.words[items.first[i] : items.first[i + 1]], near)
    if d <= e and d < out.get((row, i), (e + 1,))[0]:
        out[row, i] = (d, a + s, a + t)


def find_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row per document and benchmark item found in it: doc_id, item_id, distance,
    item_words, first_word, end_word, of the best stretch found.

    Words are compared with A-Z lowered; an item of n words counts as found within
    ``floor(0.2 * n)`` word edits. Defined cases: null and empty texts and items match
    nothing; items of fewer than three words are matched exactly; rows of equal doc_id each
    give their own rows; empty tables give an empty result; other columns are ignored.
    """
    spark = docs.sparkSession
    fields = "doc_id long, item_id long, distance int, item_words int, first_word int, end_word int"
    items = benchmark.where(F.col(item_text).isNotNull()).select(F.col(item_col).cast("long").alias("item"), F.col(item_text).cast("string").alias("words"))
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    total = items.agg(F.sum(F.regexp_count("words", F.lit(r"[^\x20\x09-\x0D]+")))).first()[0] or 0
    blocks = max(1, -(-total // BLOCK_WORDS))
    results = []
    for block in range(blocks):
        got = items.where(F.pmod(F.xxhash64("item", "words"), F.lit(blocks)) == block).toArrow()  # about BLOCK_WORDS words
        made = spark.sparkContext.broadcast(prepare(got["item"].to_pylist(), got["words"].to_pylist()))

        def run(batches: Iterator[pa.RecordBatch], made=made) -> Iterator[pa.RecordBatch]:
            block = made.value
            for batch in batches:
                ids = batch.column(0).to_pylist()
                found = [(ids[part.lo + r], block.ids[i], d, int(block.size[i]), a, b) for part in tk.slices(batch.column(1), lower=True) for r, i, d, a, b in find_in_slice(part, block)]
                columns = list(zip(*found, strict=True)) or [[]] * 6
                types = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "item_id", "distance", "item_words", "first_word", "end_word"])

        results.append(own.mapInArrow(run, fields))
    out = results[0]
    for more in results[1:]:
        out = out.unionByName(more)
    return out


def drop_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` in which no benchmark item is found, with all their columns.

    Rows are judged one by one, by a key of id and text, so null and repeated ids lose only
    rows that hold an item; null and empty texts hold none; an empty table or an empty
    benchmark takes nothing away; other columns pass through.
    """
    key = row_key(F.col(id_col), F.col(text_col))
    keyed = docs.select(key.alias("__key"), F.col(text_col).cast("string").alias("__text"))
    bad = find_leaks(keyed, benchmark, "__key", "__text").select(F.col("doc_id").alias("__leak")).distinct()
    return docs.join(bad, key == F.col("__leak"), "left_anti")
