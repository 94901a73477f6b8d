"""Improbable-feature digests of documents.

Every window of ``WINDOW`` bytes has an entropy, taken over 16 byte classes. A first pass counts
how often each entropy level occurs in the whole corpus; rare levels rank first, and
windows of almost no variety never count. A window that stays the leftmost best-ranked one
while a frame of ``FRAME`` windows slides ``POPULAR`` times or more is a feature. A text
without such a window (below ``WINDOW`` bytes, or of hardly any variety) has its distinct
windows of ``SHORT`` bytes as features, or its whole if it is shorter. Feature hashes go, in text order, into a chain of Bloom filters of ``BITS`` bits and at most
``FILL`` features each. Two digests are compared filter by filter: the overlap of set bits
above what chance gives, over the most that is possible, averaged over the shorter chain's
best matches. Where only one of two texts has features of the first kind, both are compared by
their short windows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk

WINDOW, FRAME, POPULAR, SHORT = 48, 64, 16, 5
BITS, FILL, HASHES = 2048, 160, 5
LEVELS = 512
CHANCE = 0.1  # share of the way from chance overlap to full overlap that counts as none
_CLASS = (tk.mix(np.arange(256, dtype=np.uint64)) >> np.uint64(60)).astype(np.uint8)
_CLASS[[101, 97, 111, 105, 110, 116, 115, 114, 32]] = [0, 1, 2, 3, 4, 5, 6, 7, 8]  # fixed: common letters apart
_N = np.arange(WINDOW + 1) / WINDOW
_TERM = np.zeros(WINDOW + 1, np.uint16)
_TERM[1:] = np.round(-_N[1:] * np.log2(_N[1:]) / 4 * (LEVELS - 1)).astype(np.uint16)
_POPCOUNT = np.array([bin(i).count("1") for i in range(256)], np.uint16)


def entropy_levels(data: np.ndarray) -> np.ndarray:
    """Level of the window that starts at each byte; none for short data."""
    n = len(data) - WINDOW + 1
    if n <= 0:
        return np.zeros(0, np.uint16)
    classes = _CLASS[data]
    level = np.zeros(n, np.uint16)
    sums = np.zeros(len(data) + 1, np.uint8)  # wraps; differences of at most WINDOW do not
    for c in range(16):
        np.cumsum(classes == c, dtype=np.uint8, out=sums[1:])
        level += _TERM[sums[WINDOW:] - sums[:-WINDOW]]
    return np.minimum(level, LEVELS - 1)


def _inside(off: np.ndarray, n: int) -> np.ndarray:
    """Which of the first ``n`` windows of a slice lie in one row."""
    row = np.repeat(np.arange(len(off) - 1), np.diff(off))
    return row[:n] == row[WINDOW - 1 :] if n > 0 else np.zeros(0, bool)


def _histogram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts = np.zeros(LEVELS, np.int64)
    for batch in batches:
        raw, off = tk.buffers(batch.column(0))
        for lo, hi in tk.cuts(off, 1 << 20):
            data, own = raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
            level = entropy_levels(data)
            counts += np.bincount(level[_inside(own, len(level))], minlength=LEVELS)
    at = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(counts[at])], names=["level", "n"])


def rarity(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """Rank of each entropy level, rarest first, from all windows of all texts."""
    parts = docs.select(F.col(text_col).cast("string").alias("text")).mapInArrow(_histogram, "level int, n long")
    counts = np.zeros(LEVELS, np.int64)
    for r in parts.groupBy("level").agg(F.sum("n").alias("n")).collect():  # at most LEVELS rows
        counts[r["level"]] = r["n"]
    return rank_levels(counts)


def rank_levels(counts: np.ndarray) -> np.ndarray:
    rank = np.empty(LEVELS, np.uint16)
    rank[np.lexsort((np.arange(LEVELS), counts))] = np.arange(1, LEVELS + 1)
    rank[: LEVELS // 8] = LEVELS + 1  # hardly any variety
    return rank


def features(data: np.ndarray, off: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(feature hashes, rows) of a slice in text order. Rows are set a frame apart first, so
    that no row's features depend on its neighbours."""
    size = np.diff(off)
    rows = len(size)
    apart = np.zeros(len(data) + rows * FRAME, np.uint8)
    apart[np.arange(len(data)) + np.repeat(np.arange(rows) * FRAME, size)] = data
    begin = off[:-1] + np.arange(rows) * FRAME
    level = entropy_levels(apart)
    n = len(level)
    windows = np.maximum(0, size - WINDOW + 1)
    some = windows > 0
    if not some.any():
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    mark = np.zeros(n + 1, np.int8)
    np.add.at(mark, begin[some], 1)
    np.add.at(mark, begin[some] + windows[some], -1)
    inside = np.cumsum(mark, dtype=np.int8)[:n] > 0
    score = np.where(inside, rank[level], LEVELS + 2).astype(np.uint16)
    best = _leftmost(np.concatenate([score, np.full(FRAME, LEVELS + 2, np.uint16)]), FRAME)[:n][inside]
    start = np.flatnonzero(np.concatenate([[True], best[1:] != best[:-1]]))
    length = np.diff(np.append(start, len(best)))
    at, owner = best[start].astype(np.int64), np.repeat(np.arange(rows), windows)[start]
    good = (length >= np.minimum(POPULAR, np.maximum(1, windows // 4))[owner]) & (score[at] <= LEVELS)
    at, owner = at[good], owner[good]
    return tk.Sums(tk._BYTE_CODE[apart], tk._WORD_BASE).of(at, at + WINDOW), owner


def _leftmost(values: np.ndarray, width: int) -> np.ndarray:
    """Index of the leftmost minimum of each frame, in 32 bits."""
    best, at, span = values, np.arange(len(values), dtype=np.int32), 1
    while span < width:
        step = min(span, width - span)
        right = best[step:] < best[:-step]
        at = np.where(right, at[step:], at[:-step])
        best = np.minimum(best[step:], best[:-step])
        span += step
    return at


def short_features(data: np.ndarray) -> np.ndarray:
    """Hashes of the distinct windows of ``SHORT`` bytes of one text, in text order; a shorter
    text is one window, an empty one has none."""
    if not len(data):
        return np.zeros(0, np.uint64)
    width = min(SHORT, len(data))
    at = np.arange(len(data) - width + 1)
    hashes = tk.Sums(tk._BYTE_CODE[data], tk._WORD_BASE).of(at, at + width)
    return hashes[np.sort(np.unique(hashes, return_index=True)[1])]


def _chains(hashes: np.ndarray, owner: np.ndarray, rows: int) -> list[np.ndarray]:
    """Chain of Bloom filters (filters by bytes) of each row; ``owner`` ascends."""
    many = np.bincount(owner, minlength=rows)
    place = np.arange(len(owner)) - np.repeat(np.cumsum(many) - many, many)
    chain = (many + FILL - 1) // FILL
    first = np.concatenate([[0], np.cumsum(chain)])
    bits = np.zeros((int(first[-1]), BITS), bool)
    of = first[owner] + place // FILL
    for i in range(HASHES):
        bits[of, ((hashes >> np.uint64(11 * i)) & np.uint64(BITS - 1)).astype(np.int64)] = True
    packed = np.packbits(bits, axis=1)
    return [packed[a:b] for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]


def short_digest(data: np.ndarray) -> np.ndarray:
    hashes = short_features(data)
    return _chains(hashes, np.zeros(len(hashes), np.int64), 1)[0]


def kinds_and_digests(data: np.ndarray, off: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Which rows have features by rank, and the chain of each row."""
    hashes, owner = features(data, off, rank)
    rows = len(off) - 1
    ranked = np.bincount(owner, minlength=rows) > 0
    chains = _chains(hashes, owner, rows)
    for i in np.flatnonzero(~ranked).tolist():
        chains[i] = short_digest(data[off[i] : off[i + 1]])
    return ranked, chains


def digests(data: np.ndarray, off: np.ndarray, rank: np.ndarray) -> list[np.ndarray]:
    """Chain of Bloom filters (filters by bytes) of each row."""
    return kinds_and_digests(data, off, rank)[1]


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Normalised bit overlap of two chains, 0 to 1; 1 for two empty chains."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 1.0 if not len(b) else 0.0
    if a.shape == b.shape and np.array_equal(a, b):
        return 1.0
    na, nb = _POPCOUNT[a].sum(1).astype(float), _POPCOUNT[b].sum(1).astype(float)
    best = []
    for i in range(len(a)):
        both = _POPCOUNT[a[i] & b].sum(1)
        least = np.minimum(na[i], nb)
        chance = na[i] * nb / BITS
        floor = chance + CHANCE * (least - chance)
        best.append(float(np.max(np.clip((both - floor) / np.maximum(least - floor, 1e-9), 0, 1))))
    return float(np.mean(best))


def near(a: tuple[bool, np.ndarray], b: tuple[bool, np.ndarray], left: str, right: str) -> float:
    """Likeness of two texts by their (kind, chain): by short windows if the kinds differ."""
    if a[0] == b[0]:
        return likeness(a[1], b[1])
    return likeness(*(short_digest(np.frombuffer(t.encode(), np.uint8)) for t in (left, right)))


def _text(chain: np.ndarray) -> str:
    return f"{len(chain)}:{chain.tobytes().hex()}"


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rank: np.ndarray | None = None) -> DataFrame:
    """One row per document: doc_id, n_chars, fingerprint. Null texts count as empty; only
    they have the empty chain ``0:``."""
    rank = rarity(docs, text_col) if rank is None else rank

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = tk.buffers(batch.column(1))
            for lo, hi in tk.cuts(off, 1 << 20):
                data, own = raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
                heads = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(np.diff(heads[own]).astype(np.int64)), pa.array([_text(c) for c in digests(data, own, rank)], pa.string())], names=["doc_id", "n_chars", "fingerprint"]
                )

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return own.mapInArrow(run, "doc_id long, n_chars long, fingerprint string")


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rows_per_range: int = 4000, max_ranges: int = 100_000) -> DataFrame:
    """Rows (part, doc_id, text, own): ranges of doc_id, each with the first row, in
    descending order, of the range below it (``own`` false); the lowest range has the
    table's first row. The bounds of the ranges, at most ``max_ranges``, are all that the driver sees."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    ids = own.select("doc_id")
    parts = min(max_ranges, max(1, -(-ids.count() // rows_per_range)))
    wall = np.array(sorted(set(ids.stat.approxQuantile("doc_id", [i / parts for i in range(1, parts)], 0.1 / parts))), np.float64) if parts > 1 else np.zeros(0)

    def range_of(column: pa.Array) -> np.ndarray:
        return np.searchsorted(wall, column.fill_null(-(1 << 62)).to_numpy(zero_copy_only=False), side="left").astype(np.int32)

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(range_of(batch.column(0))), batch.column(0)], names=["part", "doc_id"])

    heads = ids.mapInArrow(label, "part int, doc_id long").groupBy("part").agg(F.max("doc_id").alias("head")).collect()  # one row a range
    order = sorted((r["part"], r["head"]) for r in heads if r["head"] is not None)
    follows = {head: order[(i + 1) % len(order)][0] for i, (_, head) in enumerate(order)}

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["part", "doc_id", "text", "own"]
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(range_of(batch.column(0))), batch.column(0), batch.column(1), pa.array(np.ones(batch.num_rows, bool))], names=names)
            at = [i for i, d in enumerate(batch.column(0).to_pylist()) if d in follows]
            if at:
                first = batch.take(pa.array(at))
                yield pa.RecordBatch.from_arrays([pa.array([follows[d] for d in first.column(0).to_pylist()], pa.int32()), first.column(0), first.column(1), pa.array(np.zeros(len(at), bool))], names=names)

    return own.mapInArrow(deal, "part int, doc_id long, text string, own boolean")


def compare_edited(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_chars, edited_sha256, fingerprint,
    edited_fingerprint, near_edited, near_next.

    The edited text replaces the last half of the code points by as many first ones (or all)
    of the next document by descending doc_id; after the last comes the first. Defined
    cases: null texts are empty; two empty texts are alike (1), an empty and another one are
    not (0); a text with ranked windows and one without are compared by short windows; rows of equal doc_id follow each other by text; a single
    row is its own next; an empty table gives an empty result; null doc_ids come last.
    """
    rank = rarity(docs, text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, ids, texts = None, [], []

        def made(rows: list[int], own: list[str], following: list[str]) -> Iterator[pa.RecordBatch]:
            """Rows ``own`` whose next texts are ``following``."""
            import hashlib

            lo = 0
            while lo < len(own):
                hi, size = lo, 0
                while hi < len(own) and (hi == lo or size < 1 << 20):
                    size += len(own[hi])
                    hi += 1
                mine, after = own[lo:hi], following[lo:hi]
                edited = [t[: len(t) - len(t) // 2] + u[: len(t) // 2] for t, u in zip(mine, after, strict=True)]
                made_of = lambda x: list(zip(*kinds_and_digests(*tk.buffers(pa.array(x, pa.string())), rank), strict=True))
                chains = [made_of(x) for x in (mine, edited)]
                beyond = chains[0][1:] + made_of(after[-1:]) if after[:-1] == mine[1:] else made_of(after)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(rows[lo:hi], pa.int64()),
                        pa.array([len(t) for t in mine], pa.int64()),
                        pa.array([hashlib.sha256(t.encode()).hexdigest() for t in edited]),
                        pa.array([_text(c) for _, c in chains[0]]),
                        pa.array([_text(c) for _, c in chains[1]]),
                        pa.array([near(*x) for x in zip(*chains, mine, edited, strict=True)]),
                        pa.array([near(*x) for x in zip(chains[0], beyond, mine, after, strict=True)]),
                    ],
                    names=["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
                )
                lo = hi

        for batch in batches:
            for p, d, t, mine in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                if p != part:
                    yield from made(ids, texts, [*texts[1:], *texts[:1]])  # only where all other ids are null
                    part, ids, texts = p, [], []
                if mine:
                    ids.append(d)
                    texts.append(t)
                elif texts:
                    yield from made(ids, texts, [*texts[1:], t])
                    ids, texts = [], []
                if len(texts) > 1024:
                    yield from made(ids[:-1], texts[:-1], texts[1:])
                    ids, texts = ids[-1:], texts[-1:]
        yield from made(ids, texts, [*texts[1:], *texts[:1]])

    ranged = with_next(docs, id_col, text_col)
    parts = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = ranged.repartition(parts, "part").sortWithinPartitions(F.col("part"), F.col("own").desc(), F.col("doc_id").desc_nulls_last(), F.col("text"))
    return dealt.mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
