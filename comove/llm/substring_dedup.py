"""Removal of repeated word windows over a compacted De Bruijn graph.

Every run of ``k`` words is an edge of the graph of word k-grams. Of each window of
``window`` words only its edge of least hash is posted, so equal windows post equal edges
and about one edge in eight words leaves a document. Windows of a document that share
their posted edge form a path piece. Per edge Spark counts the pieces and their distinct
contents: an edge seen once is unique, an edge whose pieces are all alike lies on a
nonbranching path and is settled as a whole by the smallest document that carries it, and
only where paths branch are pieces compared by content and, for the first carrier of each
content, by their single windows. Source coordinates (document, word) of the settled
pieces then meet the whole text, where repeats inside one document are found too.
Contents are compared by two independent 64-bit hashes together.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .stage import materialise

WINDOW, EDGE = 20, 5
_NWIN_BITS = 64  # a coordinate is start * 64 + (windows - 1)


def _pieces(part: tk.Slice, window: int, k: int) -> tuple[np.ndarray, ...]:
    """(edge hash, content hash, row, first window, windows) of the path pieces of a slice."""
    sums = tk.gram_sums(part.hash)
    n = len(part.hash)
    if n < window:
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    edge = sums.of(np.arange(n - k + 1), np.arange(k, n + 1))
    low = tk.leftmost_min(edge, window - k + 1)
    row = part.row
    inside = np.flatnonzero(row[: n - window + 1] == row[window - 1 :])
    low = low[inside]
    fresh = np.ones(len(inside), bool)
    fresh[1:] = (low[1:] != low[:-1]) | (np.diff(inside) != 1)
    at = np.flatnonzero(fresh)
    count = np.diff(np.append(at, len(inside)))
    start = inside[at]
    content = sums.of(start, start + count + window - 1) ^ tk.mix((low[at] - start).astype(tk.U64) + tk.U64(7))
    return edge[low[at]], content, row[start], start, count


def _post(window: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for part in tk.slices(batch.column(1)):
                edge, content, row, start, count = _pieces(part, window, k)
                if not len(edge):
                    continue
                at = (start - part.first[row]) * _NWIN_BITS + count - 1
                yield pa.RecordBatch.from_arrays(
                    [pa.array(x) for x in (tk.signed(edge), tk.signed(content), ids[part.lo : part.hi][row], at)],
                    names=["edge", "content", "doc_id", "at"],
                )

    return run


def _coordinates(array: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows, first windows and window counts of a list column of coordinates."""
    array = array.combine_chunks() if isinstance(array, pa.ChunkedArray) else array
    sizes = np.diff(array.offsets.to_numpy()) if len(array) else np.zeros(0, int)
    flat = array.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
    valid = array.is_valid().to_numpy(zero_copy_only=False)
    return np.repeat(np.arange(len(array)), np.where(valid, sizes, 0)), flat // _NWIN_BITS, flat % _NWIN_BITS + 1


def _spread(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every index of the ranges, and which range it is of."""
    which = np.repeat(np.arange(len(first)), count)
    return first[which] + np.arange(len(which)) - np.repeat(np.cumsum(count) - count, count), which


def _content(hashes: np.ndarray, at: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Two independent hashes of the windows that start at ``at``."""
    other = tk.Sums(tk.mix(hashes ^ tk.U64(0x5851F42D4C957F2D)), 0xA24BAED4963EE407)
    return tk.gram_sums(hashes).of(at, at + window), other.of(at, at + window)


def _windows(window: int):
    """Single windows of the pieces to examine, with a 128-bit content key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            row, first, count = _coordinates(batch.column(2))
            for part in tk.slices(batch.column(1)):
                own = (row >= part.lo) & (row < part.hi)
                if not own.any():
                    continue
                r = row[own] - part.lo
                at, which = _spread(first[own] + part.first[r], count[own])
                r = r[which]
                a, b = _content(part.hash, at, window)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(x) for x in (tk.signed(a), tk.signed(b), ids[part.lo : part.hi][r], (at - part.first[r]) * _NWIN_BITS)],
                    names=["wa", "wb", "doc_id", "at"],
                )

    return run


def _cut(window: int, texts: bool):
    """Counts, digest and, if asked for, text of what each document keeps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, first, count = _coordinates(batch.column(2))
            n_words, n_removed, digests, kept_texts = [], [], [], []
            for part in tk.slices(batch.column(1)):
                n = len(part.hash)
                covered = np.zeros(n + window + 1, np.int64)
                own = (row >= part.lo) & (row < part.hi)
                s = first[own] + part.first[row[own] - part.lo]
                np.add.at(covered, s, 1)
                np.add.at(covered, s + count[own] + window - 1, -1)
                if n >= window:  # repeats inside one document
                    r = part.row
                    inside = np.flatnonzero(r[: n - window + 1] == r[window - 1 :])
                    a, b = _content(part.hash, inside, window)
                    order = np.lexsort((inside, b, a, r[inside]))
                    same = (a[order[1:]] == a[order[:-1]]) & (b[order[1:]] == b[order[:-1]]) & (r[inside[order[1:]]] == r[inside[order[:-1]]])
                    again = inside[order[1:][same]]
                    np.add.at(covered, again, 1)
                    np.add.at(covered, again + window, -1)
                gone = np.cumsum(covered)[:n] > 0
                before = np.concatenate([[0], np.cumsum(gone)])
                n_words.append(part.n_words)
                n_removed.append(before[part.first[1:]] - before[part.first[:-1]])
                # bytes that stay: each kept word and one space behind it
                length = np.where(gone, 0, part.ends - part.starts + 1)
                index, which = _spread(part.starts, length)
                padded = np.append(part.data, np.uint8(32))
                out = padded[np.minimum(index, len(part.data))]
                out[np.cumsum(length)[length > 0] - 1] = 32
                bound = np.concatenate([[0], np.cumsum(length)])[part.first]
                view = out.tobytes()
                for a, b in zip(bound[:-1].tolist(), bound[1:].tolist(), strict=True):
                    kept = view[a : max(a, b - 1)]
                    digests.append(hashlib.sha256(kept).hexdigest())
                    if texts:
                        kept_texts.append(kept.decode("utf-8", "replace"))
            cols = [batch.column(0), pa.array(np.concatenate(n_words or [[]]).astype(np.int64)), pa.array(np.concatenate(n_removed or [[]]).astype(np.int64)), pa.array(digests, pa.string())]
            names = ["doc_id", "n_words", "n_removed", "kept_sha256"]
            if texts:
                cols, names = [*cols, pa.array(kept_texts, pa.string())], [*names, "kept_text"]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def repeated_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, k: int = EDGE) -> DataFrame:
    """(doc_id, spans): coordinates of the windows that a document of smaller id has too.

    A coordinate stands for ``at % 64 + 1`` windows from word ``at div 64`` on.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    posted = texts.mapInArrow(_post(window, k), "edge long, content long, doc_id long, at long")
    edges = (
        posted.groupBy("edge")
        .agg(F.count("*").alias("n"), F.min("doc_id").alias("first_doc"), F.min("content").alias("c0"), F.max("content").alias("c1"))
        .where("n > 1")
        .select("edge", "first_doc", (F.col("c0") != F.col("c1")).alias("branches"))
    )
    # written out, the aggregated sides come to the joins by shuffles of their own, and a hot
    # edge's postings can be split over tasks
    edges = materialise(edges, "edges")
    shared = materialise(posted.join(edges, "edge").where("branches or doc_id > first_doc"), "shared-edges")
    settled = shared.where("not branches").select("doc_id", "at")
    branching = shared.where("branches").select("edge", "content", "doc_id", "at")
    contents = materialise(branching.groupBy("edge", "content").agg(F.min("doc_id").alias("first_doc")), "contents")
    pieces = branching.join(contents, ["edge", "content"]).select("doc_id", "at", (F.col("doc_id") > F.col("first_doc")).alias("gone"))
    pieces = materialise(pieces, "branching-pieces")
    examine = pieces.where("not gone").groupBy("doc_id").agg(F.collect_list("at").alias("spans"))
    single = materialise(
        texts.join(examine, "doc_id").select("doc_id", "text", "spans").mapInArrow(_windows(window), "wa long, wb long, doc_id long, at long"),
        "windows",
    )
    firsts = materialise(single.groupBy("wa", "wb").agg(F.min("doc_id").alias("first_doc"), F.max("doc_id").alias("last_doc")).where("last_doc > first_doc"), "first-windows")
    late = single.join(firsts, ["wa", "wb"]).where("doc_id > first_doc").select("doc_id", "at")
    return settled.unionByName(pieces.where("gone").select("doc_id", "at")).unionByName(late).groupBy("doc_id").agg(F.collect_list("at").alias("spans"))


def dedup_substrings(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, k: int = EDGE, texts: bool = True) -> DataFrame:
    """Remove each word covered by a window of ``window`` words whose word sequence also
    starts earlier: in a document of smaller id, or earlier in the same document.

    Returns doc_id, n_words, n_removed, kept_sha256 and, with ``texts``, kept_text. Defined
    cases: a null or empty text keeps nothing and gives 0, 0 and the digest of the empty
    string; a text shorter than a window keeps all its words; rows that repeat a doc_id are
    one document's and give one row each; a null doc_id never counts as earlier and is
    compared within its own text only; other columns are ignored, whatever their names.
    """
    spans = repeated_spans(docs, id_col, text_col, window, k)
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    fields = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * texts
    return own.join(spans, "doc_id", "left").select("doc_id", "text", "spans").mapInArrow(_cut(window, texts), fields)
