"""Document quality by random indexing and a small calibrated network.

Tokens are runs of letters or digits, and runs of other marks; each has a hashed row of a
table of ``ROWS`` word vectors (a bounded size), and so has its shape. Random indexing:
every row owns a sparse random index vector, and the vector of a row is the sum of the
index vectors of the tokens beside its occurrences, gathered over all documents. A
document is the mean, over its tokens, of the normalised vectors, weighted by
rarity, next to the mean of the index vectors themselves. A two-layer numpy network is
fitted to at most ``MAX_FIT`` labelled rows (least by hash of doc_id), and a temperature is
fitted on a further part of them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk

ROWS, DIM, ONES = 1 << 13, 48, 6
MAX_FIT, HIDDEN, EPOCHS, SEED = 12_000, 32, 60, 17
FEATURES = 2 * DIM + 2


def in_training(id_col: Column) -> Column:
    return F.crc32(id_col.cast("string").cast("binary")) % 3 != 1


def _index_vectors() -> np.ndarray:
    """Sparse ternary index vectors, the same in every process."""
    rng = np.random.default_rng(SEED)
    table = np.zeros((ROWS, DIM), np.float32)
    for sign, part in ((1.0, ONES // 2), (-1.0, ONES - ONES // 2)):
        for _ in range(part):
            table[np.arange(ROWS), rng.integers(0, DIM, ROWS)] += sign
    return table


#: Byte classes: 0 gap, 1 lower, 2 upper, 3 digit, 4 other mark, 5 beyond ASCII (letters).
_CLASS = np.full(256, 4, np.uint8)
_CLASS[[0x20, *range(0x09, 0x0E)]] = 0
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[128:] = 1, 2, 3, 5
_RUN = np.array([0, 1, 1, 1, 2, 1], np.uint8)


def _tokens(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashed rows of the tokens and of their shapes, and each row's first token."""
    kind = _RUN[_CLASS[data]]
    n = len(data)
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    change = np.ones(n + 1, bool)
    change[1:-1] = kind[1:] != kind[:-1]
    bounds = np.flatnonzero(change | edge)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    starts, ends = bounds[:-1], bounds[1:]
    solid = kind[starts] > 0
    starts, ends = starts[solid], ends[solid]
    hashes = tk.Sums(tk._BYTE_CODE[data], tk._WORD_BASE).of(starts, ends)
    classes = _CLASS[data]
    counts = [np.concatenate([[0], np.cumsum(classes == c)]) for c in (1, 2, 3, 4)]
    has = [np.minimum(2, c[ends] - c[starts]).astype(np.int64) for c in counts]
    length = np.minimum(5, np.log2(ends - starts).astype(np.int64))
    first_up = (classes[starts] == 2).astype(np.int64)
    shape = ((((has[0] * 3 + has[1]) * 3 + has[2]) * 3 + has[3]) * 2 + first_up) * 6 + length
    marks = has[3] > 0
    rows = (hashes % tk.U64(ROWS)).astype(np.int64)
    shapes = (tk.mix(shape.astype(tk.U64) + tk.U64(1)) % tk.U64(ROWS)).astype(np.int64)
    shapes = np.where(marks, rows, shapes)
    return rows, shapes, np.searchsorted(starts, off)


def _gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of the neighbours' index vectors for each row, one block a task."""
    index = _index_vectors()
    sums, counts = np.zeros((ROWS, DIM), np.float64), np.zeros(ROWS, np.int64)
    for batch in batches:
        raw, off = tk.buffers(batch.column(0))
        for lo, hi in tk.cuts(off):
            rows, shapes, first = _tokens(raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
            n = len(rows)
            if n < 2:
                counts += np.bincount(rows, minlength=ROWS)
                continue
            same = np.ones(n - 1, bool)
            inner = first[(first > 0) & (first < n)]
            same[inner - 1] = False
            left, right = rows[:-1][same], shapes[1:][same]
            back, fore = rows[1:][same], shapes[:-1][same]
            pairs, many = np.unique(np.concatenate([left * ROWS + right, back * ROWS + fore]), return_counts=True)
            order = pairs // ROWS
            add = index[pairs % ROWS] * many[:, None].astype(np.float32)
            at = np.flatnonzero(np.concatenate([[True], order[1:] != order[:-1]]))
            sums[order[at]] += np.add.reduceat(add, at, axis=0)
            counts += np.bincount(rows, minlength=ROWS)
    used = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays(
        [pa.array(used.astype(np.int32)), pa.array(counts[used]), pa.array([sums[i].tolist() for i in used], pa.list_(pa.float64()))], names=["row", "n", "vector"]
    )


def word_vectors(docs: DataFrame, text_col: str = "text") -> tuple[np.ndarray, np.ndarray]:
    """(vectors, rarity weights) of the ``ROWS`` rows, from the texts of all rows."""
    parts = docs.select(F.col(text_col).cast("string").alias("text")).mapInArrow(_gather, "row int, n long, vector array<double>")
    summed = parts.groupBy("row").agg(F.sum("n").alias("n"), F.array(*[F.sum(F.col("vector")[i]) for i in range(DIM)]).alias("vector"))
    vectors, counts = np.zeros((ROWS, DIM)), np.zeros(ROWS)
    got = summed.toArrow()  # at most ROWS rows
    if got.num_rows:
        at = got["row"].to_numpy()
        counts[at] = got["n"].to_numpy()
        vectors[at] = np.array(got["vector"].to_pylist())
    norm = np.linalg.norm(vectors, axis=1, keepdims=True)
    weight = 1.0 / (1.0 + 1e3 * counts / max(1.0, counts.sum()))
    return (vectors / np.where(norm > 0, norm, 1)).astype(np.float32), weight.astype(np.float32)


def _pooled(column: pa.Array, table: np.ndarray) -> np.ndarray:
    """Features of each text: means over its tokens of the rows of ``table``, and sizes."""
    raw, off = tk.buffers(column)
    out = np.zeros((len(off) - 1, FEATURES), np.float32)
    for lo, hi in tk.cuts(off):
        rows, shapes, first = _tokens(raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
        n = np.diff(first)
        if len(rows):
            full = np.flatnonzero(n)
            # one sum a document, over distinct rows with their counts
            doc = np.repeat(np.arange(hi - lo), n)
            key, many = np.unique(np.concatenate([doc * ROWS + rows, doc * ROWS + shapes]), return_counts=True)
            own = key // ROWS
            at = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            out[lo + full, : 2 * DIM] = np.add.reduceat(table[key % ROWS] * many[:, None].astype(np.float32), at, axis=0) / (2 * n[full])[:, None]
            kinds = np.diff(np.append(at, len(own)))
            out[lo + full, 2 * DIM] = np.log1p(n[full]) / 10
            out[lo + full, 2 * DIM + 1] = kinds / (2 * n[full])
    return out


def _table(vectors: np.ndarray, weight: np.ndarray) -> np.ndarray:
    return np.concatenate([vectors, _index_vectors()], axis=1) * weight[:, None]


def features(docs: DataFrame, table, text_col: str, keep: list[str]) -> DataFrame:
    """``keep`` columns and ``x``, the features of each row's text."""
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = table.value
        for batch in batches:
            x = _pooled(batch.column(len(keep)), own)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(list(x), pa.list_(pa.float32()))], names=[*keep, "x"])

    return docs.select(*keep, F.col(text_col).cast("string").alias("__text")).mapInArrow(run, f"{fields}, x array<float>")


def fit_network(x: np.ndarray, y: np.ndarray, hidden: int = HIDDEN, epochs: int = EPOCHS, seed: int = SEED) -> dict[str, np.ndarray]:
    """Two dense layers by Adam on balanced log loss, then a temperature on every fifth row."""
    rng = np.random.default_rng(seed)
    if not len(y):
        x, y = np.zeros((1, FEATURES), np.float32), np.zeros(1)
    mean, scale = x.mean(0), x.std(0) + 1e-4
    z = ((x - mean) / scale).astype(np.float32)
    held = np.arange(len(y)) % 5 == 4
    zt, yt = (z[~held], y[~held]) if (~held).any() else (z, y)
    p = {"w1": rng.normal(0, 1 / np.sqrt(z.shape[1]), (z.shape[1], hidden)), "b1": np.zeros(hidden), "w2": rng.normal(0, 1 / np.sqrt(hidden), hidden), "b2": np.zeros(1)}
    m, v, t = {k: np.zeros_like(a) for k, a in p.items()}, {k: np.zeros_like(a) for k, a in p.items()}, 0
    for _ in range(epochs):
        order = rng.permutation(len(yt))
        for i in range(0, len(order), 256):
            b = order[i : i + 256]
            h = np.maximum(0, zt[b] @ p["w1"] + p["b1"])
            out = 1 / (1 + np.exp(-np.clip(h @ p["w2"] + p["b2"], -30, 30)))
            g = (out - yt[b]) / len(b)
            gh = np.outer(g, p["w2"]) * (h > 0)
            grads = {"w2": h.T @ g, "b2": np.array([g.sum()]), "w1": zt[b].T @ gh + 1e-4 * p["w1"], "b1": gh.sum(0)}
            t += 1
            for k, d in grads.items():
                m[k] = 0.9 * m[k] + 0.1 * d
                v[k] = 0.999 * v[k] + 0.001 * d * d
                p[k] = p[k] - 0.003 * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    net = p | {"mean": mean, "scale": scale, "heat": np.ones(1)}
    if held.any():
        logits = _logits(x[held], net)
        loss = lambda s: -np.mean(np.log(np.clip(np.where(y[held] > 0, 1 / (1 + np.exp(-np.clip(logits / s, -30, 30))), 1 - 1 / (1 + np.exp(-np.clip(logits / s, -30, 30)))), 1e-12, 1)))
        net["heat"] = np.array([min(np.geomspace(0.25, 8, 61), key=loss)])
    return net


def _logits(x: np.ndarray, net: dict[str, np.ndarray]) -> np.ndarray:
    h = np.maximum(0, (x - net["mean"]) / net["scale"] @ net["w1"] + net["b1"])
    return h @ net["w2"] + net["b2"]


def probability(x: np.ndarray, net: dict[str, np.ndarray]) -> np.ndarray:
    """Probabilities to nine places, so that a batch's shape leaves no trace."""
    return np.round(1 / (1 + np.exp(-np.clip(_logits(x, net) / net["heat"], -30, 30))), 9)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_fit: int = MAX_FIT):
    """(table, network): word vectors from all rows, the network from training rows only."""
    spark = docs.sparkSession
    table = spark.sparkContext.broadcast(_table(*word_vectors(docs, text_col)))  # ROWS x 2 DIM floats
    marks = labels.where(F.col(label_col).isNotNull() & in_training(F.col(id_col))).select(F.col(id_col).cast("long").alias("__id"), F.col(label_col).cast("double").alias("__y"))
    chosen = marks.orderBy(F.xxhash64("__id"), "__id", "__y").limit(max_fit)
    own = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).cast("string").alias("__t"))
    rows = features(own.join(F.broadcast(chosen), "__id"), table, "__t", ["__id", "__y"]).toArrow()  # at most max_fit rows
    order = np.lexsort((rows["__y"].to_numpy(), rows["__id"].to_numpy()))
    x = np.array(rows["x"].to_pylist(), np.float32).reshape(-1, FEATURES)[order]
    return table, fit_network(x, rows["__y"].to_numpy()[order])


def score(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", model=None) -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted.

    Defined cases: null and empty texts get the score of a text without tokens; without any
    labelled training row every score is the untrained network's; repeated rows score alike;
    an empty table gives an empty result; other columns are ignored, whatever their names.
    """
    table, net = model or fit(docs, labels, id_col, text_col, label_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = table.value
        for batch in batches:
            p = probability(_pooled(batch.column(2), own), net)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), (~in_training(F.col(id_col))).alias("held_out"), F.col(text_col).cast("string").alias("text"))
    return own.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose score reaches ``threshold``, with all their columns."""
    table, net = fit(docs, labels, id_col, text_col)
    names, schema = docs.columns, docs.schema
    at = names.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = table.value
        for batch in batches:
            good = probability(_pooled(batch.column(at), own), net) >= threshold
            yield batch.filter(pa.array(good))

    return docs.mapInArrow(run, schema)
