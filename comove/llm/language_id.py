"""Language identification by interpolated Kneser-Ney character models.

One model of order ``ORDER`` per language. The n-grams of all languages share sorted arrays
of 64-bit keys (16 bits a character), each with one column of log probabilities per
language, interpolation already applied; a lookup is a binary search, and only n-grams that
no language has seen fall to the shorter tables. A text goes to the language of least
cross-entropy per character. A logistic curve over the margin to the runner-up, fitted on
texts kept out of the models, gives the score; a text whose score or entropy falls short
of what those texts show is marked as rejected.

The models are fitted to labelled rows: at most about ``MAX_DOCS`` documents a language,
those of least hash of doc_id (a documented bound on a classifier's fit).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk

ORDER, MAX_DOCS = 4, 1200
UNSEEN = 1e-6  # probability mass base for characters no model knows
_FOLD: list[tuple[np.ndarray, np.ndarray]] = []


def in_training(id_col: Column) -> Column:
    return F.crc32(id_col.cast("string").cast("binary")) % 4 != 2


def _fold_tables() -> tuple[np.ndarray, np.ndarray]:
    """Code point to folded letter (lower case, all else 0x20), and whether it is a letter."""
    if not _FOLD:
        fold, letter = np.full(0x10000, 0x20, np.uint64), np.zeros(0x110000, bool)
        for c in range(0x110000):
            x = chr(c)
            if x.isalpha():
                letter[c] = True
                if c < 0x10000:
                    low = x.lower()
                    fold[c] = ord(low) if len(low) == 1 and ord(low) < 0x10000 else c
        _FOLD.append((fold, letter))
    return _FOLD[0]


def _codes(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]]:
    """(lo, hi, folded characters, first character of each row, letters of each row)."""
    fold, letter = _fold_tables()
    raw, off = tk.buffers(column)
    for lo, hi in tk.cuts(off):
        data, own = raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
        heads = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
        first = heads[own]
        points = np.frombuffer(data.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
        is_letter = np.concatenate([[0], np.cumsum(letter[points])])
        chars = np.where(points < 0x10000, fold[np.minimum(points, 0xFFFF)], np.where(letter[points], np.uint64(0xFFFF), np.uint64(0x20)))
        yield lo, hi, chars, first, is_letter[first[1:]] - is_letter[first[:-1]]


def _grams(chars: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Key of the n-gram that ends at each scored character, the character's row, and which
    are scored: runs of gaps count once. Before a row stands a gap."""
    gap = chars == 0x20
    start = np.zeros(len(chars) + 1, bool)
    start[first] = True
    start = start[:-1]
    keep = ~(gap & (np.concatenate([[True], gap[:-1]]) | start))
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))[keep]
    c = chars[keep]
    key, before, same = c.copy(), c, row
    for i in range(1, ORDER):
        before = np.concatenate([[np.uint64(0x20)], before[:-1]])
        same = np.concatenate([[-1], same[:-1]])
        key |= np.where(same == row, before, np.uint64(0x20)) << np.uint64(16 * i)
    return key, row, c


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counts of n-grams by language; columns lang, text."""
    for batch in batches:
        langs = batch.column(0).dictionary_encode()
        index, names = langs.indices.to_numpy(zero_copy_only=False), langs.dictionary
        for lo, hi, chars, first, _ in _codes(batch.column(1)):
            key, row, _ = _grams(chars, first)
            own = index[lo:hi][row]
            for j in np.unique(own):
                grams, many = np.unique(key[own == j], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([names[int(j)].as_py()] * len(grams), pa.string()), pa.array(tk.signed(grams)), pa.array(many.astype(np.int64))], names=["lang", "gram", "n"])


@dataclass
class Model:
    langs: list[str]
    keys: list[np.ndarray]  # sorted keys of order ORDER, ..., 1
    logs: list[np.ndarray]  # log2 probabilities, one column a language
    contexts: list[np.ndarray]  # sorted contexts of order ORDER - 1, ..., 1
    backoff: list[np.ndarray]  # log2 interpolation weights
    floor: float
    curve: np.ndarray  # margin, length and bias of the score
    ceiling: float


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.minimum(np.searchsorted(keys, wanted), max(0, len(keys) - 1))
    return at, (keys[at] == wanted) if len(keys) else np.zeros(len(wanted), bool)


def fit_tables(counts: dict[str, tuple[np.ndarray, np.ndarray]]) -> Model:
    """Interpolated Kneser-Ney tables from n-gram counts per language."""
    langs = sorted(counts)
    per_order: list[list[tuple[np.ndarray, np.ndarray]]] = []
    for lang in langs:
        grams, n = counts[lang]
        order = np.argsort(grams)
        tables = [(grams[order], n[order].astype(np.float64))]
        for k in range(ORDER - 1, 0, -1):  # lower orders count distinct left neighbours
            lower, many = np.unique(tables[-1][0] & np.uint64((1 << 16 * k) - 1), return_counts=True)
            tables.append((lower, many.astype(np.float64)))
        per_order.append(tables)
    vocabulary = max([2, *(len(t[-1][0]) for t in per_order)])
    floor = np.log2(UNSEEN)
    keys, logs, contexts, backoff = [], [], [], []
    for level in range(ORDER - 1, -1, -1):  # unigrams first
        k = ORDER - level
        union = np.unique(np.concatenate([t[level][0] for t in per_order])) if per_order else np.zeros(0, np.uint64)
        table = np.zeros((len(union), len(langs)))
        ctx_union = np.unique(union >> np.uint64(16))
        weights = np.zeros((len(ctx_union), len(langs)))
        for j, tables in enumerate(per_order):
            grams, n = tables[level]
            n1, n2 = (n == 1).sum(), (n == 2).sum()
            discount = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
            ctx, inverse = np.unique(grams >> np.uint64(16), return_inverse=True)
            total, kinds = np.bincount(inverse, n), np.bincount(inverse)
            lam = discount * kinds / total
            at, seen = _find(ctx, ctx_union)
            weights[:, j] = np.where(seen, np.log2(lam[at]) if len(lam) else 0, 0.0)
            if level == ORDER - 1:
                lower = np.full(len(union), 1.0 / (vocabulary + 1))
            else:
                below, _ = _find(keys[0], union & np.uint64((1 << 16 * (k - 1)) - 1))
                lower = np.exp2(logs[0][below, j])
            at, known = _find(ctx, union >> np.uint64(16))
            own_at, own = _find(grams, union)
            share = np.where(own, np.maximum(n[own_at] - discount, 0) / total[at], 0)
            table[:, j] = np.log2(np.where(known, share + lam[at] * lower, lower))
        keys.insert(0, union)
        logs.insert(0, table.astype(np.float32))
        contexts.insert(0, ctx_union)
        backoff.insert(0, weights.astype(np.float32))
    return Model(langs, keys, logs, contexts, backoff, float(floor), np.array([1.0, 0.0, 0.0]), 99.0)


def _log_probability(model: Model, key: np.ndarray, level: int = 0) -> np.ndarray:
    at, seen = _find(model.keys[level], key)
    out = np.empty((len(key), len(model.langs)), np.float32)
    out[seen] = model.logs[level][at[seen]]
    rest = np.flatnonzero(~seen)
    if len(rest):
        if level == ORDER - 1:
            out[rest] = model.floor
        else:
            wanted = key[rest]
            c, known = _find(model.contexts[level], wanted >> np.uint64(16))
            weight = np.where(known[:, None], model.backoff[level][c], 0)
            out[rest] = weight + _log_probability(model, wanted & np.uint64((1 << 16 * (ORDER - level - 1)) - 1), level + 1)
    return out


def entropies(model: Model, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cross-entropy per character (rows by languages), characters and letters of each row."""
    n = len(column)
    sums, sizes, letters = np.zeros((n, len(model.langs))), np.zeros(n, np.int64), np.zeros(n, np.int64)
    for lo, hi, chars, first, own_letters in _codes(column):
        letters[lo:hi] = own_letters
        key, row, _ = _grams(chars, first)
        many = np.bincount(row, minlength=hi - lo)
        sizes[lo:hi] = many
        full = np.flatnonzero(many)
        if len(full):
            starts = np.concatenate([[0], np.cumsum(many)])[full]
            sums[lo + full] = np.add.reduceat(_log_probability(model, key).astype(np.float64), starts, axis=0)
    return -sums / np.maximum(sizes, 1)[:, None], sizes, letters


def judge(model: Model, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(best language, score, best cross-entropy, rejected); best is -1 without a letter."""
    if not model.langs:
        n = len(column)
        return np.full(n, -1), np.zeros(n), np.zeros(n), np.ones(n, bool)
    h, sizes, letters = entropies(model, column)
    best = np.argmin(h, axis=1)
    low = h[np.arange(len(h)), best]
    margin = np.partition(h, 1, axis=1)[:, 1] - low if len(model.langs) > 1 else np.full(len(h), 1.0)
    a, b, c = model.curve
    score = 1 / (1 + np.exp(-np.clip(a * margin + b * np.log1p(sizes) + c, -30, 30)))
    none = letters == 0
    return np.where(none, -1, best), np.where(none, 0.0, score), low, none | (score < 0.5) | (low > model.ceiling)


def _calibrate(model: Model, texts: pa.Array, langs: list[str]) -> Model:
    h, sizes, letters = entropies(model, texts)
    good = np.flatnonzero((letters > 0) & np.isin(langs, model.langs))
    if not len(good) or len(model.langs) < 2:
        return model
    h, sizes = h[good], sizes[good]
    truth = np.array([model.langs.index(langs[i]) for i in good])
    best = np.argmin(h, axis=1)
    low = h[np.arange(len(h)), best]
    margin = np.partition(h, 1, axis=1)[:, 1] - low
    x = np.stack([margin, np.log1p(sizes), np.ones(len(h))], axis=1)
    y = (np.sum(best == truth) + 1) / (len(best) + 2) * (best == truth) + (best != truth) * 0.0
    w = np.array([1.0, 0.0, 0.0])
    for _ in range(100):  # ridge-damped Newton steps
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (y - p) - 0.1 * w
        hess = (x * (p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(3)
        w = w + np.linalg.solve(hess, grad).clip(-1, 1)
    model.curve = w
    model.ceiling = float(np.quantile(low, 0.999) + 1.0)
    return model


def chosen(rows: DataFrame, sizes: dict[str, int], id_col: str, lang_col: str, max_docs: int = MAX_DOCS) -> DataFrame:
    """About ``max_docs`` rows of each language (all of a smaller one), by a hash of the id
    against a share of 2^62, which no table is large enough to round to nothing."""
    lot = F.pmod(F.xxhash64(F.col(id_col).cast("long")), F.lit(1 << 62))
    share = F.lit(0).cast("long")
    for lang, n in sizes.items():
        share = F.when(F.col(lang_col).cast("string") == lang, F.lit(max(1, (1 << 62) * min(max_docs, n) // n)).cast("long")).otherwise(share)
    return rows.where(lot < share)


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", max_docs: int = MAX_DOCS) -> Model:
    """Models and calibration from training rows with a language and a text."""
    rows = docs.where(in_training(F.col(id_col)) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    sizes = {r["lang"]: r["n"] for r in rows.groupBy(F.col(lang_col).cast("string").alias("lang")).agg(F.count("*").alias("n")).collect()}
    own = chosen(rows, sizes, id_col, lang_col, max_docs).select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("string").alias("text"), (F.pmod(F.xxhash64(F.col(id_col).cast("long")), F.lit(5)) == 4).alias("held"))
    counted = own.where("not held").select("lang", "text").mapInArrow(_count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")).toArrow()
    counts = {}
    names, grams, many = np.array(counted["lang"].to_pylist(), object), counted["gram"].to_numpy().view(np.uint64), counted["n"].to_numpy()
    for lang in sorted(sizes):
        if (names == lang).any():
            counts[lang] = (grams[names == lang], many[names == lang])
    model = fit_tables(counts)
    held = own.where("held").select("lang", "text").toArrow()
    return _calibrate(model, held["text"].combine_chunks(), held["lang"].to_pylist()) if held.num_rows else model


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", model: Model | None = None) -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score, entropy, rejected.

    Defined cases: a null text, or one without any letter, is ``und`` with score 0; if no
    row can be learned from, all texts are; ties of cross-entropy go to the first language
    by name; repeated rows get equal answers; an empty table gives an empty result; other
    columns are ignored, whatever their names. ``rejected`` does not change ``lang_pred``.
    """
    model = fit(docs, id_col, text_col, lang_col) if model is None else model
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the fit's documents

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            best, score, low, rejected = judge(own, batch.column(2))
            said = pa.array([own.langs[i] if i >= 0 else "und" for i in best.tolist()], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), said, pa.array(score), pa.array(low.astype(np.float64)), pa.array(rejected)], names=["doc_id", "held_out", "lang_pred", "score", "entropy", "rejected"])

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), (~in_training(F.col(id_col))).alias("held_out"), F.col(text_col).cast("string").alias("text"))
    return own.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double, entropy double, rejected boolean")
