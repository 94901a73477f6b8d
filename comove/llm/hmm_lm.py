"""A hidden Markov language model trained by Baum-Welch counts of all partitions.

Word counts of all training rows are gathered in one aggregation. The ``SYMBOLS`` most
frequent tokens are the model's symbols; every other word is one further symbol whose
probability is shared out by the smoothed word counts, so the model gives any text a
probability. Starting parameters come from a small driver-side fit; then each distributed pass reads one
share of the training rows, every task adds up expected counts of its
sequences, Spark sums them, and the parameters are set from all counts so far (stepwise
expectation-maximisation): over the passes each training row counts once. For training,
texts are cut into sequences of ``CHUNK`` tokens; for scoring the scaled forward recursion
runs over whole texts, all documents of a batch abreast.

Words outside a broadcast table of bounded size (``TABLE`` most frequent words) get their
counts through a join, so no table that grows with the corpus reaches a single machine.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .stage import materialise

STATES, SYMBOLS, TABLE = 8, 1 << 13, 1 << 18
PASSES, CHUNK, SEED_DOCS, SEED_CHARS, SEED_ROUNDS, SEED = 3, 256, 400, 20_000, 12, 23
END = np.uint64(0x8A5CD789635D2DFF)  # stands for the end of a text; no word is hashed to it on purpose
EMISSION_PRIOR, STEP_PRIOR = 0.01, 1.0


def residue(id_col: Column) -> Column:
    return F.crc32(id_col.cast("string").cast("binary")) % 5


def in_training(id_col: Column) -> Column:
    return residue(id_col) != 1


def _tokens(part: tk.Slice) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of a slice with the end of each row, and each row's first token."""
    rows = part.hi - part.lo
    first = part.first + np.arange(rows + 1)
    out = np.empty(first[-1], np.uint64)
    ends = first[1:] - 1
    word = np.ones(len(out), bool)
    word[ends] = False
    out[word] = part.hash
    out[ends] = END
    return out, first


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        all_tokens = [_tokens(p)[0] for p in tk.slices(batch.column(0), lower=True)]
        if all_tokens:
            word, n = np.unique(np.concatenate(all_tokens), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(tk.signed(word)), pa.array(n.astype(np.int64))], names=["word", "n"])


def word_counts(texts: DataFrame) -> DataFrame:
    """(word, n) over the column ``text`` of training rows, written to the shared folder."""
    return materialise(texts.select("text").mapInArrow(_count, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")), "word-counts")


def most_frequent(counts: DataFrame, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and counts of at most ``most`` words: all those above the least count that
    lets so many through (ties at the bound stay out)."""
    level = F.when(F.col("n") < 1024, F.col("n")).otherwise(F.floor(F.log2("n") * 64) + 1024).cast("long")
    by_level = sorted(((r["level"], r["k"]) for r in counts.groupBy(level.alias("level")).agg(F.count("*").alias("k")).collect()), reverse=True)  # under 5000 rows
    total, bound = 0, None
    for at, k in by_level:
        if total + k > most:
            break
        total, bound = total + k, at
    if bound is None:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    got = counts.where(level >= bound).select("word", "n").toArrow()
    words, n = got["word"].to_numpy().view(np.uint64), got["n"].to_numpy()
    order = np.argsort(words)
    return words[order], n[order]


@dataclass
class Model:
    words: np.ndarray  # sorted hashes of the table
    counts: np.ndarray
    symbol: np.ndarray  # symbol of each table word, SYMBOLS for all further words
    total: int  # training tokens
    kinds: int  # distinct training tokens
    start: np.ndarray
    step: np.ndarray
    emit: np.ndarray  # symbols + 1 by states
    rest: float  # smoothed probability of all words that are no symbol

    def base(self, n: np.ndarray) -> np.ndarray:
        return np.log10((n + 0.5) / (self.total + 0.5 * (self.kinds + 1)))


def _look_up(words: np.ndarray, tokens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(words):
        return np.zeros(len(tokens), np.int64), np.zeros(len(tokens), bool)
    at = np.minimum(np.searchsorted(words, tokens), len(words) - 1)
    return at, words[at] == tokens


def _symbols(model: Model, tokens: np.ndarray) -> np.ndarray:
    at, seen = _look_up(model.words, tokens)
    return np.where(seen, model.symbol[at], SYMBOLS) if len(model.words) else np.full(len(tokens), SYMBOLS)


def expected_counts(start: np.ndarray, step: np.ndarray, emit: np.ndarray, symbols: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Expected starts, transitions and emissions, and the natural log likelihood, of
    sequences ``symbols[first[i]:first[i + 1]]`` by scaled forward and backward recursion."""
    size = np.diff(first)
    order = np.argsort(-size, kind="stable")
    begin, size = first[:-1][order], size[order]
    longest = int(size[0]) if len(size) else 0
    states = len(start)
    alpha = np.empty((len(symbols), states), np.float32)
    scale = np.ones(len(symbols), np.float64)
    width = np.searchsorted(-size, -np.arange(longest), side="left")  # sequences longer than t
    for t in range(longest):
        w = int(width[t])
        at = begin[:w] + t
        a = emit[symbols[at]] * (start if t == 0 else alpha[at - 1] @ step)
        c = np.maximum(a.sum(1), 1e-30)
        alpha[at] = a / c[:, None]
        scale[at] = c
    gamma = np.empty_like(alpha)
    steps = np.zeros((states, states))
    beta = np.ones((len(size), states), np.float32)
    for t in range(longest - 1, -1, -1):
        w = int(width[t])
        at = begin[:w] + t
        gamma[at] = alpha[at] * beta[:w]
        if t:
            back = emit[symbols[at]] * beta[:w] / scale[at][:, None]
            steps += alpha[at - 1].T @ back
            beta[:w] = back @ step.T
    emitted = np.stack([np.bincount(symbols, gamma[:, s], minlength=len(emit)) for s in range(states)], axis=1)
    return gamma[first[:-1][np.diff(first) > 0]].sum(0), steps * step, emitted, float(np.log(scale).sum())


def _set(starts: np.ndarray, steps: np.ndarray, emitted: np.ndarray, unigram: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Parameters from counts, smoothed by the symbols' overall shares."""
    start = starts + STEP_PRIOR
    step = steps + STEP_PRIOR / len(starts)
    emit = emitted + EMISSION_PRIOR * unigram[:, None] * len(unigram)
    f = np.float32
    return (start / start.sum()).astype(f), (step / step.sum(1, keepdims=True)).astype(f), (emit / emit.sum(0)).astype(f)


def _chunks(first: np.ndarray) -> np.ndarray:
    """Row starts with further cuts every ``CHUNK`` tokens."""
    size = np.diff(first)
    many = (size + CHUNK - 1) // CHUNK
    which = np.repeat(np.arange(len(size)), many)
    return np.append(first[:-1][which] + CHUNK * (np.arange(len(which)) - np.repeat(np.cumsum(many) - many, many)), first[-1])


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", states: int = STATES, passes: int = PASSES) -> tuple[Model, DataFrame]:
    """(model, counts of all training words)."""
    spark = docs.sparkSession
    own = docs.where(in_training(F.col(id_col))).select(F.crc32(F.col(id_col).cast("string").cast("binary")).alias("lot"), F.col(text_col).cast("string").alias("text"))
    counts = word_counts(own)
    sums = counts.agg(F.sum("n").alias("total"), F.count("*").alias("kinds")).first()
    total, kinds = sums["total"] or 0, sums["kinds"]
    words, n = most_frequent(counts, TABLE)
    top = np.sort(np.argsort(-n, kind="stable")[:SYMBOLS])
    symbol = np.full(len(words), SYMBOLS, np.int64)
    symbol[top] = np.arange(len(top))
    shares = np.zeros(SYMBOLS + 1)
    shares[: len(top)] = (n[top] + 0.5) / (total + 0.5 * (kinds + 1))
    shares[SYMBOLS] = max(1e-12, 1 - shares.sum())
    rng = np.random.default_rng(SEED)
    model = Model(words, n, symbol, total, kinds, *_set(np.ones(states), np.eye(states) * 4, np.zeros((SYMBOLS + 1, states)), shares), float(shares[SYMBOLS]))
    lot = F.pmod(F.xxhash64("lot", "text"), F.lit(1 << 30))
    sample = own.where(F.length("text").between(1, SEED_CHARS)).orderBy(lot, "text").limit(SEED_DOCS).select("text").toArrow()  # at most SEED_DOCS rows
    parts = [_tokens(p) for p in tk.slices(sample["text"].combine_chunks(), lower=True)] if sample.num_rows else []
    if parts:
        shift = np.cumsum([0, *(len(t) for t, _ in parts)])
        symbols = np.concatenate([_symbols(model, t) for t, _ in parts])
        first = _chunks(np.concatenate([*(f[:-1] + s for (_, f), s in zip(parts, shift, strict=False)), [shift[-1]]]))
        noise = rng.dirichlet(np.full(states, 0.3), len(first) - 1)  # a sequence leans to some states
        emitted = np.stack([np.bincount(symbols, np.repeat(noise[:, s], np.diff(first)), minlength=SYMBOLS + 1) for s in range(states)], axis=1)
        model.start, model.step, model.emit = _set(np.ones(states), np.eye(states) * 40 + 1, emitted, shares)
        for _ in range(SEED_ROUNDS):
            starts, steps, emitted, _ = expected_counts(model.start, model.step, model.emit, symbols, first)
            model.start, model.step, model.emit = _set(starts, steps, emitted, shares)
    sums_so_far = np.zeros((SYMBOLS + 2 + states, states))
    for turn in range(passes):
        shared = spark.sparkContext.broadcast(model)  # TABLE words and SYMBOLS x states parameters

        def gather(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            own = shared.value
            sums = np.zeros((SYMBOLS + 2 + states, states))
            for batch in batches:
                for part in tk.slices(batch.column(0), lower=True):
                    tokens, first = _tokens(part)
                    starts, steps, emitted, _ = expected_counts(own.start, own.step, own.emit, _symbols(own, tokens), _chunks(first))
                    sums[: SYMBOLS + 1] += emitted
                    sums[SYMBOLS + 1] += starts
                    sums[SYMBOLS + 2 :] += steps
            at = np.flatnonzero(sums.any(1))
            yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), *(pa.array(sums[at, s]) for s in range(states))], names=["row", *(f"s{s}" for s in range(states))])

        fields = ", ".join(["row int", *(f"s{s} double" for s in range(states))])
        rows = own.where(F.floor(F.col("lot") / 5) % passes == turn).select("text").mapInArrow(gather, fields)
        got = rows.groupBy("row").agg(*(F.sum(f"s{s}").alias(f"s{s}") for s in range(states))).toArrow()  # SYMBOLS + 2 + states rows at most
        if got.num_rows:
            sums_so_far[got["row"].to_numpy()] += np.stack([got[f"s{s}"].to_numpy() for s in range(states)], axis=1)
            start, step, emit = _set(sums_so_far[SYMBOLS + 1], sums_so_far[SYMBOLS + 2 :], sums_so_far[: SYMBOLS + 1], shares)
            model = Model(model.words, model.counts, model.symbol, total, kinds, start, step, emit, model.rest)
    return model, counts


def log_likelihood(model: Model, symbols: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Exact log10 likelihood of each symbol sequence by the scaled forward recursion."""
    size = np.diff(first)
    order = np.argsort(-size, kind="stable")
    begin, size = first[:-1][order], size[order]
    out = np.zeros(len(size))
    longest = int(size[0]) if len(size) else 0
    width = np.searchsorted(-size, -np.arange(longest), side="left")
    start, step, emit = (np.asarray(x, np.float64) for x in (model.start, model.step, model.emit))
    alpha, logs = np.zeros((len(size), len(start))), np.zeros(len(size))
    scale = np.ones(len(size))
    for t in range(longest):
        w = int(width[t])
        a = emit[symbols[begin[:w] + t]] * (start if t == 0 else alpha[:w] @ step)
        c = a.sum(1)
        alpha[:w] = a / c[:, None]
        scale[:w] *= c
        if t % 8 == 7 or t + 1 == longest:  # a product of 8 factors stays far from underflow
            logs += np.log10(scale)
            scale[:] = 1
    logs += np.log10(scale)
    out[order] = logs
    return out


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", states: int = STATES, passes: int = PASSES) -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score,
    score.

    Defined cases: null and empty texts are the end token alone; without training rows
    every token has the base probability of an unseen one; repeated rows score alike; an
    empty table gives an empty result; other columns are ignored, whatever their names.
    """
    model, counts = fit(docs, id_col, text_col, states, passes)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        serial = TaskContext.get().partitionId() << 40
        for batch in batches:
            known, base, rare_n, rare, sizes, symbols, starts = [], [], [], [], [], [], [np.zeros(1, np.int64)]
            for part in tk.slices(batch.column(2), lower=True):
                tokens, first = _tokens(part)
                at, seen = _look_up(own.words, tokens)
                n = np.where(seen, own.counts[at], 0) if len(own.words) else np.zeros(len(tokens), np.int64)
                sums = lambda x: np.add.reduceat(x, first[:-1])  # noqa: B023, E731
                known.append(sums(seen.astype(np.int64)))
                base.append(sums(np.where(seen, own.base(n), 0.0)))
                rare.append(tokens[~seen])
                rare_n.append(sums((~seen).astype(np.int64)))
                s = np.where(seen, own.symbol[at], SYMBOLS) if len(own.words) else np.full(len(tokens), SYMBOLS)
                # words of the table that are no symbol share its probability by their counts
                inner = seen & (s == SYMBOLS)
                base[-1] = np.stack([base[-1], sums(np.where(inner, own.base(n), 0.0)), sums((s == SYMBOLS).astype(np.float64))])
                symbols.append(s.astype(np.int16))
                starts.append(first[1:] + starts[-1][-1])
                sizes.append(np.diff(first))
            rows = batch.num_rows
            if not rows:
                continue
            likelihood = log_likelihood(own, np.concatenate(symbols), np.concatenate(starts))
            b = np.concatenate(base, axis=1)
            n_rare = np.concatenate(rare_n)
            partial = likelihood + b[1] - b[2] * np.log10(own.rest)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n_rare)]).astype(np.int32)), pa.array(tk.signed(np.concatenate(rare))))
            yield pa.RecordBatch.from_arrays(
                [pa.array(serial + np.arange(rows)), batch.column(0), batch.column(1), pa.array(np.concatenate(sizes)), pa.array(np.concatenate(known)), pa.array(b[0]), pa.array(partial), lists],
                names=["row", "doc_id", "held_out", "n_tokens", "n_known", "base", "partial", "rare"],
            )
            serial += rows

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), (~in_training(F.col(id_col))).alias("held_out"), F.col(text_col).cast("string").alias("text"))
    first = materialise(own.mapInArrow(run, "row long, doc_id long, held_out boolean, n_tokens long, n_known long, base double, partial double, rare array<long>"), "scored")
    unseen = F.lit(float(model.base(np.zeros(1))[0]) if model.total else float(np.log10(0.5 / 0.5)))
    total = F.lit(float(model.total) + 0.5 * (model.kinds + 1))
    met = first.select("row", F.explode("rare").alias("word")).join(counts, "word", "left")
    logs = F.when(F.col("n").isNull(), unseen).otherwise(F.log10((F.col("n") + 0.5) / total))
    rare = met.groupBy("row").agg(F.sum(logs).alias("rare_log"), F.count("n").alias("rare_known"))
    out = first.drop("rare").join(rare, "row", "left")
    zero = F.lit(0.0)
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("n_known") + F.coalesce("rare_known", F.lit(0))).cast("long").alias("n_known"),
        F.lit(int(model.total)).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("rare_log", zero)).alias("base_score"),
        (F.col("partial") + F.coalesce("rare_log", zero)).alias("score"),
    )
