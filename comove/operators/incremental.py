"""Column-by-column maintenance over many groups, in overlapping chunks of time.

A pattern spans fewer than ``w`` positions, so a chunk that also gets the last ``w - 1``
columns before it finds every pattern that ends in it. One shuffle on (group, chunk) moves
the columns; no task holds more than a chunk and one window's store. Any number of streams,
null groups included; rows without a position are not placed anywhere.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import asdict

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import ClusterParams
from .copies import collapse, read
from .kernel import Counters, Store, members

CHUNK_WINDOWS = 4  # windows a chunk is long, by default
ALL = 1 << 30  # one chunk: counters of a run that is not cut
PATTERN_SCHEMA = "grp string, tkey array<int>, streams array<int>, first int, second int, last int, k int"
COUNTERS = list(asdict(Counters()))
ARROW = pa.schema([("grp", pa.string()), ("tkey", pa.list_(pa.int32())), ("streams", pa.list_(pa.int32())), *((c, pa.int32()) for c in ("first", "second", "last", "k"))])
BATCH = 1 << 19  # stream ordinals a batch of results holds, about
Found = tuple[list[int], np.ndarray, np.ndarray]  # key, sizes of its sets, streams of one set after the other


def chunked(columns: DataFrame, p: ClusterParams, chunk: int | None = None) -> DataFrame:
    """Columns with the chunks they go to (their own, and the next one if near its start)."""
    chunk = CHUNK_WINDOWS * p.w if chunk is None else chunk
    if chunk < p.w - 1:
        raise ValueError("a chunk must hold w - 1 positions at least")
    own = F.floor(F.col("tpos") / chunk).cast("int")
    here = F.array(own, F.when(F.pmod("tpos", F.lit(chunk)) > chunk - p.w, own + 1))
    return columns.select("*", F.explode(F.filter(here, lambda c: c.isNotNull())).alias("chunk"))


def _columns(rows: pd.DataFrame):
    """(position, readings) in order; a missing reading is None."""
    for t, values in sorted(zip(rows["tpos"].tolist(), rows["vals"].tolist(), strict=True), key=lambda x: x[0]):
        yield int(t), [None if v is None or v != v else int(v) for v in values]


def deal(columns: DataFrame, *keys: str) -> DataFrame:
    """Columns by the keys of their task. The number of partitions is given, so that adaptive
    execution does not put the few and small rows of all tasks into one."""
    n = int(columns.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return columns.select(*keys, "tpos", "vals").repartition(n, *keys)


def _lists(sizes: np.ndarray, items: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)), pa.int32()), pa.array(items, pa.int32()))


def batch(grp: str | None, rows: list[Found]) -> pa.RecordBatch:
    """Rows of ``PATTERN_SCHEMA``."""
    n = [len(sizes) for _, sizes, _ in rows]
    k = np.repeat([len(key) for key, *_ in rows], n)
    ends = [np.repeat([key[i] for key, *_ in rows], n) for i in (0, 1, -1)]
    tkey = np.concatenate([np.tile(key, m) for (key, *_), m in zip(rows, n, strict=True)])
    streams = _lists(np.concatenate([s for _, s, _ in rows]), np.concatenate([s for *_, s in rows]))
    return pa.RecordBatch.from_arrays([pa.array([grp] * len(k), pa.string()), _lists(k, tkey), streams, *(pa.array(x, pa.int32()) for x in (*ends, k))], schema=ARROW)


def batches(grp: str | None, made: Iterable[Found]) -> Iterator[pa.RecordBatch]:
    """The same in parts, so that a task never has all its rows."""
    rows, n = [], 0
    for row in made:
        if len(row[1]):
            rows.append(row)
            n += len(row[2])
        if n >= BATCH:
            yield batch(grp, rows)
            rows, n = [], 0
    if rows:
        yield batch(grp, rows)


def replay(columns: DataFrame, p: ClusterParams, chunk: int | None = None, least: int = 2) -> DataFrame:
    """All patterns (``PATTERN_SCHEMA``, one row a stream set) of ``least`` positions at least, by
    expire, admit and prune. Streams that are equal through a chunk are one member of its sets."""
    chunk = CHUNK_WINDOWS * p.w if chunk is None else chunk

    def found(own: int, times: list[int], values: np.ndarray, known: np.ndarray) -> Iterator[Found]:
        m = collapse(values, known, known.sum(0) > 1)  # a stream of one reading has no pair
        store = Store(p, size=m.size())
        for i, t in enumerate(times):
            for tkey, family in store.step(t, [v if k else None for v, k in zip(m.values[i].tolist(), m.known[i].tolist(), strict=True)]):
                if tkey[-1] // chunk != own or len(tkey) < least:
                    continue
                sets = [members(x) for x in family]
                of_set, streams = m.streams(np.repeat(np.arange(len(sets)), [len(x) for x in sets]), np.concatenate(sets).astype(np.int64))
                yield list(tkey), np.bincount(of_set, minlength=len(sets)), streams

    def run(key: tuple[pa.Scalar, ...], got: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grp, own = (x.as_py() for x in key)
        yield from batches(grp, found(own, *read(got)))

    return deal(chunked(columns, p, chunk), "grp", "chunk").groupBy("grp", "chunk").applyInArrow(run, PATTERN_SCHEMA)


def sweep(columns: DataFrame, runs: list[ClusterParams], only: Column | None = None, chunk: int | None = None) -> DataFrame:
    """Clusters and work of many parameter settings over the same columns, in one job:
    (i, n_keys, n_clusters, longest, seconds, and the work counters) of setting ``i``.

    The columns are computed once and dealt to one task a (group, chunk, setting); ``only``
    restricts columns to settings (a boolean over their own columns and ``i``). ``seconds`` is
    the time in the kernel. Counters of runs in several chunks count the overlap again; with
    ``chunk=ALL`` they are those of one uninterrupted run.
    """
    longest = max(p.w for p in runs)
    chunk = CHUNK_WINDOWS * longest if chunk is None else chunk
    dealt = chunked(columns, runs[[p.w for p in runs].index(longest)], chunk)
    dealt = dealt.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(len(runs) - 1))))
    dealt = dealt if only is None else dealt.where(only)

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        import time

        _, own, i = key
        store, keys, n, longest = Store(runs[i]), 0, 0, 0
        began = time.perf_counter()
        for t, values in _columns(rows):
            for tkey, family in store.step(t, values):
                if len(tkey) >= runs[i].nc and tkey[-1] // chunk == own:
                    good = sum(m.bit_count() >= runs[i].nr for m in family)
                    keys, n, longest = keys + (good > 0), n + good, max(longest, len(tkey) * (good > 0))
        return pd.DataFrame([(i, keys, n, longest, time.perf_counter() - began, *asdict(store.work).values())], columns=["i", "n_keys", "n_clusters", "longest", "seconds", *COUNTERS])

    fields = "i int, n_keys long, n_clusters long, longest long, seconds double, " + ", ".join(f"{c} long" for c in COUNTERS)
    made = deal(dealt, "grp", "chunk", "i").groupBy("grp", "chunk", "i").applyInPandas(run, fields)
    return made.groupBy("i").agg(*(F.sum(c).alias(c) for c in ("n_keys", "n_clusters")), F.max("longest").alias("longest"), F.sum("seconds").alias("seconds"), *((F.max if c == "peak" else F.sum)(c).alias(c) for c in COUNTERS))


def work(columns: DataFrame, p: ClusterParams) -> DataFrame:
    """Work counters of one uninterrupted run, one row a group."""

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        store = Store(p)
        for t, values in _columns(rows):
            store.step(t, values)
        return pd.DataFrame([(key[0], *asdict(store.work).values())], columns=["grp", *COUNTERS])

    return deal(columns, "grp").groupBy("grp").applyInPandas(run, "grp string, " + ", ".join(f"{n} long" for n in COUNTERS))


def stores(columns: DataFrame, p: ClusterParams, chunk: int | None = None) -> DataFrame:
    """(grp, window_end, tkey, streams): the store after every column, as maintained, from the
    first column on (the initialisation phase) and through the incremental phase."""
    chunk = CHUNK_WINDOWS * p.w if chunk is None else chunk

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        store, out = Store(p), []
        for t, values in _columns(rows):
            store.step(t, values)
            if t // chunk == key[1]:
                out += [(key[0], t, list(k), members(m)) for k, family in store.entries.items() for m in family]
        return pd.DataFrame(out, columns=["grp", "window_end", "tkey", "streams"])

    return deal(chunked(columns, p, chunk), "grp", "chunk").groupBy("grp", "chunk").applyInPandas(run, "grp string, window_end int, tkey array<int>, streams array<int>")


def as_masks(patterns: DataFrame) -> DataFrame:
    """Kernel patterns in the relational form of one word (62 streams at most)."""
    from ..functions import sets

    top = F.array_max("streams")
    fits = F.when(top < sets.WORD, F.lit(0).cast("long")).otherwise(F.raise_error(F.concat(F.lit("stream ordinal "), top, F.lit(" does not fit one word"))).cast("long"))
    mask = F.aggregate("streams", fits, lambda acc, i: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), i)))
    return patterns.withColumn("mask", mask).drop("streams")
