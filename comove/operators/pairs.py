"""Pair offsets and maximal stream sets of position pairs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import ClusterParams
from ..functions import constraints, sets

TEXT = 1 << 22  # bytes of text a batch of results holds, about


def pair_offsets(cells: DataFrame, p: ClusterParams) -> DataFrame:
    """(grp, t1, t2, sid, raw, off, sgn) of every stream and two of its positions less than
    ``w`` apart, by a range frame over its own readings (one shuffle, no join)."""
    ahead = W.partitionBy("grp", "sid").orderBy("tpos").rangeBetween(1, p.w - 1)
    later = F.collect_list(F.struct(F.col("tpos").alias("t2"), F.col("v").alias("v2"))).over(ahead)
    flat = cells.select("grp", "sid", F.col("tpos").alias("t1"), F.col("v").alias("v1"), later.alias("later")).select("grp", "sid", "t1", "v1", F.inline("later"))
    raw = F.col("v2") - F.col("v1")
    off = constraints.offset(F.col("v1"), F.col("v2"), p)
    return flat.select("grp", "t1", "t2", "sid", raw.alias("raw"), off.alias("off"), constraints.sign_class(raw, off, p).alias("sgn"))


def intervals(offsets: DataFrame, p: ClusterParams) -> DataFrame:
    """(grp, t1, t2, streams): the same maximal sets as sorted lists, for any number of streams.

    Where an interval ends is a count over a frame that only grows, and a list is cut out of
    the sorted streams of its pair and direction, so nothing is combined again at every row.
    """
    own = W.partitionBy("grp", "t1", "t2", "sgn").orderBy("off")
    keys = ["grp", "t1", "t2", "sgn"]
    frame = own.rangeBetween(W.unboundedPreceding, p.delta if "difference" in p.constraints else W.unboundedFollowing)
    ends = offsets.select(*keys, "off", "sid", F.rank().over(own).alias("start"), F.count("*").over(frame).cast("int").alias("end"))
    ends = ends.withColumn("before", F.lag("end").over(own))
    opens = (F.col("before").isNull() | (F.col("end") > F.col("before"))) & (F.col("end") - F.col("start") + 1 >= p.least)
    packed = ends.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("off", "sid"))).alias("all"), F.collect_list(F.when(opens, F.struct("start", "end"))).alias("found"))
    cut = packed.select("grp", "t1", "t2", F.col("all.sid").alias("sids"), F.explode("found").alias("at"))
    return cut.select("grp", "t1", "t2", F.sort_array(F.slice("sids", F.col("at.start"), F.col("at.end") - F.col("at.start") + 1)).alias("streams"))


def _ranges(raw: np.ndarray, p: ClusterParams) -> Iterator[np.ndarray]:
    """The maximal sets of one pair of positions, as places in ``raw``, ascending."""
    off = np.where(np.abs(raw) > p.gamma, raw, 0)
    sign = np.sign(raw if p.direction_basis == "raw" else off) if "direction" in p.constraints else np.zeros_like(raw)
    for c in (-1, 0, 1):
        own = np.flatnonzero(sign == c)
        own = own[np.argsort(off[own], kind="stable")]
        if "difference" in p.constraints:
            end = np.searchsorted(off[own], off[own] + p.delta, "right")
        else:
            end = np.full(len(own), len(own))
        for a in np.flatnonzero((np.diff(end, prepend=0) > 0) & (end - np.arange(len(own)) >= p.least)).tolist():
            yield np.sort(own[a : end[a]])


def interval_texts(columns: DataFrame, p: ClusterParams) -> DataFrame:
    """(grp, t1, t2, streams): the sets of ``intervals`` as text, from columns. A task has the
    columns of one window and pairs its first one with the others, so that what is shuffled are
    readings, ``w`` times, and neither offsets nor sets."""
    from .copies import read
    from .incremental import deal

    def run(key: tuple[pa.Scalar, ...], got: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grp, start = (x.as_py() for x in key)
        times, values, known = read(got)
        if not times or times[0] != start:
            return  # no column there
        names, rows, n = np.array(list(map(str, range(values.shape[1]))), object), [], 0

        def batch() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([grp] * len(rows), pa.string()), pa.array([start] * len(rows), pa.int32()), *(pa.array(x, kind) for x, kind in zip(zip(*rows, strict=True), (pa.int32(), pa.string()), strict=True))], names=["grp", "t1", "t2", "streams"])

        for r in range(1, len(times)):
            own = np.flatnonzero(known[0] & known[r])
            for at in _ranges(values[r, own] - values[0, own], p):
                rows.append((times[r], ",".join(names[own[at]].tolist())))
                n += len(rows[-1][1])
                if n >= TEXT:
                    yield batch()
                    rows, n = [], 0
        if rows:
            yield batch()

    own = columns.select("grp", F.explode(F.sequence(F.col("tpos") - (p.w - 1), F.col("tpos"))).alias("start"), "tpos", "vals")
    return deal(own, "grp", "start").groupBy("grp", "start").applyInArrow(run, "grp string, t1 int, t2 int, streams string")


def pair_groups(offsets: DataFrame, p: ClusterParams, words: int | None = None) -> DataFrame:
    """(grp, t1, t2, mask): maximal stream sets of each pair, as masks of ``words`` words
    (by default as many as the offsets ask for).

    Streams of one direction class fit together if the spread of their offsets is at most
    delta, so the maximal sets are the maximal intervals of that length over the sorted
    offsets. An interval is maximal if it ends later than the one that starts before it.
    """
    words = sets.words_for(offsets) if words is None else words
    own = W.partitionBy("grp", "t1", "t2", "sgn").orderBy("off")
    if "difference" in p.constraints:
        frame = own.rangeBetween(0, p.delta)
        ends = offsets.select("grp", "t1", "t2", "sgn", "off", F.max("off").over(frame).alias("hi"), sets.union(F.col("sid"), words, frame).alias("mask"))
        before = F.lag("hi").over(own)
        made = ends.withColumn("before", before).where(F.col("before").isNull() | (F.col("hi") > F.col("before")))
    else:
        made = offsets.groupBy("grp", "t1", "t2", "sgn").agg(sets.union(F.col("sid"), words).alias("mask"))
    return made.where(sets.size(F.col("mask"), words > 1) >= p.least).select("grp", "t1", "t2", "mask")
