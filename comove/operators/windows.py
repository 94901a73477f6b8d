"""Significance, window membership, stores and changes of patterns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import ClusterParams
from ..functions import sets
from .joins import join


def n_streams(patterns: DataFrame) -> Column:
    """Streams of a pattern, whose set is a mask or a list."""
    return F.size("streams") if "streams" in patterns.columns else sets.size(F.col("mask"), sets.is_wide(patterns))


def significant(patterns: DataFrame, p: ClusterParams) -> DataFrame:
    return patterns.where((F.col("k") >= p.nc) & (n_streams(patterns) >= p.nr))


def ends(cells: DataFrame, p: ClusterParams, step: int = 1) -> DataFrame:
    """(grp, window_end) of all full windows, every ``step`` positions."""
    span = cells.groupBy("grp").agg(F.min("tpos").alias("a"), F.max("tpos").alias("z")).where(F.col("z") - F.col("a") >= p.w - 1)
    return span.select("grp", F.explode(F.sequence(F.col("a") + p.w - 1, F.col("z"), F.lit(step))).alias("window_end"))


def assign(patterns: DataFrame, cells: DataFrame, p: ClusterParams) -> DataFrame:
    """Every pattern once for each full window that holds it, as window_end."""
    span = cells.groupBy("grp").agg(F.min("tpos").alias("a"), F.max("tpos").alias("z"))
    own = join(patterns, span, ["grp"])
    low, high = F.greatest("last", F.col("a") + p.w - 1), F.least(F.col("first") + p.w - 1, "z")
    return own.where(low <= high).withColumn("window_end", F.explode(F.sequence(low, high))).drop("a", "z")


def status(patterns: DataFrame, end: Column, p: ClusterParams) -> Column:
    """'significant', 'potential' or 'dead' at a window end of each pattern."""
    here = (F.col("last") <= end) & (F.col("first") > end - p.w) & (n_streams(patterns) >= p.nr)
    able = F.col("k") + F.col("first") + p.w - 1 - end >= p.nc
    return F.when(here & (F.col("k") >= p.nc), "significant").when(here & able, "potential").otherwise("dead")


def statuses(patterns: DataFrame, cells: DataFrame, p: ClusterParams) -> DataFrame:
    """Every pattern with its status at each column from its last position to the end of the
    last window that holds its first one (and one more, where it is dead)."""
    span = cells.groupBy("grp").agg(F.max("tpos").alias("z"))
    own = join(patterns, span, ["grp"])
    until = F.least(F.col("first") + p.w, F.col("z"))
    own = own.withColumn("window_end", F.explode(F.sequence(F.col("last"), F.greatest("last", until)))).drop("z")
    return own.withColumn("status", status(patterns, F.col("window_end"), p))


def store(patterns: DataFrame, cells: DataFrame, p: ClusterParams) -> DataFrame:
    """The pattern store after each window end: patterns that lie in the window and are
    significant or may still become so."""
    span = cells.groupBy("grp").agg(F.min("tpos").alias("a"), F.max("tpos").alias("z"))
    high = F.least(F.col("first") + p.w - 1, F.col("z"), F.col("k") + F.col("first") + p.w - 1 - p.nc)
    own = join(patterns.where(n_streams(patterns) >= p.nr), span, ["grp"]).where(F.col("last") <= high)
    return own.withColumn("window_end", F.explode(F.sequence("last", high))).drop("a", "z")


def growth_graph(stored: DataFrame) -> DataFrame:
    """(…, late, early, n_patterns): edges between the first two positions of stored keys."""
    by = [c for c in ("grp", "window_end") if c in stored.columns]
    keys = stored.select(*by, "tkey", "first", "second").distinct()
    return keys.groupBy(*by, F.col("second").alias("late"), F.col("first").alias("early")).agg(F.count("*").alias("n_patterns"))


def changes(assigned: DataFrame) -> DataFrame:
    """Patterns that enter (+) or leave (-) from one window end to the next."""
    own = assigned.groupBy("grp", "tkey", "mask").agg(F.min("window_end").alias("a"), F.max("window_end").alias("z"))
    last = assigned.groupBy("grp").agg(F.max("window_end").alias("final"))
    plus = own.select("grp", F.col("a").alias("window_end"), "tkey", "mask", F.lit("+").alias("change"))
    minus = join(own, last, ["grp"]).where("z < final").select("grp", (F.col("z") + 1).alias("window_end"), "tkey", "mask", F.lit("-").alias("change"))
    return plus.unionByName(minus)


def clusters(patterns: DataFrame, *more: str) -> DataFrame:
    """Portable form: times and streams as comma-joined text with their counts."""
    streams = F.array_join("streams", ",") if "streams" in patterns.columns else sets.members_text(F.col("mask"), sets.is_wide(patterns))
    return patterns.select("grp", *more, F.array_join("tkey", ",").alias("times"), streams.alias("streams"), F.size("tkey").cast("long").alias("n_times"), n_streams(patterns).cast("long").alias("n_streams"))


def report(patterns: DataFrame, mode: str = "all") -> DataFrame:
    """'all' patterns; 'closed': none with the same streams over more positions;
    'maximal': none within another's streams and positions.

    A pattern is only compared with those that hold its first two positions: each is posted
    under every pair of its positions and looked up under its first pair."""
    if mode == "all":
        return patterns
    wide = sets.is_wide(patterns)
    pairs = F.flatten(F.transform("tkey", lambda x: F.transform(F.filter("tkey", lambda y: y > x), lambda y: F.struct(x.alias("p1"), y.alias("p2")))))
    a, b = patterns.alias("a"), patterns.select(F.col("grp").alias("g"), F.col("tkey").alias("tk"), F.col("mask").alias("mk"), F.col("last").alias("l"), F.col("k").alias("kk"), F.inline(pairs)).alias("b")
    inside = F.col("grp").eqNullSafe(F.col("g")) & (F.col("first") == F.col("p1")) & (F.col("second") == F.col("p2")) & (F.col("kk") >= F.col("k")) & (F.col("l") >= F.col("last")) & (F.size(F.array_except("tkey", "tk")) == 0)
    if mode == "closed":
        cond = inside & (F.col("mask") == F.col("mk")) & (F.col("kk") > F.col("k"))
    elif mode == "maximal":
        cond = inside & sets.within(F.col("mask"), F.col("mk"), wide) & ((F.col("kk") > F.col("k")) | (F.col("mask") != F.col("mk")))
    else:
        raise ValueError(mode)
    return a.join(b, cond, "left_anti")


def top_clusters(patterns: DataFrame, k: int) -> DataFrame:
    """The ``k`` largest by streams times positions in each group (ties by key and mask)."""
    from pyspark.sql import Window as W

    area = (F.col("k") * n_streams(patterns)).cast("long")
    rank = F.row_number().over(W.partitionBy("grp").orderBy(F.col("area").desc(), F.array_join("tkey", ","), "mask"))
    return patterns.withColumn("area", area).withColumn("place", rank).where(F.col("place") <= k)
