"""Level-wise growth of patterns over all positions at once.

A pattern (t_j, M, t_i) holds for the intersection of what holds for (M, t_i), (t_j, M) and
the pair (t_j, t_i). Each level is one equi-join on the common middle M and one on the
outer pair; a pattern without a partner leaves no row, which is the anti-monotone stop, and
the skip budget is a plain predicate on both joins. Levels are written out, so the lineage
stays short and a lost executor costs one level at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import ClusterParams
from ..functions import sets
from .joins import join
from .lineage import materialise


#: Streams up to which levels are joins of sets; families of more streams have thousands of sets.
RELATIONAL = 496


def skip_count() -> F.Column:
    return F.col("last") - F.col("first") + 1 - F.col("k")


def maximal_only(patterns: DataFrame, p: ClusterParams) -> DataFrame:
    """Distinct sets of each time key, without those that another contains."""
    if p.keep_dominated:
        return patterns.distinct()
    family = patterns.groupBy("grp", "tkey").agg(F.collect_set("mask").alias("family"))
    return family.select("grp", "tkey", F.explode(sets.drop_dominated(F.col("family"), sets.is_wide(patterns))).alias("mask"))


def _shape(patterns: DataFrame) -> DataFrame:
    return patterns.select("grp", "tkey", F.col("tkey")[0].alias("first"), F.col("tkey")[1].alias("second"), F.element_at("tkey", -1).alias("last"), F.size("tkey").alias("k"), "mask")


def seed(groups: DataFrame, p: ClusterParams) -> DataFrame:
    pairs = groups.where(F.col("t2") - F.col("t1") - 1 <= p.budget).select("grp", F.array("t1", "t2").alias("tkey"), "mask")
    return _shape(pairs)


def next_level(level: DataFrame, groups: DataFrame, k: int, p: ClusterParams) -> DataFrame:
    """Patterns of ``k + 1`` positions from those of ``k``."""
    wide = sets.is_wide(level)
    tail = level.select(F.col("grp"), F.slice("tkey", 2, k - 1).alias("middle"), F.col("tkey").alias("prefix"), F.col("first"), F.col("mask").alias("m1"))
    head = level.select(F.col("grp"), F.slice("tkey", 1, k - 1).alias("middle"), F.col("last"), F.col("mask").alias("m2"))
    both = join(tail, head, ["grp", "middle"]).where((F.col("last") - F.col("first") <= p.w - 1) & (F.col("last") - F.col("first") - k <= p.budget))
    both = both.withColumn("m", sets.both(F.col("m1"), F.col("m2"), wide)).where(sets.size(F.col("m"), wide) >= p.least)
    outer = groups.select("grp", F.col("t1").alias("first"), F.col("t2").alias("last"), F.col("mask").alias("m3"))
    grown = join(both, outer, ["grp", "first", "last"]).withColumn("mask", sets.both(F.col("m"), F.col("m3"), wide)).where(sets.size(F.col("mask"), wide) >= p.least)
    grown = grown.select("grp", F.array_append("prefix", F.col("last")).alias("tkey"), "mask")
    return _shape(maximal_only(grown, p))


def grow_levels(groups: DataFrame, p: ClusterParams, max_level: int | None = None) -> DataFrame:
    """All patterns (grp, tkey, first, second, last, k, mask) within the skip budget.

    Null groups are a group like others. A level is written once and its rows are counted
    from the file footers; ``p.max_entries`` bounds the patterns of one level per group and
    window length of positions, as it does in the kernel, and raises instead of cutting."""
    groups = materialise(groups, "pair-groups")
    level = materialise(seed(groups, p), "level-2")
    levels, k = [level], 2
    while k < min(p.w, max_level or p.w):
        level = materialise(next_level(level, groups, k, p), f"level-{k + 1}")
        n = level.count()
        if not n:
            break
        if n > p.max_entries:  # only then is it worth asking per window
            most = level.groupBy("grp", F.floor(F.col("last") / p.w)).count().agg(F.max("count")).first()[0]
            if most > p.max_entries:
                raise RuntimeError(f"level {k + 1} has over {p.max_entries} patterns in a window; lower delta or raise nr, nc or max_entries")
        levels.append(level)
        k += 1
    out = levels[0]
    for more in levels[1:]:
        out = out.unionByName(more)
    return out


def mine(cells: DataFrame, p: ClusterParams) -> DataFrame:
    """All patterns of ``cells`` by the relational engine. Beyond the streams that its sets
    hold, by the incremental one: the same patterns, sets as lists (column streams)."""
    from . import incremental, matrix, pairs

    streams = matrix.width(cells)
    if streams > RELATIONAL:
        return incremental.replay(matrix.to_columns(cells, streams), p)
    return grow_levels(pairs.pair_groups(pairs.pair_offsets(cells, p), p, sets.words_for(cells)), p)


def significant(cells: DataFrame, p: ClusterParams) -> DataFrame:
    """The significant patterns of ``cells``. Beyond the streams that levels are joined for, by
    classes of equal directions, which does without the patterns of fewer than ``nc`` positions."""
    from . import classes, matrix, windows

    cells = materialise(cells, "cells")  # read for the width and for the columns
    streams = matrix.width(cells)
    if streams > RELATIONAL and not p.keep_dominated:
        return classes.significant(matrix.to_columns(cells, streams), p)
    return windows.significant(mine(cells, p), p)
