"""Re-check of clusters against the definition, and comparison of results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import ClusterParams


def check_clusters(clusters: DataFrame, cells: DataFrame, p: ClusterParams) -> DataFrame:
    """(grp, times, streams, n_pairs, n_missing, n_bad_direction, n_bad_difference): for
    each cluster the position pairs on which some two of its streams break a constraint.
    The largest spread and the number of signs decide for all 2 by 2 minors of a pair."""
    ids = clusters.select("grp", "times", "streams").distinct()
    grid = ids.select("grp", "times", "streams", F.explode(F.split("streams", ",")).alias("s")).select("grp", "times", "streams", F.col("s").cast("int").alias("sid"), F.explode(F.split("times", ",")).alias("t"))
    grid = grid.withColumn("tpos", F.col("t").cast("int")).drop("t").join(cells, ["grp", "sid", "tpos"], "left")
    a = grid.withColumnRenamed("tpos", "t1").withColumnRenamed("v", "v1")
    b = grid.withColumnRenamed("tpos", "t2").withColumnRenamed("v", "v2")
    both = a.join(b, ["grp", "times", "streams", "sid"]).where("t1 < t2")
    raw = F.col("v2") - F.col("v1")
    off = F.when(F.abs(raw) > p.gamma, raw).when(raw.isNotNull(), 0)
    basis = raw if p.direction_basis == "raw" else off
    per = both.groupBy("grp", "times", "streams", "t1", "t2").agg((F.max(off) - F.min(off)).alias("spread"), F.count_distinct(F.signum(basis)).alias("signs"), F.sum(F.when(raw.isNull(), 1).otherwise(0)).alias("gaps"))
    count = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    return per.groupBy("grp", "times", "streams").agg(F.count("*").alias("n_pairs"), F.sum("gaps").cast("long").alias("n_missing"), count(F.col("signs") > 1).alias("n_bad_direction"), count(F.col("spread") > p.delta).alias("n_bad_difference"))


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one of two results has, with the side and how often."""
    names = a.columns
    left = a.groupBy(*names).agg(F.count("*").alias("n_a"))
    right = b.select(*names).groupBy(*names).agg(F.count("*").alias("n_b"))
    both = left.alias("l").join(right.alias("r"), [F.col(f"l.{c}").eqNullSafe(F.col(f"r.{c}")) for c in names], "fullouter")
    picked = [F.coalesce(f"l.{c}", f"r.{c}").alias(c) for c in names]
    return both.select(*picked, F.coalesce("n_a", F.lit(0)).alias("n_a"), F.coalesce("n_b", F.lit(0)).alias("n_b")).where("n_a <> n_b")


def precision_recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Cells of found clusters against cells of planted ones (columns grp, times, streams)."""
    cells = lambda df: df.select("grp", F.explode(F.split("streams", ",")).alias("s"), "times").select("grp", "s", F.explode(F.split("times", ",")).alias("t")).distinct()
    a, b = cells(found).withColumn("f", F.lit(1)), cells(truth).withColumn("p", F.lit(1))
    both = a.join(b, ["grp", "s", "t"], "fullouter").agg(F.sum(F.when(F.col("f").isNotNull() & F.col("p").isNotNull(), 1).otherwise(0)).alias("hit"), F.count("f").alias("found"), F.count("p").alias("planted"))
    return both.select((F.col("hit") / F.col("found")).alias("precision"), (F.col("hit") / F.col("planted")).alias("recall"))
