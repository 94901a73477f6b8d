"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import ClusterParams
from . import windows
from .joins import join


def timed(make: Callable[[], DataFrame], repeats: int = 1, warm_up: bool = True) -> float:
    """Least seconds to compute a result in full (discarded), after a warm-up run."""
    if warm_up:
        make().write.format("noop").mode("overwrite").save()
    best = float("inf")
    for _ in range(repeats):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        best = min(best, time.perf_counter() - t)
    return best


def speedup(timings: DataFrame) -> DataFrame:
    """(workload, value, preset, seconds) to the ratio of each preset's time to full pruning's."""
    full = timings.where("preset = 'all'").select("workload", "value", F.col("seconds").alias("base"))
    return timings.join(full, ["workload", "value"]).select("workload", "value", "preset", (F.col("seconds") / F.col("base")).alias("speedup"))


def pattern_counts(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy("grp", "window_end").agg(F.count("*").alias("n_patterns"), F.count_distinct("tkey").alias("n_keys"))


def store_size(patterns: DataFrame, cells: DataFrame, p: ClusterParams) -> DataFrame:
    """Entries, sets, nodes and edges of the store after every column."""
    own = windows.store(patterns, cells, p)
    sums = own.groupBy("grp", "window_end").agg(F.count_distinct("tkey").alias("n_entries"), F.count("*").alias("n_sets"))
    edges = windows.growth_graph(own).groupBy("grp", "window_end").agg(F.count("*").alias("n_edges"))
    nodes = cells.select("grp", "tpos").distinct().withColumn("window_end", F.explode(F.sequence("tpos", F.col("tpos") + p.w - 1)))
    nodes = nodes.groupBy("grp", "window_end").agg(F.count("*").alias("n_nodes"))
    return join(join(sums, edges, ["grp", "window_end"]), nodes, ["grp", "window_end"])


def shape(patterns: DataFrame) -> DataFrame:
    """Clusters by number of streams and of positions, with subtotals (null)."""
    own = patterns.select(windows.n_streams(patterns).cast("long").alias("n_streams"), F.col("k").cast("long").alias("n_times"))
    area = F.max(F.col("n_streams") * F.col("n_times")).alias("largest_area")
    return own.cube("n_streams", "n_times").agg(F.count("*").alias("n_clusters"), area)


def efficiency(kept: str, generated: str) -> Column:
    """1 - kept / generated, not a number where nothing was generated."""
    return F.when(F.col(generated) == 0, float("nan")).otherwise(1 - F.col(kept) / F.nullif(F.col(generated), F.lit(0)))


def pruning_report(pruned: DataFrame, full: DataFrame) -> DataFrame:
    """Per level, the patterns kept with pruning, those without it, and the efficiency
    1 - kept / full."""
    a = pruned.groupBy("k").agg(F.count("*").alias("kept"))
    b = full.groupBy("k").agg(F.count("*").alias("generated"))
    both = b.join(a, "k", "left").withColumn("kept", F.coalesce("kept", F.lit(0)).cast("long"))
    return both.select(F.col("k").cast("long").alias("level"), "generated", "kept", efficiency("kept", "generated").alias("efficiency"))


def slope(timings: DataFrame) -> DataFrame:
    """Exponent of seconds in the swept value, by workload and preset."""
    return timings.groupBy("workload", "preset").agg(F.regr_slope(F.log("seconds"), F.log("value")).alias("slope"))


def trends(sweep: DataFrame, measure: str) -> DataFrame:
    """Whether ``measure`` rises or falls (weakly) along each sweep (workload, value)."""
    before = F.lag(measure).over(W.partitionBy("workload").orderBy("value"))
    step = sweep.withColumn("step", F.col(measure) - before)
    return step.groupBy("workload").agg(F.coalesce(F.min("step") >= 0, F.lit(True)).alias("rises"), F.coalesce(F.max("step") <= 0, F.lit(True)).alias("falls"))


def spark_cost(spark, make: Callable[[], DataFrame]) -> dict[str, float]:
    """Seconds, and shuffle and spill bytes by the status store, of one run."""
    seen = {s.stageId() for s in _stages(spark)}
    t = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    seconds = time.perf_counter() - t
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    fresh = [s for s in _stages(spark) if s.stageId() not in seen]
    return {"seconds": seconds, "shuffle_bytes": float(sum(s.shuffleWriteBytes() for s in fresh)), "spill_bytes": float(sum(s.diskBytesSpilled() for s in fresh)), "stages": float(len(fresh))}


def _stages(spark) -> list:
    gateway = spark.sparkContext._gateway
    none = gateway.jvm.java.util.ArrayList
    found = spark.sparkContext._jsc.sc().statusStore().stageList(none(), False, False, gateway.new_array(gateway.jvm.double, 0), none())
    return [found.apply(i) for i in range(found.size())]
