"""Alignment of readings to a regular grid."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def align(readings: DataFrame, position: Column, unit: int = 1, how: str = "mean") -> DataFrame:
    """(grp, stream, tpos, v): one integer reading per stream and position.

    ``readings`` has grp, stream and value; ``unit`` scales values to fixed point before
    they are combined, so results do not depend on the order of summation. ``how`` is mean
    (floor of sum over count), sum or count.
    """
    scaled = F.floor(F.col("value") * unit + 0.5).cast("long")
    made = {"mean": F.expr("sum(x) div count(x)"), "sum": F.sum("x"), "count": F.count("x")}[how]
    return readings.where(F.col("value").isNotNull()).select("grp", "stream", position.cast("int").alias("tpos"), scaled.alias("x")).groupBy("grp", "stream", "tpos").agg(made.cast("long").alias("v"))


def stream_ids(cells: DataFrame) -> DataFrame:
    """``cells`` with sid, the rank of the stream in its group (0 first; null groups and null
    streams are a group and a stream like others, null first)."""
    ids = cells.select("grp", "stream").distinct()
    ids = ids.select(F.col("grp").alias("g"), F.col("stream").alias("s"), (F.row_number().over(W.partitionBy("grp").orderBy("stream")) - 1).alias("sid"))
    return cells.join(ids, cells["grp"].eqNullSafe(ids["g"]) & cells["stream"].eqNullSafe(ids["s"])).select("grp", "sid", "tpos", "v")


def cumulate(cells: DataFrame) -> DataFrame:
    """Running totals of each stream."""
    run = W.partitionBy("grp", "sid").orderBy("tpos").rowsBetween(W.unboundedPreceding, 0)
    return cells.withColumn("v", F.sum("v").over(run))


def rescale(cells: DataFrame, kind: str, unit: int = 1000) -> DataFrame:
    """Per stream: 'difference' to the reading before, 'cumulative', 'log' or 'zscore' in
    ``unit`` parts (rounded down)."""
    own = W.partitionBy("grp", "sid")
    if kind == "cumulative":
        return cumulate(cells)
    if kind == "difference":
        made = F.col("v") - F.lag("v").over(own.orderBy("tpos"))
    elif kind == "log":
        made = F.when(F.col("v") > 0, F.floor(F.log("v") * unit))
    elif kind == "zscore":
        made = F.floor((F.col("v") - F.avg("v").over(own)) / F.nullif(F.stddev_pop("v").over(own), F.lit(0.0)) * unit)
    else:
        raise ValueError(kind)
    return cells.withColumn("v", made.cast("long")).where(F.col("v").isNotNull())


def fill(cells: DataFrame, policy: str, constant: int = 0, max_gap: int | None = None) -> DataFrame:
    """Missing readings between a group's first and last position.

    'exclude' leaves them out; 'carry' repeats the stream's last reading (not further than
    ``max_gap`` positions); 'linear' goes straight between neighbours, rounded down; 'const'
    puts ``constant``. Positions before a stream's first reading stay missing except by
    'const'.
    """
    if policy == "exclude":
        return cells
    span = cells.groupBy("grp").agg(F.min("tpos").alias("a"), F.max("tpos").alias("z"))
    grid = cells.select("grp", "sid").distinct().join(span, "grp").select("grp", "sid", F.explode(F.sequence("a", "z")).alias("tpos"))
    all_cells = grid.join(cells, ["grp", "sid", "tpos"], "left")
    back = W.partitionBy("grp", "sid").orderBy("tpos").rowsBetween(W.unboundedPreceding, 0)
    fore = W.partitionBy("grp", "sid").orderBy("tpos").rowsBetween(0, W.unboundedFollowing)
    seen = F.when(F.col("v").isNotNull(), F.col("tpos"))
    if policy == "const":
        made = F.coalesce("v", F.lit(constant).cast("long"))
    elif policy == "carry":
        made = F.last("v", True).over(back)
        if max_gap is not None:
            made = F.when(F.col("tpos") - F.last(seen, True).over(back) <= max_gap, made)
    elif policy == "linear":
        v0, t0, v1, t1 = F.last("v", True).over(back), F.last(seen, True).over(back), F.first("v", True).over(fore), F.first(seen, True).over(fore)
        made = F.coalesce("v", v0 + F.floor((v1 - v0) * (F.col("tpos") - t0) / (t1 - t0)))
    else:
        raise ValueError(policy)
    return all_cells.withColumn("v", made.cast("long")).where(F.col("v").isNotNull())


def width(cells: DataFrame) -> int:
    """Streams of the largest group, counted from ordinal 0 (one aggregate)."""
    low, high = cells.agg(F.min("sid"), F.max("sid")).first()
    if low is not None and low < 0:
        raise ValueError(f"stream ordinals start at 0, got {low}")
    return 0 if high is None else high + 1


def to_columns(cells: DataFrame, streams: int | None = None) -> DataFrame:
    """(grp, tpos, vals): one row per position, readings by sid, null where missing.

    ``vals`` has ``streams`` entries, by default as many as the cells ask for; a stream
    beyond raises an error. Of cells that repeat a (grp, tpos, sid) the largest counts.
    """
    streams = width(cells) if streams is None else streams
    own = cells.repartition("grp", "tpos").groupBy("grp", "tpos", "sid").agg(F.max("v").alias("v"))  # one shuffle for both
    got = own.groupBy("grp", "tpos").agg(F.collect_list(F.struct("sid", "v")).alias("own"), F.max("sid").alias("top"))
    fits = F.when(F.col("top") < streams, F.lit(0)).otherwise(F.raise_error(F.concat(F.lit("stream ordinal "), F.col("top"), F.lit(f" in columns of {streams} streams"))).cast("int"))
    gaps = F.array_except(F.sequence(fits, F.lit(streams - 1)), F.transform("own", lambda x: x["sid"]))
    both = F.concat("own", F.transform(gaps, lambda i: F.struct(i.alias("sid"), F.lit(None).cast("long").alias("v"))))
    return got.select("grp", "tpos", F.transform(F.sort_array(both), lambda x: x["v"]).alias("vals"))


def unpivot(columns: DataFrame) -> DataFrame:
    """Cells of wide rows (grp, tpos, vals)."""
    return columns.select("grp", "tpos", F.posexplode("vals").alias("sid", "v")).where(F.col("v").isNotNull()).select("grp", "sid", "tpos", "v")


def pivot(cells: DataFrame, streams: int) -> DataFrame:
    """One column s0, s1, ... a stream."""
    made = cells.groupBy("grp", "tpos").pivot("sid", list(range(streams))).agg(F.first("v"))
    return made.select("grp", "tpos", *(F.col(str(i)).alias(f"s{i}") for i in range(streams)))


def as_of(readings: DataFrame) -> DataFrame:
    """Last value of each stream within each position: columns grp, stream, tpos, ts, value."""
    return readings.groupBy("grp", "stream", "tpos").agg(F.max_by("value", F.struct("ts", "value")).alias("value"))
