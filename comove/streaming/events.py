"""Streams of events: windows, joins and the reading of state.

Every function takes a streaming frame and returns one; ``run`` drives it to the end of what
is there. Rows later than the watermark are dropped, repeats of an event_id within it too.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.lineage import shared_folder
from ..sources.tables import idempotent_sink, stream_events
from .mine import write_closing

LATE = "1 hour"


def replayed(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, str]:
    """The events table as a stream from a folder of the shared storage, and that folder."""
    base = f"{shared_folder(spark)}/{spark.sparkContext.applicationId}/events-{uuid.uuid4().hex}"
    spark.read.parquet(f"{sf_dir}/events.parquet").write.parquet(f"{base}/in")
    return stream_events(spark, f"{base}/in", 1000), base


def close(spark: SparkSession, sf_dir: str, base: str) -> DataFrame:
    """The same stream once two closing rows have come after all events, one a batch."""
    write_closing(spark.read.parquet(f"{sf_dir}/events.parquet"), f"{base}/in")
    return stream_events(spark, f"{base}/in", 1)


def once(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])


def counts(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """Events by kind and tumbling or sliding window."""
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    return once(events).groupBy(window.alias("window"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), "event_type", "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    """Runs of a user's events with less than ``gap`` between neighbours."""
    return once(events).groupBy(F.session_window("ts", gap).alias("window"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("window.start").alias("start"), "n")


def with_static(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Events with their user's market segment, from a static table."""
    return once(events).join(customers, events["user_id"] == customers["c_custkey"]).select("event_id", "user_id", "c_mktsegment")


def followed(events: DataFrame, first: str, second: str, within: str) -> DataFrame:
    """Pairs of a user's events of two kinds, the second at most ``within`` after the first:
    a join of two streams whose state the watermarks bound."""
    own = events.where(F.col("event_type") != "closing")
    a = own.where(F.col("event_type") == first).select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts")).withWatermark("first_ts", LATE)
    b = own.where(F.col("event_type") == second).select(F.col("user_id").alias("u"), F.col("event_id").alias("second_id"), F.col("ts").alias("second_ts")).withWatermark("second_ts", LATE)
    near = (F.col("user_id") == F.col("u")) & (F.col("second_ts") >= F.col("first_ts")) & (F.col("second_ts") <= F.col("first_ts") + F.expr(f"interval {within}"))
    return a.join(b, near).select("user_id", "first_id", "second_id")


def run(made: DataFrame, base: str, mode: str, key: list[str] | None = None) -> DataFrame:
    """Run to the end of the input and read the result. In update mode a key's row of the
    latest batch replaces its earlier ones (batches are folders, so a rerun replaces its own)."""
    query = made.writeStream.outputMode(mode).foreachBatch(idempotent_sink(f"{base}/out")).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    spark = made.sparkSession
    fields = T.StructType([*made.schema.fields, T.StructField("batch", T.LongType())])
    out = spark.read.schema(fields).option("basePath", f"{base}/out").parquet(f"{base}/out")
    if mode == "update":
        rest = [c for c in made.columns if c not in key]
        out = out.groupBy(*key).agg(*(F.max_by(c, "batch").alias(c) for c in rest))
    return out.select(*made.columns)


def state(spark: SparkSession, base: str, operator: int = 0) -> DataFrame:
    """Keys and values that a stopped query keeps for its next run."""
    return spark.read.format("statestore").option("operatorId", operator).load(f"{base}/state")
