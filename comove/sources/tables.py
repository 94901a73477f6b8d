"""Reading tables and writing clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def load(spark: SparkSession, sf_dir: str, name: str, kind: str = "parquet", schema: T.StructType | None = None) -> DataFrame:
    """A table of a folder as parquet, orc, csv (with header), json or text."""
    reader = spark.read.format(kind)
    if schema is not None:
        reader = reader.schema(schema)
    if kind == "csv":
        reader = reader.option("header", True)
    return reader.load(f"{sf_dir}/{name}.{kind}")


def stream_events(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """A folder of event files as a stream; timestamps with the session's time zone."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return raw.withColumn("ts", raw["ts"].cast("timestamp"))


def rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def write_clusters(clusters: DataFrame, path: str, by: tuple[str, ...] = ("grp",)) -> None:
    """Clusters as Parquet, one folder per value of ``by``, sorted by time key within."""
    clusters.sortWithinPartitions(*by, "times").write.mode("overwrite").partitionBy(*by).parquet(path)


def idempotent_sink(path: str):
    """For foreachBatch: a batch that is run again replaces its own folder."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write
