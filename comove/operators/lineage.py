"""Lineage cuts: tables written to the shared folder that the session names."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; in plain local mode without it a temporary
    folder of this process; on any other master a folder of the warehouse."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if master.startswith("local") and not master.startswith("local-cluster"):
        if not _LOCAL:
            _LOCAL.append(tempfile.mkdtemp(prefix="comove-"))
            atexit.register(shutil.rmtree, _LOCAL[0], True)
        return f"file://{_LOCAL[0]}"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/stages"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once as compressed Parquet and return it reread, so that later plans
    neither compute it again nor depend on shuffle files of lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)
