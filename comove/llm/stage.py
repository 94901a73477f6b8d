"""Reading tables, and the library's lineage cuts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.lineage import materialise, shared_folder

__all__ = ["materialise", "read", "row_key", "shared_folder"]


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def row_key(id_col: Column, text: Column) -> Column:
    """A 64-bit key of a row's id and text: stages that take rows away decide by it, so rows
    without an id, or with an id that other rows have too, are judged by their own text."""
    return F.xxhash64(F.coalesce(id_col.cast("string"), F.lit("\u0000null")), F.coalesce(text.cast("string"), F.lit("\u0000null")))
