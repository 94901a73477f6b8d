"""The pattern table on disk, in the order of its two-level index.

Rows are dealt by ranges of (group, first position, first pair) and sorted so within each
file, so a lookup by first position or by first pair is a filter that the footers of all
but the files that hold it, and of all but some of their row groups, answer.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

INDEX = ("grp", "first", "second")


def write(patterns: DataFrame, path: str) -> None:
    """Patterns (grp, tkey, first, second, last, k, mask or streams), replacing the table.
    An empty table keeps its columns; null groups come first."""
    patterns.repartitionByRange(*INDEX).sortWithinPartitions(*INDEX, "k", "tkey").write.mode("overwrite").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def by_first(spark: SparkSession, path: str, grp: str | None, first: int) -> DataFrame:
    """Patterns of a group that start at a position."""
    return read(spark, path).where(F.col("grp").eqNullSafe(F.lit(grp)) & (F.col("first") == first))


def by_first_pair(spark: SparkSession, path: str, grp: str | None, first: int, second: int) -> DataFrame:
    """Patterns of a group whose first two positions are given."""
    return by_first(spark, path, grp, first).where(F.col("second") == second)
