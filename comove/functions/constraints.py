"""The offset and its two constraints as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import ClusterParams


def offset(early: Column, late: Column, p: ClusterParams) -> Column:
    """late - early, or 0 where it does not rise above the noise floor."""
    raw = late - early
    return F.when(F.abs(raw) > p.gamma, raw).otherwise(F.lit(0).cast("long"))


def sign_class(raw: Column, off: Column, p: ClusterParams) -> Column:
    """Direction class; one class for all where direction does not count."""
    if "direction" not in p.constraints:
        return F.lit(0).cast("int")
    return F.signum(raw if p.direction_basis == "raw" else off).cast("int")
