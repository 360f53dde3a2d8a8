"""Functions of levels and thresholds, also under SQL names."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def level_of(count: Column, ks: Sequence[int]) -> Column:
    """How many of the thresholds ``count`` reaches."""
    out = F.lit(0)
    for k in ks:
        out = out + (count >= k).cast("int")
    return out.cast("int")


def core_of(level: Column, ks: Sequence[int]) -> Column:
    """The k of a level, 0 for level 0."""
    return F.get(F.array(F.lit(0), *[F.lit(k) for k in ks]), level).cast("int")


def tier(level: Column, top: int) -> Column:
    """Engagement from passive to active."""
    return F.when(level <= 0, "passive").when(level >= top, "core").when(level * 2 >= top, "active").otherwise("occasional")


def register(spark: SparkSession) -> None:
    """SQL function ``core_level(degree, ks)``."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION core_level(d BIGINT, ks ARRAY<INT>) RETURNS INT RETURN size(filter(ks, k -> k <= d))")
