"""Values to domain codes 0 .. 2^n - 1. What can't be coded is counted, not sketched."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ORIGIN_DAY = "1995-01-01"
ORIGIN_SECOND = 1704067200  # 2024-01-01 UTC


def days(col: str | Column) -> Column:
    return F.datediff(F.col(col) if isinstance(col, str) else col, F.lit(ORIGIN_DAY).cast("date")).cast("bigint")


def seconds(col: str | Column) -> Column:
    c = F.col(col) if isinstance(col, str) else col
    return F.unix_seconds(c.cast("timestamp")) - F.lit(ORIGIN_SECOND)


def grid(col: str | Column, low: float, step: float) -> Column:
    c = F.col(col) if isinstance(col, str) else col
    return F.floor((c - F.lit(low)) / F.lit(step)).cast("bigint")


def _kept(df: DataFrame, present: Column, inside: Column, outside: str, what: str) -> DataFrame:
    if outside == "leave":
        return df.where(present & inside)
    if outside == "refuse":
        return df.where(present).where(F.when(inside, True).otherwise(F.raise_error(F.lit(f"{what} outside the domain"))))
    raise ValueError(outside)


def valid_points(df: DataFrame, key: str, n: int, outside: str = "leave") -> DataFrame:
    """Rows whose key isn't null. Keys outside the domain: 'leave' leaves them out (rejected_points() counts
    them), 'refuse' fails the job."""
    return _kept(df, F.col(key).isNotNull(), F.col(key).between(0, (1 << n) - 1), outside, f"a key {key}")


def valid_intervals(df: DataFrame, lo: str, hi: str, n: int, outside: str = "leave") -> DataFrame:
    """Rows with both ends; those that are crossed or reach outside the domain are treated as above."""
    a, b = F.col(lo), F.col(hi)
    return _kept(df, a.isNotNull() & b.isNotNull(), (a >= 0) & (a <= b) & (b < 1 << n), outside, f"an interval {lo}, {hi}")


def rejected_points(df: DataFrame, key: str, n: int) -> DataFrame:
    c = F.col(key)
    return df.agg(F.count("*").alias("rows"), F.count_if(c.isNull()).alias("nulls"), F.count_if(c < 0).alias("below"), F.count_if(c >= 1 << n).alias("above"))


def rejected_intervals(df: DataFrame, lo: str, hi: str, n: int) -> DataFrame:
    a, b = F.col(lo), F.col(hi)
    return df.agg(F.count("*").alias("rows"), F.count_if(a.isNull() | b.isNull()).alias("nulls"), F.count_if(a < 0).alias("below"), F.count_if(b >= 1 << n).alias("above"), F.count_if(a > b).alias("crossed"))
