"""The competing method: both relations move to the domain of dyadic intervals.

An interval becomes the blocks of its cover, a point all blocks that hold it; a point lies in an
interval exactly if one block is in both, and then in one only. So the equi-join in the mapped domain
has the size of the original join, and is also an exact range join.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dyadic import ancestors, dyadic_cover, heap_id
from ..functions.encode import valid_intervals, valid_points
from ..functions.schemes import Scheme
from .sketch import exact_join_size, frequencies, sketch_points


def map_points(df: DataFrame, key: str, n: int, carry: Sequence[str] = ()) -> DataFrame:
    """n + 1 rows for each row: (carry..., id)."""
    rows = valid_points(df, key, n).select(*carry, F.inline(ancestors(F.col(key).cast("bigint"), n)))
    return rows.select(*carry, heap_id(F.col("level"), F.col("q"), n).alias("id"))


def map_intervals(df: DataFrame, lo: str, hi: str, n: int, carry: Sequence[str] = ()) -> DataFrame:
    """A row for each block of the cover: (carry..., id)."""
    rows = valid_intervals(df, lo, hi, n).select(*carry, F.inline(dyadic_cover(F.col(lo).cast("bigint"), F.col(hi).cast("bigint"), n)))
    return rows.select(*carry, heap_id(F.col("level"), F.col("q"), n).alias("id"))


def point_vector(df: DataFrame, key: str, n: int, weight: str | None = None) -> DataFrame:
    """Frequencies of mapped points; points are summed before they multiply."""
    f = frequencies(valid_points(df, key, n), key, weight)
    return map_points(f, "key", n, ["w"]).groupBy(F.col("id").alias("key")).agg(F.sum("w").alias("w"))


def interval_vector(df: DataFrame, lo: str, hi: str, n: int, weight: str | None = None) -> DataFrame:
    total = F.count("*") if weight is None else F.sum(weight).cast("bigint")
    f = valid_intervals(df, lo, hi, n).groupBy(F.col(lo).alias("lo"), F.col(hi).alias("hi")).agg(total.alias("w"))
    return map_intervals(f, "lo", "hi", n, ["w"]).groupBy(F.col("id").alias("key")).agg(F.sum("w").alias("w"))


def exact_mapped_join(points: DataFrame, key: str, intervals: DataFrame, lo: str, hi: str, n: int) -> DataFrame:
    a, b = point_vector(points, key, n), interval_vector(intervals, lo, hi, n).withColumnRenamed("w", "v")
    return a.join(b, "key").agg(F.coalesce(F.sum(F.col("w").cast("decimal(19,0)") * F.col("v")), F.lit(0)).cast("bigint").alias("size"))


def sketch_mapped_points(df: DataFrame, key: str, n: int, scheme: Scheme, seeds: Sequence[dict]) -> DataFrame:
    """scheme covers n + 1 bits."""
    return sketch_points(point_vector(df, key, n), "key", scheme, seeds, "w")


def sketch_mapped_intervals(df: DataFrame, lo: str, hi: str, n: int, scheme: Scheme, seeds: Sequence[dict]) -> DataFrame:
    return sketch_points(interval_vector(df, lo, hi, n), "key", scheme, seeds, "w")


def mapped_size(points: DataFrame, intervals: DataFrame, n: int) -> DataFrame:
    return exact_join_size(map_points(points, "key", n), map_intervals(intervals, "lo", "hi", n), "id", "id")
