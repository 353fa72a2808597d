"""Size of one-dimensional spatial joins (pairs of overlapping segments), exact and from sketches.

Two segments whose four end-points differ overlap exactly if two of these lie inside the other
segment. So points of A in segments of B plus points of B in segments of A count each pair twice.
separate_endpoints() makes end-points differ without changing who overlaps.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.schemes import Scheme
from .mapped import interval_vector, point_vector
from .sketch import WIDE, average_groups, estimate_products, exact_join_size, exact_point_interval, frequencies, median_of_averages, prefix_over, sketch_intervals, sketch_points


def separate_endpoints(a: DataFrame, b: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(lo, hi) tables on a domain four times as wide: A from 4 lo to 4 hi + 3, B inside by one."""
    wide = lambda df, left, right: df.select((4 * F.col("lo") + left).cast("bigint").alias("lo"), (4 * F.col("hi") + right).cast("bigint").alias("hi"))
    return wide(a, 0, 3), wide(b, 1, 2)


def endpoints(df: DataFrame) -> DataFrame:
    return df.select(F.explode(F.array("lo", "hi")).alias("key"))


def exact_overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs less those in which one ends before the other begins, from running counts over the ends."""
    def ends_before(x: DataFrame, y: DataFrame) -> DataFrame:
        ended = frequencies(x, "hi").select("key", F.col("w").alias("ended"), F.lit(0).cast("bigint").alias("begun"))
        begun = frequencies(y, "lo").select("key", F.lit(0).cast("bigint").alias("ended"), F.col("w").alias("begun"))
        both = ended.union(begun).groupBy("key").agg(F.sum("ended").alias("ended"), F.sum("begun").alias("begun"))
        return prefix_over(both, "key", "ended", "before", inclusive=False).agg(F.coalesce(F.sum(F.col("before").cast(WIDE) * F.col("begun")), F.lit(0)).alias("n"))

    one = a.agg(F.count("*").cast(WIDE).alias("na")).crossJoin(F.broadcast(b.agg(F.count("*").cast(WIDE).alias("nb"))))
    both = one.crossJoin(F.broadcast(ends_before(a, b).withColumnRenamed("n", "x"))).crossJoin(F.broadcast(ends_before(b, a).withColumnRenamed("n", "y")))
    return both.select((F.col("na") * F.col("nb") - F.col("x") - F.col("y")).cast("bigint").alias("size"))


def half_products(a: DataFrame, b: DataFrame, scheme: Scheme, seeds: Sequence[dict], n: int, method: str = "direct") -> DataFrame:
    """(grp, copy, p): both halves' products added for each seed; p is twice the overlap. n: bits of the
    separated domain. method 'direct' sketches intervals by range sums, 'dyadic_map' moves both sides."""
    # a relation is read once: distinct segments with their number, from which both halves are made
    a, b = (df.groupBy("lo", "hi").agg(F.count("*").alias("n_rows")) for df in separate_endpoints(a, b))
    ends = lambda df: df.select(F.explode(F.array("lo", "hi")).alias("key"), "n_rows")
    if method == "direct":
        points = lambda df: sketch_points(ends(df), "key", scheme, seeds, "n_rows")
        spans = lambda df: sketch_intervals(df, "lo", "hi", scheme, seeds, weight="n_rows")
    else:
        points = lambda df: sketch_points(point_vector(ends(df), "key", n, "n_rows"), "key", scheme, seeds, "w")
        spans = lambda df: sketch_points(interval_vector(df, "lo", "hi", n, "n_rows"), "key", scheme, seeds, "w")
    both = estimate_products(points(a), spans(b)).union(estimate_products(spans(a), points(b)))
    return both.groupBy("grp", "copy").agg(F.sum("p").cast(WIDE).alias("p"))


def estimate_spatial(a: DataFrame, b: DataFrame, scheme: Scheme, seeds: Sequence[dict], n: int, s1: int, method: str = "direct") -> DataFrame:
    found = median_of_averages(average_groups(half_products(a, b, scheme, seeds, n, method), s1))
    return found.select((F.col("estimate") / F.lit(2.0)).alias("estimate"))


def exact_left_form(a: DataFrame, b: DataFrame) -> DataFrame:
    """One-sided form: left ends of B in A, plus left ends of A in B, less pairs with equal left ends."""
    x = exact_point_interval(b, "lo", a, "lo", "hi").withColumnRenamed("size", "x")
    y = exact_point_interval(a, "lo", b, "lo", "hi").withColumnRenamed("size", "y")
    z = exact_join_size(a, b, "lo", "lo").withColumnRenamed("size", "z")
    return x.crossJoin(F.broadcast(y)).crossJoin(F.broadcast(z)).select((F.col("x") + F.col("y") - F.col("z")).alias("size"))
