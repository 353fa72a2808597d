"""Further uses of the sketches: differences of vectors, bucketed counters, changes between windows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.schemes import Scheme, Toeplitz2
from ..functions.seeds import make_seeds, seeds_frame
from .sketch import WIDE, estimate_self_join, frequencies, sketch_intervals, subtract


def l1_difference(r: DataFrame, s: DataFrame, scheme: Scheme, seeds: Sequence[dict], value_bits: int, s1: int) -> DataFrame:
    """Estimate of the sum of |r_i - s_i| for vectors (key, w) with 0 <= w < 2^value_bits.

    A value w at key i is the interval of the first w points of block i. Where both vectors hold a
    point it cancels, so the second moment of the difference of the sketches is the L1 distance.
    """
    spans = lambda v: v.where("w > 0").select((F.col("key") * (1 << value_bits)).alias("lo"), (F.col("key") * (1 << value_bits) + F.col("w") - 1).alias("hi"))
    difference = subtract(sketch_intervals(spans(r), "lo", "hi", scheme, seeds), sketch_intervals(spans(s), "lo", "hi", scheme, seeds))
    return estimate_self_join(difference, s1)


def exact_l1(r: DataFrame, s: DataFrame) -> DataFrame:
    both = r.select("key", "w").union(s.select("key", (-F.col("w")).alias("w"))).groupBy("key").agg(F.sum("w").alias("w"))
    return both.agg(F.sum(F.abs("w")).cast("bigint").alias("size"))


def count_sketch(df: DataFrame, key: str, scheme: Scheme, rows: int, bucket_bits: int) -> DataFrame:
    """(copy, bucket, x): in each of `rows` rows, a key adds its sign to the bucket that a Toeplitz hash
    gives it, so that an update costs a counter for each row, not for each seed."""
    t = Toeplitz2(scheme.n, bucket_bits)
    signs = seeds_frame(df.sparkSession, make_seeds(scheme, rows, 1))
    hashes = seeds_frame(df.sparkSession, make_seeds(t, rows, 1, seed=31)).select("copy", F.col("q").alias("t_q"))
    known = signs.join(hashes, "copy")
    vector = scheme.with_terms(frequencies(df, key), "key").crossJoin(F.broadcast(known))
    bucket = F.expr(t.value_sql("key", "t_")).cast("bigint")
    return vector.groupBy("copy", bucket.alias("bucket")).agg(F.sum(F.col("w") * scheme.sign("key")).cast("bigint").alias("x"))


def count_sketch_join(r: DataFrame, s: DataFrame) -> DataFrame:
    """Median over rows of the sum of products of buckets."""
    p = r.join(s.withColumnRenamed("x", "y"), ["copy", "bucket"]).groupBy("copy").agg(F.sum((F.col("x").cast("decimal(19,0)") * F.col("y")).cast(WIDE)).cast("double").alias("p"))
    return p.agg(F.median("p").alias("estimate"))


def count_min(df: DataFrame, key: str, n: int, rows: int, bucket_bits: int) -> DataFrame:
    """(copy, bucket, x): count_sketch() without signs, the comparison of unsigned buckets; for weights that
    aren't negative, a bucket is never below the frequency of a key in it."""
    t = Toeplitz2(n, bucket_bits)
    hashes = seeds_frame(df.sparkSession, make_seeds(t, rows, 1, seed=31))
    vector = frequencies(df, key).crossJoin(F.broadcast(hashes))
    return vector.groupBy("copy", F.expr(t.value_sql("key", "")).cast("bigint").alias("bucket")).agg(F.sum("w").cast("bigint").alias("x"))


def count_min_join(r: DataFrame, s: DataFrame) -> DataFrame:
    """Least over rows of the sum of products of buckets: an upper bound of the size."""
    p = r.join(s.withColumnRenamed("x", "y"), ["copy", "bucket"]).groupBy("copy").agg(F.sum((F.col("x").cast("decimal(19,0)") * F.col("y")).cast(WIDE)).cast("double").alias("p"))
    return p.agg(F.min("p").alias("estimate"))


def window_changes(deltas: DataFrame, order: str) -> DataFrame:
    """Estimated second moment of what changed from pane to pane: the mean squared change of counters."""
    squared = (F.col("change").cast("decimal(19,0)") * F.col("change")).cast(WIDE)
    return deltas.groupBy(order).agg((F.sum(squared).cast("double") / F.count("*")).alias("change"))
