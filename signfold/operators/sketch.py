"""Signed-sum sketches of point and interval relations, and what is estimated from them.

A sketch in long form is (grp, copy, x), one row for each seed. Seeds are a broadcast table of a
checked size; the rows of a relation are first summed by key, so that work by seed is done once for
each distinct key, and partial sums keep every shuffle to a row for each seed and task.

Work is distinct keys times seeds, done by one of two engines with the same counters. 'sql' is a cross
join with the seeds inside generated code; a pair costs as much as a row does. 'arrays' hands keys and
sums to the kernels in blocks (functions.kernels); a key costs a transfer, a pair a few nanoseconds.
From MANY seeds on the second is taken, where the scheme has a kernel and there are no groups.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.dyadic import dyadic_cover, quaternary_cover
from ..functions.encode import valid_intervals, valid_points
from ..functions.kernels import Counters, has_prefix
from ..functions.rangesum import NotRangeSummable, block_sum, prefix_sum, prefix_sum_sql, range_sum
from ..functions.schemes import AndOrder, PairOr3, Scheme
from ..functions.seeds import MOST_SEEDS, seeds_frame

WIDE = "decimal(38,0)"
#: Seeds from which on keys go to the kernels.
MANY = 32


def frequencies(df: DataFrame, key: str, weight: str | None = None, by: Sequence[str] = ()) -> DataFrame:
    """(by..., key, w): the frequency vector, or sums of weights; weights may be negative."""
    total = F.count("*") if weight is None else F.sum(weight).cast("bigint")
    return df.groupBy(*by, F.col(key).cast("bigint").alias("key")).agg(total.alias("w"))


def accumulate(vector: DataFrame, seeds: Sequence[dict], value, by: Sequence[str] = ()) -> DataFrame:
    """Sum over rows of w times value, for each seed; value may name columns of rows and seeds."""
    known = seeds_frame(vector.sparkSession, seeds)
    return vector.crossJoin(F.broadcast(known)).groupBy(*by, "grp", "copy").agg(F.sum(F.col("w") * value).cast("bigint").alias("x"))


def accumulate_arrays(vector: DataFrame, scheme: Scheme, seeds: Sequence[dict], what: str = "sign", parts: int | None = None) -> DataFrame:
    """accumulate() by kernels, over vector (key, w): signs or prefix sums ('prefix').

    What a task has to do follows from its keys and the seeds, not from its bytes: a small table of keys
    is dealt over as many tasks as the session shuffles to, or over `parts`; 0 leaves it as it is.
    """
    spark = vector.sparkSession
    if len(seeds) > MOST_SEEDS:
        raise ValueError(f"{len(seeds)} seeds; at most {MOST_SEEDS} are broadcast")
    known = spark.sparkContext.broadcast(list(seeds))
    names = [(s["grp"], s["copy"]) for s in seeds]
    if parts is None:
        parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    vector = vector.select(F.col("key").cast("bigint").alias("key"), F.col("w").cast("bigint").alias("w"))

    def run(batches):
        import pyarrow as pa

        found = None
        for batch in batches:
            if batch.num_rows:
                found = found or Counters(scheme, known.value, what)
                found.add(*(batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1)))
        if found:
            grp, copy = zip(*names, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(grp, pa.int32()), pa.array(copy, pa.int32()), pa.array(found.counters())], ["grp", "copy", "x"])

    done = (vector.repartition(parts, "key") if parts else vector).mapInArrow(run, "grp int, copy int, x bigint")
    return done.groupBy("grp", "copy").agg(F.sum("x").cast("bigint").alias("x"))


def _engine(engine: str | None, seeds: Sequence[dict], by: Sequence[str]) -> str:
    if engine == "arrays" and by:
        raise ValueError("kernels sum over whole tables; groups need engine 'sql'")
    return engine or ("arrays" if len(seeds) >= MANY and not by else "sql")


def sketch_points(
    df: DataFrame, key: str, scheme: Scheme, seeds: Sequence[dict], weight: str | None = None, by: Sequence[str] = (), preaggregate: bool | str = True, engine: str | None = None, outside: str = "leave"
) -> DataFrame:
    """Nulls are left out, and so are keys outside the domain, or they fail the job (outside 'refuse').
    preaggregate 'auto' sums by key first unless the keys are nearly distinct, by an approximate count."""
    df = valid_points(df, key, scheme.n, outside)
    if preaggregate == "auto":
        row = df.agg(F.approx_count_distinct(key).alias("d"), F.count("*").alias("n")).first()
        preaggregate = row["d"] * 2 < row["n"]
    if preaggregate:
        vector = frequencies(df, key, weight, by)
    else:
        vector = df.select(*by, F.col(key).cast("bigint").alias("key"), (F.lit(1) if weight is None else F.col(weight)).cast("bigint").alias("w"))
    if _engine(engine, seeds, by) == "arrays":
        return accumulate_arrays(vector, scheme, seeds)
    return accumulate(scheme.with_terms(vector, "key"), seeds, scheme.sign("key"), by)


def signed_ends(df: DataFrame, lo: str, hi: str, weight: str | None = None, by: Sequence[str] = ()) -> DataFrame:
    """(by..., key, w): +1 where an interval has ended, -1 where it begins, summed. By linearity the sum of
    range sums is the sum of w G(key) over these few keys."""
    w = (F.lit(1) if weight is None else F.col(weight)).cast("bigint")
    ends = F.array(F.struct((F.col(hi) + 1).cast("bigint").alias("key"), w.alias("w")), F.struct(F.col(lo).cast("bigint").alias("key"), (-w).alias("w")))
    return df.select(*by, F.inline(ends)).groupBy(*by, "key").agg(F.sum("w").alias("w")).where("w <> 0")


def sketch_intervals(
    df: DataFrame, lo: str, hi: str, scheme: Scheme, seeds: Sequence[dict], method: str = "range_sum", weight: str | None = None, by: Sequence[str] = (), allow_enumeration: bool = False,
    engine: str | None = None, outside: str = "leave",
) -> DataFrame:
    """method: 'range_sum' (signed ends, then a prefix sum for each), 'prefix_sum' (two for each row),
    'cover_sum' (a row for each block of the cover), 'cover_fused' (blocks summed inside a row),
    'scan' (linear schemes, with early end), 'enumerate' (every point; the slow reference).
    """
    df = valid_intervals(df, lo, hi, scheme.n, outside)
    w = (F.lit(1) if weight is None else F.col(weight)).cast("bigint").alias("w")
    rows = df.select(*by, F.col(lo).cast("bigint").alias("lo"), F.col(hi).cast("bigint").alias("hi"), w)
    if method == "enumerate":
        if not scheme.summable and not allow_enumeration:
            raise NotRangeSummable(f"{scheme.name}: only by visiting every point; pass allow_enumeration=True")
        points = rows.select(*by, F.explode(F.sequence("lo", "hi")).alias("key"), "w")
        return sketch_points(points, "key", scheme, seeds, "w", by)
    if method == "range_sum" and isinstance(scheme, AndOrder) and has_prefix(scheme):
        return accumulate_arrays(signed_ends(rows, "lo", "hi", "w", by), scheme, seeds, "prefix")
    prefix_sum_sql(scheme, "lo")  # refuses schemes without sums
    if method == "range_sum":
        ends = signed_ends(rows, "lo", "hi", "w", by)
        if has_prefix(scheme) and _engine(engine, seeds, by) == "arrays":
            return accumulate_arrays(ends, scheme, seeds, "prefix")
        return accumulate(ends, seeds, prefix_sum(scheme, "key"), by)
    if method == "prefix_sum":
        return accumulate(rows, seeds, range_sum(scheme, "lo", "hi"), by)
    if method in ("cover_fused", "scan"):
        return accumulate(rows, seeds, range_sum(scheme, "lo", "hi", form="cover" if method == "cover_fused" else "scan"), by)
    if method == "cover_sum":
        cover = quaternary_cover if isinstance(scheme, PairOr3) else dyadic_cover
        blocks = rows.select(*by, F.inline(cover("lo", "hi", scheme.n)).alias("level", "block"), "w").groupBy(*by, "level", "block").agg(F.sum("w").alias("w"))
        return accumulate(blocks, seeds, block_sum(scheme, F.col("level"), F.col("block")), by)
    raise ValueError(method)


def merge(*sketches: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """The sketch of all pieces together: counters add."""
    return reduce(DataFrame.unionByName, sketches).groupBy(*by, "grp", "copy").agg(F.sum("x").cast("bigint").alias("x"))


def subtract(whole: DataFrame, part: DataFrame) -> DataFrame:
    """The sketch of the multiset difference."""
    return merge(whole, part.withColumn("x", -F.col("x")))


def to_arrays(sketch: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """One row with the counters as an array in the order of (grp, copy)."""
    ordered = F.array_sort(F.collect_list(F.struct("grp", "copy", "x")))  # as many as there are seeds
    return sketch.groupBy(*by).agg(F.transform(ordered, lambda s: s["x"]).alias("counters"))


def estimate_products(r: DataFrame, s: DataFrame) -> DataFrame:
    """(grp, copy, p): each seed's own estimate, exact in 38 digits."""
    other = s.select("grp", "copy", F.col("x").alias("y"))
    return r.join(other, ["grp", "copy"]).select("grp", "copy", (F.col("x").cast("decimal(19,0)") * F.col("y").cast("decimal(19,0)")).cast(WIDE).alias("p"))


def average_groups(products: DataFrame, s1: int) -> DataFrame:
    return products.groupBy("grp").agg((F.sum("p").cast(WIDE).cast("double") / F.lit(float(s1))).alias("average"))


def median_of_averages(averages: DataFrame) -> DataFrame:
    """Middle average, or the mean of the two middle ones."""
    v = F.array_sort(F.collect_list("average"))  # a value for each group of seeds
    row = averages.agg(v.alias("v"))
    n = F.size("v")
    low, high = F.get("v", F.floor((n - 1) / 2).cast("int")), F.get("v", F.floor(n / 2).cast("int"))
    return row.select(((low + high) / F.lit(2.0)).alias("estimate"))


def estimate(r: DataFrame, s: DataFrame, s1: int) -> DataFrame:
    return median_of_averages(average_groups(estimate_products(r, s), s1))


def estimate_self_join(r: DataFrame, s1: int) -> DataFrame:
    return estimate(r, r, s1)


def exact_join_size(r: DataFrame, s: DataFrame, r_key: str, s_key: str) -> DataFrame:
    """Without ever making the join: frequencies are multiplied."""
    a, b = frequencies(r, r_key), frequencies(s, s_key).withColumnRenamed("w", "v")
    return a.join(b, "key").agg(F.coalesce(F.sum(F.col("w").cast("decimal(19,0)") * F.col("v")), F.lit(0)).cast("bigint").alias("size"))


def exact_self_join(r: DataFrame, key: str) -> DataFrame:
    return frequencies(r, key).agg(F.sum(F.col("w") * F.col("w")).cast("bigint").alias("size"))


def exact_point_interval(points: DataFrame, key: str, intervals: DataFrame, lo: str, hi: str) -> DataFrame:
    """Pairs of a point in an interval, by running counts of signed ends: sort work, not pairs."""
    ends = signed_ends(intervals, lo, hi).select("key", (-F.col("w")).alias("open"), F.lit(0).cast("bigint").alias("w"))
    pts = frequencies(points, key).select("key", F.lit(0).cast("bigint").alias("open"), "w")
    both = ends.union(pts).groupBy("key").agg(F.sum("open").alias("open"), F.sum("w").alias("w"))
    running = prefix_over(both, "key", "open", "alive", inclusive=True)
    return running.agg(F.coalesce(F.sum(F.col("alive").cast(WIDE) * F.col("w")), F.lit(0)).cast("bigint").alias("size"))


def prefix_over(df: DataFrame, key: str, value: str, out: str, inclusive: bool, chunk_bits: int = 8) -> DataFrame:
    """Running sums over a whole table in the order of a unique key, in two levels: keys fall into ranges
    of 2^chunk_bits values, whose sums are run over first; no task holds more than the ranges' table."""
    part = F.call_function("shiftright", F.col(key), F.lit(chunk_bits))
    df = df.withColumn("_part", part)
    sums = df.groupBy("_part").agg(F.sum(value).alias("_sum")).withColumn("_top", F.call_function("shiftright", F.col("_part"), F.lit(10)))
    tops = sums.groupBy("_top").agg(F.sum("_sum").alias("_sum"))
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    # ranges of ranges: one row for each 2^(chunk_bits + 10) values of the domain
    tops = tops.select("_top", F.coalesce(F.sum("_sum").over(before(Window.orderBy("_top"))), F.lit(0)).alias("_base"))
    sums = sums.join(tops, "_top").select("_part", (F.col("_base") + F.coalesce(F.sum("_sum").over(before(Window.partitionBy("_top").orderBy("_part"))), F.lit(0))).alias("_start"))
    inner = Window.partitionBy("_part").orderBy(key).rowsBetween(Window.unboundedPreceding, Window.currentRow if inclusive else -1)
    return df.join(sums, "_part").withColumn(out, F.col("_start") + F.coalesce(F.sum(value).over(inner), F.lit(0))).drop("_part", "_start")


def estimate_selectivity(sketch: DataFrame, scheme: Scheme, seeds: Sequence[dict], lo: int, hi: int, s1: int) -> DataFrame:
    """Mean frequency inside [lo, hi]: the join with the bucket's indicator, by its length."""
    bucket = seeds_frame(sketch.sparkSession, seeds).withColumns({"lo": F.lit(lo).cast("bigint"), "hi": F.lit(hi).cast("bigint")})
    indicator = bucket.select("grp", "copy", range_sum(scheme, "lo", "hi").cast("bigint").alias("x"))
    return estimate(sketch, indicator, s1).select((F.col("estimate") / F.lit(float(hi - lo + 1))).alias("average_frequency"))


def sketch_histogram(sketch: DataFrame, scheme: Scheme, seeds: Sequence[dict], buckets: DataFrame, s1: int) -> DataFrame:
    """buckets (bucket, lo, hi) with the estimated rows in each; the prefix sum at an edge serves both
    buckets that meet there."""
    known = seeds_frame(sketch.sparkSession, seeds).drop("s2")
    counters = sketch.join(known, ["grp", "copy"])
    each = buckets.crossJoin(F.broadcast(counters)).select("bucket", "lo", "hi", "grp", (F.col("x").cast("decimal(19,0)") * range_sum(scheme, "lo", "hi").cast("decimal(19,0)")).cast(WIDE).alias("p"))
    means = each.groupBy("bucket", "lo", "hi", "grp").agg((F.sum("p").cast(WIDE).cast("double") / F.lit(float(s1))).alias("average"))
    v = F.array_sort(F.collect_list("average"))
    row = means.groupBy("bucket", "lo", "hi").agg(v.alias("v"))
    n = F.size("v")
    middle = (F.get("v", F.floor((n - 1) / 2).cast("int")) + F.get("v", F.floor(n / 2).cast("int"))) / F.lit(2.0)
    return row.select("bucket", "lo", "hi", middle.alias("estimate"))


def plan_copies(eps: float, delta: float, variance: float, mean: float) -> tuple[int, int]:
    """(s1, s2) for a relative error of eps with probability 1 - delta; natural logarithm, rounded up."""
    return max(1, math.ceil(8 * variance / (eps * eps * mean * mean))), max(1, math.ceil(2 * math.log(1 / delta)))


def relative_error(estimate_col, true_col):
    """|true - estimate| / true; null if the truth is 0."""
    return F.when(true_col == 0, None).otherwise(F.abs(true_col - estimate_col) / true_col)


def arrow_sketch_points(df: DataFrame, key: str, seeds: Sequence[dict], scheme: Scheme) -> DataFrame:
    """Partial sketches of rows as they are, by kernels: no row is shuffled, and one for each seed leaves a task."""
    rows = valid_points(df, key, scheme.n).select(F.col(key).alias("key"), F.lit(1).alias("w"))
    return accumulate_arrays(rows, scheme, seeds, parts=0)
