"""Relational operators around the sketches: range and as-of joins, rollups, windows, set operations."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .mapped import map_intervals, map_points


#: Intervals that a nested loop broadcasts at most; bins that an interval is copied to at most.
LOOP_ROWS, MOST_BINS = 100_000, 64


def contains(lo: str, hi: str, x: str) -> Column:
    return F.col(x).between(F.col(lo), F.col(hi))


def overlaps(lo: str, hi: str, lo2: str, hi2: str) -> Column:
    return (F.col(lo) <= F.col(hi2)) & (F.col(lo2) <= F.col(hi))


def join(a: DataFrame, b: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """strategy: None leaves it to Catalyst; 'merge', 'shuffle_hash', or 'broadcast' for a side that is small by itself."""
    return a.join(b.hint(strategy) if strategy else b, on, how)


def interval_join(points: DataFrame, intervals: DataFrame, key: str, lo: str, hi: str, strategy: str = "dyadic", n: int = 30, width: int = 32, salt: int = 16) -> DataFrame:
    """All pairs of a point row and an interval row that holds it; column names must differ.

    'dyadic': equi-join of ancestors with covers, exact without a further test; blocks of high levels
    are met by every point, so ids are salted by the point's low bits on those levels. Only distinct
    keys are multiplied by their ancestors; the points' other columns meet the pairs afterwards.
    'bins': equi-join on fixed bins of `width`, then the test; an interval goes to each bin it meets, if
    these are MOST_BINS at most, and longer ones take the dyadic way.
    'loop': a nested loop over a broadcast side of LOOP_ROWS intervals at most; more take the dyadic way.
    """
    if strategy == "loop":
        if intervals.limit(LOOP_ROWS + 1).count() > LOOP_ROWS:
            return interval_join(points, intervals, key, lo, hi, "dyadic", n, width, salt)
        return points.join(F.broadcast(intervals), contains(lo, hi, key))
    if strategy == "bins":
        bin_of = lambda c: F.floor(F.col(c) / F.lit(width)).cast("bigint")
        short = bin_of(hi) - bin_of(lo) < MOST_BINS
        left = points.withColumn("_bin", bin_of(key))
        right = intervals.where(short).withColumn("_bin", F.explode(F.sequence(bin_of(lo), bin_of(hi))))
        near = left.join(right, "_bin").where(contains(lo, hi, key)).drop("_bin")
        return near.union(interval_join(points, intervals.where(~short), key, lo, hi, "dyadic", n, width, salt))
    if strategy == "dyadic":
        high = F.col("id") < 1 << 10
        keys = points.select(F.col(key).alias("_key")).distinct()
        left = map_points(keys, "_key", n, ["_key"]).withColumn("_salt", F.when(high, F.pmod(F.xxhash64("_key"), F.lit(salt)).cast("int")).otherwise(0))
        salts = F.when(high, F.sequence(F.lit(0), F.lit(salt - 1))).otherwise(F.array(F.lit(0)))
        right = map_intervals(intervals, lo, hi, n, intervals.columns).withColumn("_salt", F.explode(salts))
        pairs = left.join(right, ["id", "_salt"]).drop("id", "_salt")
        return points.join(pairs, F.col(key) == F.col("_key")).select(*points.columns, *intervals.columns)
    raise ValueError(strategy)


def semi_join(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_semi")


def anti_join(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_anti")


def asof_join(left: DataFrame, right: DataFrame, ts: str, by: Sequence[str], values: Sequence[str], slices: int | None = None) -> DataFrame:
    """left with, for each row, the values of the latest right row of the same key at or before its time.

    Both sides are one stream in time order; the last right row seen is carried on. With slices, a
    key's time is cut at that many seconds, so that a hot key is spread; each slice starts from the last
    right row of the slices before it.
    """
    struct = F.struct(F.col(ts), *[F.col(v) for v in values])
    own = left.select(*left.columns, F.lit(None).cast(right.select(struct.alias("s")).schema["s"].dataType).alias("_right"), F.lit(1).alias("_side"))
    other = right.select(*[F.col(c) if c in (*by, ts) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], struct.alias("_right"), F.lit(0).alias("_side"))
    both = own.unionByName(other)
    if slices is None:
        w = Window.partitionBy(*by).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
        both = both.withColumn("_last", F.last("_right", ignorenulls=True).over(w))
    else:
        both = both.withColumn("_slice", F.floor(F.unix_seconds(F.col(ts).cast("timestamp")) / slices))
        ends = both.groupBy(*by, "_slice").agg(F.max(F.when(F.col("_side") == 0, F.col("_right"))).alias("_end"))
        before = Window.partitionBy(*by).orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
        ends = ends.select(*by, "_slice", F.last("_end", ignorenulls=True).over(before).alias("_before"))
        w = Window.partitionBy(*by, "_slice").orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
        both = both.join(ends, [*by, "_slice"]).withColumn("_last", F.coalesce(F.last("_right", ignorenulls=True).over(w), "_before")).drop("_slice", "_before")
    out = both.where("_side = 1")
    return out.select(*left.columns, F.col("_last")[ts].alias(f"asof_{ts}"), *[F.col("_last")[v].alias(f"asof_{v}") for v in values])


def rollup_counters(sketch: DataFrame, dims: Sequence[str], kind: str = "rollup") -> DataFrame:
    """Counters by rollup or cube of dimensions, from the finest sketches: they are linear, so rows
    aren't read again. Each dimension's column is null in totals; grouping_id tells which."""
    struct = F.struct("grp", "copy").alias("seed")
    rows = sketch.select(*dims, struct, "x")
    if kind == "cube":
        out = rows.cube(*dims, "seed").agg(F.sum("x").cast("bigint").alias("x"), F.grouping("seed").alias("g"), *[F.grouping(d).alias(f"g_{d}") for d in dims]).where("g = 0")
    else:
        out = rows.groupingSets([["seed", *dims[:k]] for k in range(len(dims), -1, -1)], "seed", *dims).agg(F.sum("x").cast("bigint").alias("x"), *[F.grouping(d).alias(f"g_{d}") for d in dims])
    level = sum((F.col(f"g_{d}") * (1 << k) for k, d in enumerate(reversed(dims))), F.lit(0))
    return out.select(*dims, level.cast("int").alias("grouping_id"), F.col("seed.grp").alias("grp"), F.col("seed.copy").alias("copy"), "x")


def running_sketch(panes: DataFrame, order: str) -> DataFrame:
    """Counters of everything up to each pane: (order, grp, copy, x)."""
    w = Window.partitionBy("grp", "copy").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return panes.select(order, "grp", "copy", F.sum("x").over(w).cast("bigint").alias("x"))


def moving_sketch(panes: DataFrame, order: str, size: int) -> DataFrame:
    """Counters of each pane and those less than `size` before it, by value of a whole-number order."""
    w = Window.partitionBy("grp", "copy").orderBy(order).rangeBetween(-(size - 1), 0)
    return panes.select(order, "grp", "copy", F.sum("x").over(w).cast("bigint").alias("x"))


def pane_delta(panes: DataFrame, order: str) -> DataFrame:
    w = Window.partitionBy("grp", "copy").orderBy(order)
    return panes.select(order, "grp", "copy", (F.col("x") - F.coalesce(F.lag("x").over(w), F.lit(0))).cast("bigint").alias("change"))


def rank_errors(errors: DataFrame, by: str, error: str, name: str) -> DataFrame:
    """errors (by, name, error) with each row's place: row number, dense rank and quartile."""
    w = Window.partitionBy(by).orderBy(error, name)
    return errors.select(by, name, error, F.row_number().over(w).alias("place"), F.dense_rank().over(Window.partitionBy(by).orderBy(error)).alias("dense_place"), F.ntile(4).over(w).alias("quartile"))


def topk(df: DataFrame, key: str, k: int) -> DataFrame:
    return df.groupBy(F.col(key).alias("key")).agg(F.count("*").alias("rows")).orderBy(F.desc("rows"), "key").limit(k)


def key_setops(a: DataFrame, b: DataFrame, key_a: str, key_b: str) -> DataFrame:
    """How many keys are in both, and in one only."""
    x, y = a.select(F.col(key_a).alias("key")), b.select(F.col(key_b).alias("key"))
    one = lambda df, name: df.agg(F.count("*").alias("keys")).select(F.lit(name).alias("what"), "keys")
    return one(x.intersect(y), "both").union(one(x.subtract(y), "first only")).union(one(y.subtract(x), "second only"))


def moments_of(df: DataFrame, key: str) -> DataFrame:
    """F0, F1, F2, F4 of a key's frequencies."""
    f = df.groupBy(key).agg(F.count("*").alias("w"))
    p = F.col("w").cast("decimal(19,0)")
    return f.agg(F.count("*").alias("f0"), F.sum("w").cast("bigint").alias("f1"), F.sum(F.col("w") * F.col("w")).cast("bigint").alias("f2"), F.sum((p * p).cast("decimal(30,0)").cast("double") * (p * p).cast("double")).alias("f4"))
