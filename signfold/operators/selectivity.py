"""Selectivity in two dimensions, and histograms built from a sketch."""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dyadic import ancestors, dyadic_cover, heap_id
from ..functions.rangesum import range_sum
from ..functions.schemes import Scheme
from ..functions.seeds import seeds_frame
from .sketch import estimate, sketch_points


def _pair_seeds(df: DataFrame, first: Sequence[dict], second: Sequence[dict]) -> DataFrame:
    spark = df.sparkSession
    rename = lambda seeds, p: seeds_frame(spark, seeds).select("grp", "copy", *[F.col(c).alias(p + c) for c in ("s0", "a", "b", "q", "low", "zmask")])
    return rename(first, "x_").join(rename(second, "y_"), ["grp", "copy"])


def sketch_points_2d(df: DataFrame, x: str, y: str, scheme: Scheme, first: Sequence[dict], second: Sequence[dict], by: Sequence[str] = ()) -> DataFrame:
    """Counters of products of the two coordinates' signs, with seeds of their own for each dimension."""
    inside = F.col(x).between(0, scheme.mask) & F.col(y).between(0, scheme.mask)
    cells = df.where(inside).groupBy(*by, F.col(x).cast("bigint").alias("gx"), F.col(y).cast("bigint").alias("gy")).agg(F.count("*").alias("w"))
    return sketch_cells(cells, scheme, first, second, by)


def sketch_cells(cells: DataFrame, scheme: Scheme, first: Sequence[dict], second: Sequence[dict], by: Sequence[str] = ()) -> DataFrame:
    """The same of cells (by..., gx, gy, w) that are summed already. A product of signs is the sign of the sum of
    both bits; each dimension's terms keep names of their own."""
    bits = []
    for key, p in (("gx", "x_"), ("gy", "y_")):
        names = []
        for layer in scheme.terms(key):
            cells = cells.withColumns({p + k: F.expr(v) for k, v in layer.items()})
            names += layer
        said = scheme.bits(key, p)
        for name in names:
            said = re.sub(rf"\b{name}\b", p + name, said)
        bits.append(said)
    seeds = _pair_seeds(cells, first, second)
    sign = F.expr(f"(1 - 2 * (({bits[0]} + {bits[1]}) & 1))")
    return cells.crossJoin(F.broadcast(seeds)).groupBy(*by, "grp", "copy").agg(F.sum(F.col("w") * sign).cast("bigint").alias("x"))


def rectangle(df: DataFrame, scheme: Scheme, first: Sequence[dict], second: Sequence[dict], x0: int, x1: int, y0: int, y1: int) -> DataFrame:
    """A rectangle's counters: products of the two dimensions' range sums."""
    seeds = _pair_seeds(df, first, second).withColumns({k: F.lit(v).cast("bigint") for k, v in (("x0", x0), ("x1", x1), ("y0", y0), ("y1", y1))})
    return seeds.select("grp", "copy", (range_sum(scheme, "x0", "x1", "x_") * range_sum(scheme, "y0", "y1", "y_")).cast("bigint").alias("x"))


def estimate_rectangle(sketch: DataFrame, scheme: Scheme, first: Sequence[dict], second: Sequence[dict], box: tuple[int, int, int, int], s1: int) -> DataFrame:
    return estimate(sketch, rectangle(sketch, scheme, first, second, *box), s1)


def rectangles(boxes: DataFrame, name: str, scheme: Scheme, first: Sequence[dict], second: Sequence[dict]) -> DataFrame:
    """(name, grp, copy, x): the counters of each of boxes (name, x0, x1, y0, y1)."""
    known = boxes.crossJoin(F.broadcast(_pair_seeds(boxes, first, second)))
    return known.select(name, "grp", "copy", (range_sum(scheme, "x0", "x1", "x_") * range_sum(scheme, "y0", "y1", "y_")).cast("bigint").alias("x"))


def mapped_rectangles(boxes: DataFrame, name: str, n: int, scheme: Scheme, seeds: Sequence[dict]) -> DataFrame:
    """(name, grp, copy, x): each box as pairs of blocks of its sides' covers, sketched as points."""
    one = boxes.select(name, "y0", "y1", F.inline(dyadic_cover("x0", "x1", n))).select(name, "y0", "y1", heap_id(F.col("level"), F.col("q"), n).alias("ix"))
    two = one.select(name, "ix", F.inline(dyadic_cover("y0", "y1", n))).select(name, "ix", heap_id(F.col("level"), F.col("q"), n).alias("iy"))
    return sketch_points(two.select(name, (F.col("ix") * (1 << (n + 1)) + F.col("iy")).alias("key")), "key", scheme, seeds, by=[name])


def map_cells(cells: DataFrame, n: int) -> DataFrame:
    """(key, w): each of cells (gx, gy, w) becomes the pairs of its coordinates' ancestors; summed by one
    dimension before the other multiplies."""
    one = cells.select("gy", "w", F.inline(ancestors("gx", n))).groupBy(heap_id(F.col("level"), F.col("q"), n).alias("ix"), "gy").agg(F.sum("w").alias("w"))
    two = one.select("ix", "w", F.inline(ancestors("gy", n))).select("ix", "w", heap_id(F.col("level"), F.col("q"), n).alias("iy"))
    return two.groupBy((F.col("ix") * (1 << (n + 1)) + F.col("iy")).alias("key")).agg(F.sum("w").alias("w"))


def map_points_2d(df: DataFrame, x: str, y: str, n: int) -> DataFrame:
    """(id, w): each cell becomes the pairs of its coordinates' ancestors; ids pair up two heap ids."""
    inside = F.col(x).between(0, (1 << n) - 1) & F.col(y).between(0, (1 << n) - 1)
    return map_cells(df.where(inside).groupBy(F.col(x).cast("bigint").alias("gx"), F.col(y).cast("bigint").alias("gy")).agg(F.count("*").alias("w")), n)


def map_rectangle(spark, box: tuple[int, int, int, int], n: int) -> DataFrame:
    x0, x1, y0, y1 = (F.lit(v).cast("bigint") for v in box)
    one = spark.range(1).select(F.inline(dyadic_cover(x0, x1, n))).select(heap_id(F.col("level"), F.col("q"), n).alias("ix"))
    two = one.select("ix", F.inline(dyadic_cover(y0, y1, n))).select("ix", heap_id(F.col("level"), F.col("q"), n).alias("iy"))
    return two.select((F.col("ix") * (1 << (n + 1)) + F.col("iy")).alias("key"), F.lit(1).cast("bigint").alias("w"))


def equi_width(spark, low: int, high: int, buckets: int) -> DataFrame:
    """(bucket, lo, hi) over [low, high]."""
    size = -(-(high - low + 1) // buckets)
    return spark.range(buckets).select(F.col("id").alias("bucket"), (F.col("id") * size + low).alias("lo"), F.least((F.col("id") + 1) * size + low - 1, F.lit(high)).alias("hi"))


def build_histogram(count: Callable[[int, int], float], low: int, high: int, buckets: int, strategy: str = "greedy") -> list[tuple[int, int, float]]:
    """(lo, hi, estimated rows) of buckets, from a counter of ranges (an estimate from a sketch, or exact).

    'greedy' halves the bucket whose halves differ most, by what squared error that saves. 'optimal'
    minimises the squared error of 64 equal cells at most, by dynamic programming; a bucket's rows are
    counted as a whole, since estimates of its cells needn't add up to its own.
    """
    if strategy == "greedy":
        found = [(low, high, count(low, high))]
        while len(found) < buckets:
            def gain(b):
                lo, hi, _ = b
                if lo == hi:
                    return -1.0
                mid = (lo + hi) // 2
                x, y = count(lo, mid), count(mid + 1, hi)
                m, k = mid - lo + 1, hi - mid
                return (x / m - y / k) ** 2 * m * k / (m + k)
            best = max(found, key=gain)
            if gain(best) <= 0:
                break
            lo, hi, _ = best
            mid = (lo + hi) // 2
            found.remove(best)
            found += [(lo, mid, count(lo, mid)), (mid + 1, hi, count(mid + 1, hi))]
        return sorted(found)
    cells = min(64, high - low + 1)
    edges = [low + (high - low + 1) * k // cells for k in range(cells + 1)]
    mass = [count(edges[k], edges[k + 1] - 1) for k in range(cells)]
    wide = [edges[k + 1] - edges[k] for k in range(cells)]
    def cost(i: int, j: int) -> float:
        m, w = sum(mass[i:j]), sum(wide[i:j])
        return sum(wide[k] * (mass[k] / wide[k] - m / w) ** 2 for k in range(i, j))
    best = {(0, 0): (0.0, 0)}
    for b in range(1, buckets + 1):
        for j in range(1, cells + 1):
            options = [(best[b - 1, i][0] + cost(i, j), i) for i in range(j) if (b - 1, i) in best]
            if options:
                best[b, j] = min(options)
    b = min((b for b in range(1, buckets + 1) if (b, cells) in best), key=lambda b: best[b, cells][0])
    out, j = [], cells
    while b:
        i = best[b, j][1]
        out.append((edges[i], edges[j] - 1, count(edges[i], edges[j] - 1)))
        b, j = b - 1, i
    return out[::-1]
