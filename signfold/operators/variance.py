"""Variances of the estimators, exact and predicted, and other measures of cost and accuracy.

Vectors are (key, w) tables as frequencies() makes them.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.schemes import Scheme

WIDE = "decimal(38,0)"


def moments(r: DataFrame, s: DataFrame) -> DataFrame:
    """One row: sj_r, sj_s (self-join sizes), join, quad (sum of squared products), sum_r, sum_s. Sums
    of vectors are made apart and met on one-row tables."""
    a = r.agg(F.sum(F.col("w").cast(WIDE) * F.col("w")).cast(WIDE).alias("sj_r"), F.sum("w").cast(WIDE).alias("sum_r"))
    b = s.agg(F.sum(F.col("w").cast(WIDE) * F.col("w")).cast(WIDE).alias("sj_s"), F.sum("w").cast(WIDE).alias("sum_s"))
    pair = r.join(s.select("key", F.col("w").alias("v")), "key").select((F.col("w") * F.col("v")).cast("decimal(19,0)").alias("p"))
    c = pair.agg(F.coalesce(F.sum("p"), F.lit(0)).cast(WIDE).alias("join"), F.coalesce(F.sum(F.col("p") * F.col("p")), F.lit(0)).cast(WIDE).alias("quad"))
    return a.crossJoin(F.broadcast(b)).crossJoin(F.broadcast(c))


def variance_fourwise(r: DataFrame, s: DataFrame) -> DataFrame:
    """SJ(R) SJ(S) + J^2 - 2 sum r^2 s^2."""
    d = lambda c: F.col(c).cast("double")
    return moments(r, s).select((d("sj_r") * d("sj_s") + d("join") * d("join") - 2 * d("quad")).alias("variance"))


def variance_bound(r: DataFrame, s: DataFrame) -> DataFrame:
    return moments(r, s).select((2 * F.col("sj_r").cast("double") * F.col("sj_s").cast("double")).alias("bound"))


def variance_three_wise_extra(r: DataFrame, s: DataFrame, signed: bool, n: int, wide: bool = False) -> DataFrame:
    """The term by which a three-wise scheme differs from four-wise ones: over distinct i, j, k, r_i r_j s_k
    s_(i^j^k), signed for pairor3 by the parity of the four points' ORs. wide: in 38 digits instead of a bigint. For small domains."""
    odd = int("01" * (n // 2), 2)
    h = lambda c: F.bit_count(F.expr(f"({c} | shiftright({c}, 1)) & {odd}L"))
    a = r.select(F.col("key").alias("i"), F.col("w").alias("ri"))
    b = r.select(F.col("key").alias("j"), F.col("w").alias("rj"))
    c = s.select(F.col("key").alias("k"), F.col("w").alias("sk"))
    e = s.select(F.col("key").alias("l"), F.col("w").alias("sl"))
    rows = a.join(b, F.expr("i <> j")).join(c, F.expr("k <> i and k <> j")).join(e, F.expr("l = i ^ j ^ k"))
    # products of four counts outgrow a bigint long before the counts do
    product = F.col("ri").cast(WIDE) * F.col("rj") * F.col("sk") * F.col("sl")
    sign = 1 - 2 * (h("i") + h("j") + h("k") + h("l")).bitwiseAND(F.lit(1)) if signed else F.lit(1)
    return rows.agg(F.coalesce(F.sum((product * sign).cast(WIDE)), F.lit(0)).cast(WIDE if wide else "bigint").alias("extra"))


def pair_parity_counts(pairs: int) -> tuple[int, int]:
    """(z, y): of all choices of three indexes of 2 * pairs bits, how many make the parity of the four ORs
    0 and 1. For one pair 40 and 24; a further pair keeps or turns the parity."""
    z, y = 1, 0
    for _ in range(pairs):
        z, y = 40 * z + 24 * y, 24 * z + 40 * y
    return z, y


def equal_index_counts(pairs: int) -> int:
    """Choices of three indexes of which two are equal at least."""
    n = 4**pairs
    return 3 * n * n - 2 * n


def variance_pairor_model(sj_r: float, sj_s: float, join: float, quad: float, sum_r: float, sum_s: float, pairs: int, normalise: str = "all") -> float:
    """The four-wise variance and the mean of the extra term over all placements of the frequencies: the
    share by which parities 0 outweigh 1 among distinct triples. Not below 0."""
    z, y = pair_parity_counts(pairs)
    eq, n = equal_index_counts(pairs), 4**pairs
    share = (z - eq - y) / (z - eq + y)
    triples = sum_r * sum_r * sum_s * sum_s / n
    if normalise == "distinct":  # without the triples that the sums count though two indexes are equal
        triples -= (sj_r * sum_s * sum_s + 2 * sum_r * sum_s * join - 2 * quad) / n
    return max(0.0, sj_r * sj_s + join * join - 2 * quad + share * triples)


def pairor_model(r: DataFrame, s: DataFrame, n: int) -> DataFrame:
    """variance_pairor_model() as one row of a plan."""
    z, y = pair_parity_counts(n // 2)
    eq = equal_index_counts(n // 2)
    share = float(z - eq - y) / float(z - eq + y)
    d = lambda c: F.col(c).cast("double")
    extra = d("sum_r") * d("sum_r") * d("sum_s") * d("sum_s") / F.lit(float(1 << n)) * F.lit(share)
    return moments(r, s).select(F.greatest(F.lit(0.0), d("sj_r") * d("sj_s") + d("join") * d("join") - 2 * d("quad") + extra).alias("variance"))


def variance_walsh(scheme: Scheme, r: dict[int, int], s: dict[int, int]) -> float:
    """Exact variance of linear3 or pairor3 over all seeds: counters over all masks are Walsh-Hadamard
    transforms of the vectors (pairor3: after turning signs by the seedless parity). For n up to 20."""
    import numpy as np

    def transformed(v: dict[int, int]) -> np.ndarray:
        x = np.zeros(1 << scheme.n)
        for k, w in v.items():
            x[k] = w
        if scheme.name == "pairor3":
            keys = np.arange(1 << scheme.n)
            x *= 1 - 2.0 * (np.bitwise_count((keys | keys >> 1) & int("01" * (scheme.n // 2), 2)) & 1)
        h = 1
        while h < len(x):
            x = x.reshape(-1, 2, h)
            x = np.stack([x[:, 0] + x[:, 1], x[:, 0] - x[:, 1]], axis=1).reshape(-1)
            h *= 2
        return x

    p = transformed(r) * transformed(s)
    return float((p * p).mean() - p.mean() ** 2)


def predicted_relative_error(variance: float, mean: float, s1: int) -> float:
    return math.sqrt(variance / s1) / mean


def sketch_words(s1: int, s2: int) -> int:
    return s1 * s2


def equivalent_memory(error_ratio: float) -> float:
    """Errors fall with the root of memory, so a method that errs so many times as much needs this much more."""
    return error_ratio * error_ratio


def approx_trial_ratio(n: int, factor: int = 1000) -> float:
    """Points that enumeration visits, by the trials of approximate counting with m = n (n + 1) / 2 terms."""
    return 2.0**n / (factor * n * n * (n + 1) * (n + 1) / 4)


def approx_range_sum(scheme: Scheme, seed: dict, lo: int, hi: int, trials: int, mix_seed: int = 9) -> float:
    """A range sum from random points: the mean sign times the length."""
    from ..functions.seeds import mixed

    total = 0
    for k in range(trials):
        total += 1 - 2 * scheme.python_bit(lo + mixed(mix_seed << 32 | k) % (hi - lo + 1), seed)
    return total / trials * (hi - lo + 1)
