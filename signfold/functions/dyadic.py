"""Dyadic intervals as columns: ancestors, covers, cut-points. Intervals are closed."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def heap_id(level: Column, q: Column, n: int) -> Column:
    """One number for the block [q 2^level, (q+1) 2^level): the root is 1, points are 2^n and up."""
    return F.call_function("shiftleft", F.lit(1).cast("bigint"), F.lit(n) - level) + q


def ancestors(key: Column | str, n: int) -> Column:
    """The n + 1 blocks that hold a point: array of (level, q)."""
    return F.transform(F.sequence(F.lit(0), F.lit(n)), lambda j: F.struct(j.alias("level"), F.call_function("shiftright", _col(key), j).alias("q")))


def dyadic_cover(lo: Column | str, hi: Column | str, n: int, step: int = 1) -> Column:
    """The least cover of [lo, hi] by disjoint blocks of sizes 2^(step k): array of (level, q).

    At a level, the blocks inside the interval run from a to b - 1; those that don't complete a block
    of the next level are the first ones up to a multiple of 2^step and the last ones from one on.
    """
    lo, hi = _col(lo), _col(hi)
    many = 1 << step
    shift = lambda x, j: F.call_function("shiftright", x, j)
    one = F.lit(1).cast("bigint")

    def level(k: Column) -> Column:
        j = k * step
        size = F.call_function("shiftleft", one, j)
        a, b = shift(lo + size - 1, j), shift(hi + 1, j)
        top = k == n // step
        up, down = shift(a + (many - 1), F.lit(step)) * many, shift(b, F.lit(step)) * many
        inside = F.sequence(a, b - 1)
        left = F.when(up <= down, F.when(a < up, F.sequence(a, up - 1)).otherwise(F.array().cast("array<bigint>"))).otherwise(inside)
        right = F.when((up <= down) & (down < b), F.sequence(down, b - 1)).otherwise(F.array().cast("array<bigint>"))
        found = F.when(a < b, F.when(top, inside).otherwise(F.concat(left, right))).otherwise(F.array().cast("array<bigint>"))
        return F.transform(found, lambda q: F.struct(j.cast("int").alias("level"), q.alias("q")))

    return F.flatten(F.transform(F.sequence(F.lit(0), F.lit(n // step)), level))


def quaternary_cover(lo: Column | str, hi: Column | str, n: int) -> Column:
    """The cover by blocks of sizes 4^k; level is still the binary logarithm of the size."""
    return dyadic_cover(lo, hi, n, step=2)


def prefix_cover(end: Column | str, n: int) -> Column:
    """The cover of [0, end): a block for each bit of end."""
    end = _col(end)
    shift = lambda x, j: F.call_function("shiftright", x, j)
    bits = F.filter(F.sequence(F.lit(0), F.lit(n)), lambda j: shift(end, j).bitwiseAND(F.lit(1)) == 1)
    return F.transform(bits, lambda j: F.struct(j.alias("level"), (shift(end, j) - 1).alias("q")))


def top_bit(x: Column) -> Column:
    """Place of the highest bit of a positive number."""
    return F.length(F.bin(x)) - 1


def cut_point(lo: Column | str, hi: Column | str) -> Column:
    """The point of the interval that is a multiple of the highest power of two; 0 if it holds 0."""
    lo, hi = _col(lo), _col(hi)
    j = top_bit((lo - 1).bitwiseXOR(hi))
    return F.when(lo == 0, F.lit(0).cast("bigint")).otherwise(F.call_function("shiftleft", F.call_function("shiftright", hi, j), j))


def cut_cover(lo: Column | str, hi: Column | str, n: int) -> Column:
    """The cover outward from the cut-point: to its left a block for each bit of the distance back to
    lo, to its right one for each bit of the rest."""
    lo, hi = _col(lo), _col(hi)
    c = F.transform(F.array(cut_point(lo, hi)), lambda x: x)[0]
    shift = lambda x, j: F.call_function("shiftright", x, j)
    one, levels = F.lit(1).cast("bigint"), F.sequence(F.lit(0), F.lit(n))
    has = lambda x, j: shift(x, j).bitwiseAND(F.lit(1)) == 1
    # the block of a bit ends (begins) where the higher bits' blocks, nearer to the cut, leave off
    higher = lambda x, j: F.call_function("shiftleft", shift(x, j + 1), j + 1)
    left = F.transform(F.filter(levels, lambda j: has(c - lo, j)), lambda j: F.struct(j.alias("level"), (shift(c - higher(c - lo, j), j) - one).alias("q")))
    right = F.transform(F.filter(levels, lambda j: has(hi + 1 - c, j)), lambda j: F.struct(j.alias("level"), shift(c + higher(hi + 1 - c, j), j).alias("q")))
    return F.concat(left, right)


def greedy_cover(lo: int, hi: int, n: int) -> list[tuple[int, int]]:
    """The slower way, for comparison: the largest block that fits, then both sides again."""
    if lo > hi:
        return []
    for j in range(n, -1, -1):
        q = -(-lo >> j)
        if (q + 1 << j) - 1 <= hi:
            return greedy_cover(lo, (q << j) - 1, n) + [(j, q)] + greedy_cover(q + 1 << j, hi, n)
    raise AssertionError


def python_cover(lo: int, hi: int, n: int) -> list[tuple[int, int]]:
    """The least cover by walking from lo: at each point the largest block that starts there and fits."""
    out = []
    while lo <= hi:
        j = min(n, (lo & -lo).bit_length() - 1 if lo else n)
        while lo + (1 << j) - 1 > hi:
            j -= 1
        out.append((j, lo >> j))
        lo += 1 << j
    return out
