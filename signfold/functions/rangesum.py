"""Sums of ±1 variables over intervals without visiting their points.

A prefix sum G(g) is the sum over [0, g), so an interval's sum is G(hi + 1) - G(lo).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .dialect import SPARK, Dialect
from .dyadic import dyadic_cover, prefix_cover, python_cover, quaternary_cover
from .schemes import WORD_BITS, AndOrder, Linear2, Linear3, PairOr3, Scheme, Toeplitz2


class NotRangeSummable(ValueError):
    """The scheme has no sum faster than visiting every point."""


#: For a pair of seed bits (row 0 to 3), the sum over its values below 0, 1, 2, 3 of the sign
#: that the pair contributes.
PAIR_SUMS = ((0, 1, 0, -1), (0, 1, 2, 1), (0, 1, 0, 1), (0, 1, 2, 3))
_PACKED = sum((PAIR_SUMS[v][d] + 1) << 3 * (4 * v + d) for v in range(4) for d in range(4))


def _mask_columns(scheme: Scheme, seed: str) -> str:
    return f"({seed}q[0] & {scheme.mask}L)" if isinstance(scheme, Toeplitz2) else f"{seed}a"


def _constant(scheme: Scheme, seed: str) -> str:
    return "0" if type(scheme) is Linear2 else f"({seed}q[1] & 1)" if isinstance(scheme, Toeplitz2) else f"{seed}s0"


def prefix_linear(scheme: Scheme, g: str, seed: str = "", d: Dialect = SPARK) -> str:
    """Closed form. With z trailing zeros of the mask, whole blocks of 2^(z+1) points cancel; what is left
    of the last is m points, of which those past its half have the other sign.
    """
    a, s0 = _mask_columns(scheme, seed), _constant(scheme, seed)
    low = f"{seed}low" if not isinstance(scheme, Toeplitz2) else f"(CASE WHEN {a} = 0 THEN {scheme.n + 1} ELSE bit_count((({a}) & -({a})) - 1) END)"
    block = d.shl(d.long(1), f"({low} + 1)")
    m = f"({g} & ({block} - 1))"
    past = f"({d.shr(g, low)} & 1)"
    sign = f"(1 - 2 * (({d.pop(f'({g} & {a})')} + {s0}) & 1))"
    # the sign at g belongs to the half that g lies in
    return f"({sign} * ({m} - {block} * {past}))"


def prefix_pairor(scheme: PairOr3, g: str, seed: str = "", d: Dialect = SPARK) -> str:
    """A term for each base-4 digit of g: the blocks of that size before the digit, under the higher
    digits' sign; a looked-up sum of the pair's signs, times 2^k, turned by the zero pairs below."""
    odd, out = int("01" * (scheme.n // 2 + 1), 2), []
    for k in range(scheme.n // 2 + 1):
        digit = f"({d.shr(g, 2 * k)} & 3)"
        high = d.shl(d.shr(g, 2 * k + 2), 2 * k + 2)
        pair = f"({d.shr(f'{seed}a', 2 * k)} & 3)"
        h = d.pop(f"(({high} | {d.shr(high, 1)}) & {d.long(odd)})")
        sign = f"({d.pop(f'({high} & {seed}a)')} + {seed}s0 + {h} + {d.shr(f'{seed}zmask', k)})"
        looked = f"(({d.shr(d.long(_PACKED), f'3 * (4 * {pair} + {digit})')} & 7) - 1)"
        out.append(f"{1 << k} * (1 - 2 * ({sign} & 1)) * {looked}")
    return "(" + " + ".join(out) + ")"


def prefix_sum_sql(scheme: Scheme, g: str, seed: str = "", d: Dialect = SPARK) -> str:
    if isinstance(scheme, PairOr3):
        return prefix_pairor(scheme, g, seed, d)
    if isinstance(scheme, (Linear3, Toeplitz2)):
        return prefix_linear(scheme, g, seed, d)
    raise NotRangeSummable(scheme.name)


def prefix_sum(scheme: Scheme, g: str, seed: str = "") -> Column:
    return F.expr(prefix_sum_sql(scheme, g, seed))


def range_sum(scheme: Scheme, lo: str, hi: str, seed: str = "", form: str = "closed") -> Column:
    """The sum over [lo, hi] as a column. form: 'closed' (two prefix sums), 'scan' (linear3 with early end),
    'cover' (a term for each block of the least cover)."""
    if form == "closed":
        return F.expr(f"{prefix_sum_sql(scheme, f'({hi} + 1)', seed)} - {prefix_sum_sql(scheme, lo, seed)}")
    if form == "scan":
        return scan_prefix(scheme, F.expr(f"{hi} + 1"), seed)["total"] - scan_prefix(scheme, F.expr(lo), seed)["total"]
    if form == "cover":
        cover = quaternary_cover(lo, hi, scheme.n) if isinstance(scheme, PairOr3) else dyadic_cover(lo, hi, scheme.n)
        return F.aggregate(cover, F.lit(0).cast("bigint"), lambda acc, x: acc + block_sum(scheme, x["level"], x["q"], seed))
    raise ValueError(form)


def _xor_sign(scheme: Scheme, point: Column, seed: str) -> Column:
    a = F.expr(_mask_columns(scheme, seed))
    return F.bit_count(point.bitwiseAND(a)) + F.expr(_constant(scheme, seed))


def block_sum(scheme: Scheme, level: Column, q: Column, seed: str = "") -> Column:
    """The sum over the block [q 2^level, (q+1) 2^level), at one evaluation of the scheme at most.

    linear: 0 if the mask has a bit below level, else ± the size. pairor3 (even levels): ± the root of
    the size, the sign turned by each zero pair of the mask below.
    """
    shift = lambda x, k: F.call_function("shiftleft", x, k)
    one = F.lit(1).cast("bigint")
    point = shift(q, level)
    if isinstance(scheme, PairOr3):
        odd = int("01" * (scheme.n // 2 + 1), 2)
        half = F.expr("cast(0 as int)") + F.floor(level / 2).cast("int")
        h = F.bit_count(point.bitwiseOR(F.call_function("shiftright", point, F.lit(1))).bitwiseAND(F.lit(odd)))
        turned = F.call_function("shiftright", F.col(f"{seed}zmask"), half)
        parity = (_xor_sign(scheme, point, seed) + h + turned).bitwiseAND(F.lit(1))
        return (1 - 2 * parity) * shift(one, half)
    if isinstance(scheme, (Linear3, Toeplitz2)):
        a = F.expr(_mask_columns(scheme, seed))
        flat = a.bitwiseAND(shift(one, level) - 1) == 0
        parity = _xor_sign(scheme, point, seed).bitwiseAND(F.lit(1))
        return F.when(flat, (1 - 2 * parity) * shift(one, level)).otherwise(F.lit(0).cast("bigint"))
    raise NotRangeSummable(scheme.name)


def scan_prefix(scheme: Scheme, g: Column, seed: str = "") -> Column:
    """linear3's prefix sum by its blocks from the smallest on, ending at the mask's lowest bit or when the
    end's bits are used up: struct (total, evaluations)."""
    if not isinstance(scheme, (Linear3, Toeplitz2)):
        raise NotRangeSummable(scheme.name)
    a = F.expr(_mask_columns(scheme, seed))
    start = F.struct(F.lit(0).cast("bigint").alias("total"), F.lit(0).alias("evaluations"), g.alias("left"), F.lit(False).alias("done"))
    shift = lambda x, k: F.call_function("shiftleft", x, k)
    one = F.lit(1).cast("bigint")

    def step(acc: Column, j: Column) -> Column:
        done = acc["done"] | (acc["left"] == 0)
        size = shift(one, j)
        has = ~done & (acc["left"].bitwiseAND(size) != 0)
        left = F.when(has, acc["left"] - size).otherwise(acc["left"])
        sign = 1 - 2 * _xor_sign(scheme, left, seed).bitwiseAND(F.lit(1))
        total = acc["total"] + F.when(has, sign * size).otherwise(F.lit(0).cast("bigint"))
        stop = done | (a.bitwiseAND(size) != 0)
        return F.struct(total.alias("total"), (acc["evaluations"] + has.cast("int")).alias("evaluations"), left.alias("left"), stop.alias("done"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(scheme.n)), start, step)


# ---- the quadratic scheme: sums of quadratic forms ----


def _quadratic(scheme: AndOrder, seed: dict) -> list[int]:
    """Row u has bit v (v > u) if the pair (u, v) is in the seed."""
    rows = [0] * scheme.n
    for k, (u, v) in enumerate(scheme.groups):
        if seed["q"][k // WORD_BITS] >> (k % WORD_BITS) & 1:
            rows[u] |= 1 << v
    return rows


def quadratic_sum(constant: int, linear: int, rows: list[int], n: int) -> int:
    """The sum over n bits of (-1)^form. Two variables with a common term sum to 2 times a form of the
    others; when no such pair is left, a remaining linear part makes 0, else every variable doubles."""
    pair = [0] * n
    for u in range(n):
        for v in range(u + 1, n):
            if rows[u] >> v & 1:
                pair[u] |= 1 << v
                pair[v] |= 1 << u
    free, scale = (1 << n) - 1, 1
    while True:
        u = next((k for k in range(n) if free >> k & 1 and pair[k] & free), None)
        if u is None:
            return 0 if linear & free else scale * (1 - 2 * constant) << bin(free).count("1")
        v = (pair[u] & free).bit_length() - 1
        free &= ~(1 << u | 1 << v)
        # sum over x_u, x_v of (-1)^(x_u x_v + x_u A + x_v B) = 2 (-1)^(A B), A and B forms of the others
        x, y = pair[u] & free, pair[v] & free
        cu, cv = linear >> u & 1, linear >> v & 1
        scale *= 2
        constant ^= cu & cv
        linear ^= (y if cu else 0) ^ (x if cv else 0) ^ (x & y)
        for k in range(n):
            if x >> k & 1:
                pair[k] ^= y & ~(1 << k)
            if y >> k & 1:
                pair[k] ^= x & ~(1 << k)


def quad7_block_sum(scheme: AndOrder, seed: dict, level: int, q: int) -> int:
    """Fixing the high bits leaves a form in the low ones: their pairs turn into linear terms."""
    rows, high = _quadratic(scheme, seed), q << level
    low = (1 << level) - 1
    linear = seed["a"] & low
    for u in range(level):
        linear ^= (bin(rows[u] & high).count("1") & 1) << u
    return quadratic_sum(scheme.python_bit(high, seed), linear, [r & low for r in rows[:level]], level)


def quad7_range_sum(scheme: AndOrder, seed: dict, lo: int, hi: int) -> int:
    return sum(quad7_block_sum(scheme, seed, j, q) for j, q in python_cover(lo, hi, scheme.n))


def degree(scheme: Scheme, seed: dict) -> int:
    """Variables in the widest term of the scheme's form over two elements, by its whole truth table."""
    table = [scheme.python_bit(i, seed) for i in range(1 << scheme.n)]
    for k in range(scheme.n):
        for i in range(1 << scheme.n):
            if i >> k & 1:
                table[i] ^= table[i ^ 1 << k]
    return max((bin(i).count("1") for i, v in enumerate(table) if v), default=0)


def floor_sum(n: int, m: int, a: int, b: int) -> int:
    """Sum over i < n of floor((a i + b) / m), as Euclid's algorithm goes."""
    out = 0
    while n > 0:
        out += (n - 1) * n // 2 * (a // m) + n * (b // m)
        a, b = a % m, b % m
        top = a * n + b
        n, b, m, a = top // m, top % m, a, m
        if m == 0:
            break
    return out


def poly2_prefix_sum(seed: dict, g: int, p: int) -> int:
    """Our own sum for two coefficients: with v = (c1 i + c0) mod p, the low bit of v is v minus twice
    floor(v / 2), and both sums over i < g come from floor sums."""
    c0, c1 = seed["q"][:2]
    # v = x - p floor(x / p) with x = c1 i + c0; v odd iff floor(x/p) + x odd (p odd): count by halves
    # floor(v / 2) summed: floor((x - p floor(x/p)) / 2) = floor(x' / 2) needs v itself, so count odd v as
    # those with (p + v) / 2 whole: sum of floor((x + p) / (2p)) - floor(x / (2p)) tells high halves of 2x mod p
    half = (p + 1) // 2  # v is odd iff v * half mod p >= half
    a, b = c1 * half % p, c0 * half % p
    odd = floor_sum(g, p, a, b + p - half) - floor_sum(g, p, a, b)
    return g - 2 * odd


def prefix_terms(end: str, n: int) -> Column:
    """Blocks of [0, end), for the form that sums a block at a time."""
    return prefix_cover(end, n)


# ---- any scheme whose form has degree two ----


def quadratic_form(scheme: Scheme, seed: dict) -> tuple[int, int, list[int]]:
    """(constant, linear part, pairs) of a form of degree two at most, from its values at 0, at single bits
    and at pairs of bits. The field cube is such a form: squaring is linear, so a cube is a product of two
    linear parts."""
    f = lambda i: scheme.python_bit(i, seed)
    constant, n = f(0), scheme.n
    single = [f(1 << u) ^ constant for u in range(n)]
    rows = [0] * n
    for u in range(n):
        for v in range(u + 1, n):
            rows[u] |= (f(1 << u | 1 << v) ^ constant ^ single[u] ^ single[v]) << v
    return constant, sum(b << u for u, b in enumerate(single)), rows


def quadratic_range_sum(scheme: Scheme, seed: dict, lo: int, hi: int) -> int:
    """Our own: a block at a time as for the quadratic scheme, for cubic5 too. Wrong for wider forms, which
    degree() tells."""
    constant, linear, rows = quadratic_form(scheme, seed)
    total = 0
    for j, q in python_cover(lo, hi, scheme.n):
        high, low = q << j, (1 << j) - 1
        part = linear & low
        for u in range(j):
            part ^= (bin(rows[u] & high).count("1") & 1) << u
        value = constant ^ bin(linear & high).count("1") & 1
        for u in range(j, scheme.n):
            value ^= (high >> u & 1) & (bin(rows[u] & high).count("1") & 1)
        total += quadratic_sum(value, part, [r & low for r in rows[:j]], j)
    return total
