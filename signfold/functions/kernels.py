"""Signs and prefix sums of many keys for many seeds at once, over numpy arrays.

A cross join hands every pair of a key and a seed through the engine as a row, which costs far more
than the sign itself. With hundreds of seeds a key's share of the transfer is small, and these
kernels go over a table of keys and seeds in blocks that stay in a core's cache. They
give the same integers as the SQL expressions of schemes and rangesum.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

import numpy as np

from .rangesum import PAIR_SUMS, quadratic_form
from .schemes import FIELD, PRIME, WORD_BITS, AndOrder, Linear2, Linear3, PairOr3, Poly, Power, Scheme, Tab, Toeplitz2

#: Keys and seeds of a block: two arrays of it fit a second-level cache.
ROWS, SEEDS = 1024, 64


def _odd(n: int) -> int:
    return int("01" * (n // 2 + 1), 2)


def _column(seeds: Sequence[dict], name: str) -> np.ndarray:
    return np.array([s[name] for s in seeds], np.int64)


def _words(seeds: Sequence[dict], k: int) -> np.ndarray:
    return np.array([s["q"][k] for s in seeds], np.int64)


def field_times(x: np.ndarray, y: np.ndarray, n: int) -> np.ndarray:
    """Products in the field of 2^n elements: y's bits from the highest on, doubling and reducing."""
    out = np.zeros_like(x)
    for k in range(n - 1, -1, -1):
        out <<= 1
        out ^= FIELD[n] * (out >> n)
        out ^= x * (y >> k & 1)
    return out


def _terms(scheme: Scheme, keys: np.ndarray) -> list[np.ndarray]:
    """What the scheme needs of each key, once."""
    if isinstance(scheme, PairOr3):
        return [np.bitwise_count((keys | keys >> 1) & int("01" * (scheme.n // 2), 2))]
    if isinstance(scheme, Power):
        times = (lambda x, y: x * y & scheme.mask) if scheme.cube == "int" else (lambda x, y: field_times(x, y, scheme.n))
        square, out = times(keys, keys), [keys]
        for _ in range(1, scheme.k):
            out.append(times(out[-1], square))
        return out[1:]
    if isinstance(scheme, AndOrder):
        out = []
        for w in range(scheme.seed_words()):
            word = np.zeros_like(keys)
            for k, group in enumerate(scheme.groups[w * WORD_BITS : (w + 1) * WORD_BITS]):
                bit = np.ones_like(keys)
                for b in group:
                    bit &= keys >> b
                word |= bit << k
            out.append(word)
        return out
    if isinstance(scheme, Tab):
        chunk = [keys >> c * scheme.chunk_bits & (1 << scheme.chunk_bits) - 1 for c in range(-(-scheme.n // scheme.chunk_bits))]
        return [sum(chunk[c] for c in x) for x, _ in scheme.lookups]
    return []


def sign_bits(scheme: Scheme, seeds: Sequence[dict]) -> Callable[[np.ndarray, list[np.ndarray]], np.ndarray]:
    """f(keys, terms): the bit of each key (rows) and seed (columns), as integers whose lowest bit counts."""
    if isinstance(scheme, Poly):
        q = [_words(seeds, j) for j in range(scheme.k)]

        def poly(keys, terms):
            v = np.broadcast_to(q[-1], (len(keys), len(seeds)))
            for j in range(scheme.k - 2, -1, -1):
                v = v * keys[:, None] + q[j]
                v = (v & PRIME) + (v >> 31)
            v = (v & PRIME) + (v >> 31)
            return v - PRIME * (v >= PRIME)

        return poly
    if isinstance(scheme, Tab):
        words = np.array([s["q"] for s in seeds], np.int64)
        values = [np.arange(most + 1) for _, most in scheme.lookups]
        # a row for each value of a lookup, a column for each seed
        bits = [np.ascontiguousarray((words[:, p + v // WORD_BITS] >> v % WORD_BITS & 1).T.astype(np.uint8)) for p, v in zip(scheme._places(), values, strict=False)]

        def tab(keys, terms):
            out = bits[0][terms[0]].copy()
            for table, at in zip(bits[1:], terms[1:], strict=True):
                out ^= table[at]
            return out

        return tab
    if isinstance(scheme, Toeplitz2):
        masks, constant, more = _words(seeds, 0) & scheme.mask, _words(seeds, 1) & 1, []
    else:
        masks, constant = _column(seeds, "a"), np.zeros(len(seeds), np.int64) if type(scheme) is Linear2 else _column(seeds, "s0")
        more = []
        if isinstance(scheme, Power):
            more = [_column(seeds, "b"), *[_words(seeds, j) for j in range(scheme.seed_words())]][: scheme.k - 1]
        elif isinstance(scheme, AndOrder):
            more = [_words(seeds, w) for w in range(scheme.seed_words())]
    constant = constant.astype(np.uint8)

    def masked(keys, terms):
        out = np.bitwise_count(keys[:, None] & masks)
        out += constant
        if isinstance(scheme, PairOr3):
            out += terms[0][:, None]
        else:
            for word, mask in zip(terms, more, strict=True):
                out += np.bitwise_count(word[:, None] & mask)
        return out

    return masked


class _Form:
    """Sums of (-1)^form over blocks of one seed's quadratic form, for many blocks of a size at once.

    Which variables are taken together in a block of 2^j points follows from the form's pairs alone; the linear
    part, in which blocks differ, only decides signs. So the steps are found once for each size.
    """

    def __init__(self, constant: int, linear: int, rows: list[int], n: int):
        self.constant, self.linear, self.n = constant, linear, n
        pair = [0] * n
        for u in range(n):
            for v in range(u + 1, n):
                if rows[u] >> v & 1:
                    pair[u] |= 1 << v
                    pair[v] |= 1 << u
        self.pair, self.upper = pair, rows
        self.steps = [self._steps(j) for j in range(n + 1)]

    def _steps(self, j: int) -> tuple[list[tuple[int, int, int, int]], int]:
        low = (1 << j) - 1
        pair, free, out = [p & low for p in self.pair[:j]], low, []
        for u in range(j):
            if not free >> u & 1 or not pair[u] & free:
                continue
            v = (pair[u] & free).bit_length() - 1
            free &= ~(1 << u | 1 << v)
            x, y = pair[u] & free, pair[v] & free
            out.append((u, v, x, y))
            for k in range(j):
                if x >> k & 1:
                    pair[k] ^= y & ~(1 << k)
                if y >> k & 1:
                    pair[k] ^= x & ~(1 << k)
        return out, free

    def block_sums(self, base: np.ndarray, j: int) -> np.ndarray:
        """The sum over the block of 2^j points from each base on."""
        value = self.constant ^ np.bitwise_count(base & self.linear).astype(np.int64) & 1
        for u in range(j, self.n):
            value ^= base >> u & np.bitwise_count(base & self.upper[u]) & 1
        part = np.full(len(base), self.linear & (1 << j) - 1, np.int64)
        for u in range(j):
            part ^= (np.bitwise_count(base & self.pair[u]).astype(np.int64) & 1) << u
        steps, free = self.steps[j]
        for u, v, x, y in steps:
            cu, cv = part >> u & 1, part >> v & 1
            value ^= cu & cv
            part ^= y * cu ^ x * cv ^ (x & y)
        size = 1 << len(steps) + free.bit_count()
        return np.where(part & free, 0, size * (1 - 2 * value))


def _quadratic_prefix(scheme: Scheme, seeds: Sequence[dict]) -> Callable[[np.ndarray], np.ndarray]:
    forms = [_Form(*quadratic_form(scheme, s), scheme.n) for s in seeds]

    def sums(ends):
        out = np.zeros((len(ends), len(forms)), np.int64)
        for j in range(scheme.n + 1):
            at = np.flatnonzero(ends >> j & 1)
            if len(at):
                base = ends[at] >> j + 1 << j + 1
                for k, form in enumerate(forms):
                    out[at, k] += form.block_sums(base, j)
        return out

    return sums


def prefix_values(scheme: Scheme, seeds: Sequence[dict]) -> Callable[[np.ndarray], np.ndarray]:
    """f(ends): the sum over [0, end) of each end (rows) and seed (columns)."""
    if isinstance(scheme, PairOr3):
        a, s0 = _column(seeds, "a"), _column(seeds, "s0")
        zero, odd = _column(seeds, "zmask"), _odd(scheme.n)
        pairs = range(scheme.n // 2 + 1)
        # for pair k of a seed and each digit: the looked-up sum, turned by the seed's own signs
        looked = [np.array(PAIR_SUMS, np.int64)[a >> 2 * k & 3] * (1 - 2 * (s0 + (zero >> k) & 1))[:, None] << k for k in pairs]

        def digits(ends):
            out = np.zeros((len(ends), len(a)), np.int64)
            for k in pairs:
                digit, high = ends >> 2 * k & 3, ends >> 2 * k + 2 << 2 * k + 2
                some = np.flatnonzero(digit)  # a digit 0 has no block before it
                if len(some):
                    high = high[some]
                    turn = np.bitwise_count(high[:, None] & a) + np.bitwise_count((high | high >> 1) & odd)[:, None] & 1
                    part = looked[k].T[digit[some]]
                    out[some] += np.where(turn, -part, part)
            return out

        return digits
    if isinstance(scheme, AndOrder) and scheme.t <= 2:
        return _quadratic_prefix(scheme, seeds)
    raise ValueError(scheme.name)


def has_prefix(scheme: Scheme) -> bool:
    return isinstance(scheme, (Linear3, Toeplitz2, PairOr3)) or isinstance(scheme, AndOrder) and scheme.t <= 2


def _trailing_zeros(scheme: Scheme, seeds: Sequence[dict]) -> np.ndarray:
    """Of each seed's mask; n + 1 for no bit at all, which no end reaches."""
    masks = _words(seeds, 0) & scheme.mask if isinstance(scheme, Toeplitz2) else _column(seeds, "a")
    return np.where(masks == 0, scheme.n + 1, np.bitwise_count((masks & -masks) - 1)).astype(np.int64)


class Counters:
    """Sums over keys of w times a sign ('sign') or a prefix sum ('prefix'), for every seed.

    A linear scheme's prefix sum is the sign at the end times a number that depends on the end and on the
    mask's trailing zeros alone. So seeds with as many zeros go together, and their sums are those
    of signs with other weights.
    """

    def __init__(self, scheme: Scheme, seeds: Sequence[dict], what: str):
        self.scheme, self.total = scheme, np.zeros(len(seeds), np.int64)
        self.signs: list[tuple[int | None, np.ndarray, Callable]] = []
        self.values: list[tuple[slice, Callable]] = []
        if what == "prefix" and isinstance(scheme, (Linear3, Toeplitz2)):
            low = _trailing_zeros(scheme, seeds)
            classes = [(int(z), np.flatnonzero(low == z)) for z in np.unique(low)]
        else:
            classes = [(None, np.arange(len(seeds)))]
        for z, of in classes:
            for k in range(0, len(of), SEEDS):
                some = of[k : k + SEEDS]
                if what == "sign" or z is not None:
                    self.signs.append((z, some, sign_bits(scheme, [seeds[i] for i in some])))
                else:
                    self.values.append((slice(k, k + len(some)), prefix_values(scheme, [seeds[i] for i in some])))

    def add(self, keys: np.ndarray, w: np.ndarray) -> None:
        for low in range(0, len(keys), ROWS):
            part, weight = keys[low : low + ROWS], w[low : low + ROWS]
            for at, f in self.values:
                self.total[at] += weight @ f(part)
            terms = _terms(self.scheme, part) if self.signs and self.signs[0][0] is None else []
            last, v = None, weight
            for z, at, f in self.signs:
                if z is not None and z != last:
                    block = 1 << z + 1
                    last, v = z, weight * ((part & block - 1) - block * (part >> z & 1))
                # sums of a block stay exact in doubles, whose products run on vector units, while weights are small
                small = int(np.abs(v).max(initial=0)) < 1 << 40
                bits = f(part, terms) & 1
                odd = np.rint(v.astype(np.float64) @ bits.astype(np.float64)).astype(np.int64) if small else v @ bits.astype(np.int64)
                self.total[at] += int(v.sum()) - 2 * odd

    def counters(self) -> np.ndarray:
        return self.total
