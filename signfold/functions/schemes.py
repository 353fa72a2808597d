"""Generators of ±1 variables of limited independence.

A scheme says what it needs of a key once (terms, computed before any seed is met) and which bits of
a key's terms and a seed decide the sign. The sign is 1 - 2 * (sum of bits mod 2). A seed row is
(s0 0/1, a n-bit mask, b second mask, q further words); each scheme uses what it needs.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .dialect import SPARK, Dialect

#: Irreducible polynomials over two elements, by degree, with the leading bit.
FIELD = {2: 0x7, 3: 0xB, 4: 0x13, 5: 0x25, 6: 0x43, 7: 0x83, 8: 0x11B, 10: 0x409, 12: 0x1009, 14: 0x4021, 16: 0x1002B, 18: 0x40009, 20: 0x100009, 22: 0x400003, 24: 0x100001B, 26: 0x400001B, 28: 0x10000003, 30: 0x40000003, 32: 0x10000008D}
#: Fixed value: the Mersenne prime of the polynomial schemes.
PRIME = 2**31 - 1
WORD_BITS = 32  # bits of table and pair words in q, so that they never reach a sign bit


def field_multiply(x: int, y: int, n: int) -> int:
    r = 0
    for k in range(n):
        r ^= (x << k) if (y >> k) & 1 else 0
    for k in range(2 * n - 2, n - 1, -1):
        r ^= (FIELD[n] << (k - n)) if (r >> k) & 1 else 0
    return r


@dataclass(frozen=True)
class Scheme:
    """n: bits of the domain."""

    n: int
    name = "scheme"
    independence = 0
    summable = False

    def __post_init__(self):
        """Schemes with demands on n check them here."""

    @property
    def mask(self) -> int:
        return (1 << self.n) - 1

    def seed_bits(self) -> int:
        raise NotImplementedError

    def seed_words(self) -> int:
        """Words of q in a seed."""
        return 0

    def terms(self, key: str, d: Dialect = SPARK) -> list[dict[str, str]]:
        """Layers of named expressions over the key; a layer may use the names of layers before it."""
        return []

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        """An integer expression whose parity decides the sign; seed is the prefix of seed columns."""
        raise NotImplementedError

    def python_bit(self, i: int, seed: dict) -> int:
        """The same bit in plain integers, written apart as a check."""
        raise NotImplementedError

    def sign_sql(self, key: str, seed: str = "", d: Dialect = SPARK) -> str:
        return f"(1 - 2 * (({self.bits(key, seed, d)}) & 1))"

    def with_terms(self, df, key: str):
        """df with the terms that bits() wants; what only leads to them is dropped."""
        names, wanted = list(df.columns), self.wanted()
        for layer in self.terms(key):
            df = df.withColumns({k: F.expr(v) for k, v in layer.items()})
        return df if wanted is None else df.select(*names, *wanted)

    def wanted(self) -> list[str] | None:
        """Names of terms that bits() uses, where they aren't all."""
        return None

    def sign(self, key: str, seed: str = "") -> Column:
        return F.expr(self.sign_sql(key, seed))


def _parity(x: int) -> int:
    return bin(x).count("1") & 1


class Linear3(Scheme):
    """Three-wise: parity of index AND mask, and a constant."""

    name, independence, summable = "linear3", 3, True

    def seed_bits(self) -> int:
        return self.n + 1

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        return f"{d.pop(f'({key} & {seed}a)')} + {seed}s0"

    def python_bit(self, i: int, seed: dict) -> int:
        return seed["s0"] ^ _parity(i & seed["a"])


class Linear2(Linear3):
    """Without the constant: two-wise."""

    name, independence = "linear2", 2

    def seed_bits(self) -> int:
        return self.n

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        return d.pop(f"({key} & {seed}a)")

    def python_bit(self, i: int, seed: dict) -> int:
        return _parity(i & seed["a"])


class PairOr3(Scheme):
    """linear3 and a parity of the ORs of neighbouring index bits, which no seed enters."""

    name, independence, summable = "pairor3", 3, True

    def __post_init__(self):
        if self.n % 2:
            raise ValueError("pairs need an even number of bits")

    def seed_bits(self) -> int:
        return self.n + 1

    def terms(self, key: str, d: Dialect = SPARK) -> list[dict[str, str]]:
        odd = int("01" * (self.n // 2), 2)
        return [{"h": d.pop(f"(({key} | {d.shr(key, 1)}) & {d.long(odd)})")}]

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        return f"{d.pop(f'({key} & {seed}a)')} + {seed}s0 + h"

    def python_bit(self, i: int, seed: dict) -> int:
        h = 0
        for k in range(0, self.n, 2):
            h ^= 1 if (i >> k) & 3 else 0
        return seed["s0"] ^ _parity(i & seed["a"]) ^ h


class Power(Scheme):
    """(2k+1)-wise: parities of masks with the odd powers of the index, in the field or as integers."""

    name = "power"

    def __init__(self, n: int, k: int = 2, cube: str = "field"):
        object.__setattr__(self, "n", n)
        object.__setattr__(self, "k", k)
        object.__setattr__(self, "cube", cube)
        object.__setattr__(self, "name", {(2, "field"): "cubic5", (2, "int"): "cubic5_int"}.get((k, cube), f"power{k}" + ("_int" if cube == "int" else "")))
        object.__setattr__(self, "independence", 2 * k + 1 if cube == "field" else 3)

    def seed_bits(self) -> int:
        return self.k * self.n + 1

    def seed_words(self) -> int:
        return max(0, self.k - 2)

    def _lanes(self, x: str, name: str, d: Dialect) -> dict[str, str]:
        """x split into every fourth bit, from bit 0, 1, 2 and 3 on."""
        every = int("0001" * 8, 2)
        return {f"{name}_{k}": f"({x} & {d.long((every << k) & self.mask)})" for k in range(4)}

    def _reduced(self, raw: str, name: str, d: Dialect) -> list[dict[str, str]]:
        """Layers that fold a product's bits beyond the field's onto the low ones until none is left."""
        rest, layers, top = FIELD[self.n] & self.mask, [], 2 * self.n - 2
        while top >= self.n:
            high = d.shr(raw, self.n)
            said = f"({raw} & {d.long(self.mask)})"
            for k in range(self.n):
                if rest >> k & 1:
                    said = d.xor(said, d.shl(high, k) if k else high)
            top = top - self.n + rest.bit_length() - 1
            raw = name if top < self.n else f"{name}_r{len(layers)}"
            layers.append({raw: said})
        return layers

    def _squared(self, x: str, name: str, d: Dialect) -> list[dict[str, str]]:
        """The square of a column, whose lanes are there: products of different lanes cancel in pairs."""
        every = int("0001" * 16, 2) & (1 << 2 * self.n) - 1
        even = f"({d.xor(f'{x}_0 * {x}_0', f'{x}_2 * {x}_2')} & {d.long(every)})"
        odd = f"({d.xor(f'{x}_1 * {x}_1', f'{x}_3 * {x}_3')} & {d.long(every << 2 & (1 << 2 * self.n) - 1)})"
        return [{f"{name}_raw": f"({even} | {odd})"}, *self._reduced(f"{name}_raw", name, d)]

    def _times(self, x: str, y: str, name: str, d: Dialect) -> list[dict[str, str]]:
        """The product of two columns, whose lanes are there. Bits of a lane are four apart and at most eight in
        number, so that a product's sums never reach the next lane and their lowest bits are the
        sums over two elements."""
        parts = []
        for r in range(4):
            said = f"{x}_0 * {y}_{r}"
            for k in range(1, 4):
                said = d.xor(said, f"{x}_{k} * {y}_{(r - k) % 4}")
            parts.append(f"({said} & {d.long(int('0001' * 16, 2) << r & (1 << 2 * self.n) - 1)})")
        return [{f"{name}_raw": "(" + " | ".join(parts) + ")"}, *self._reduced(f"{name}_raw", name, d)]

    def terms(self, key: str, d: Dialect = SPARK) -> list[dict[str, str]]:
        """Odd powers p3, p5... of the key; a layer's names are used several times by the next, so that engines
        keep layers apart and evaluate each once for a key."""
        if self.cube == "int":
            layers, before = [{"p2": f"({key} * {key}) & {d.long(self.mask)}"}], key
            for j in range(1, self.k):
                layers.append({f"p{2 * j + 1}": f"({before} * p2) & {d.long(self.mask)}"})
                before = f"p{2 * j + 1}"
            return layers
        if self.n > 30:
            raise ValueError("products of more than 30 bits don't fit a long")
        layers = [self._lanes(key, "p1", d), *self._squared("p1", "p2", d), self._lanes("p2", "p2", d)]
        for j in range(1, self.k):
            layers += self._times(f"p{2 * j - 1}", "p2", f"p{2 * j + 1}", d)
            if j < self.k - 1:
                layers.append(self._lanes(f"p{2 * j + 1}", f"p{2 * j + 1}", d))
        return layers

    def wanted(self) -> list[str]:
        return [f"p{2 * j + 1}" for j in range(1, self.k)]

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        out = f"{d.pop(f'({key} & {seed}a)')} + {seed}s0"
        for j in range(1, self.k):
            word = f"{seed}b" if j == 1 else d.at(f"{seed}q", j - 2)
            out += f" + {d.pop(f'(p{2 * j + 1} & {word})')}"
        return out

    def python_bit(self, i: int, seed: dict) -> int:
        times = (lambda x, y: x * y & self.mask) if self.cube == "int" else (lambda x, y: field_multiply(x, y, self.n))
        out, power, square = seed["s0"] ^ _parity(i & seed["a"]), i, times(i, i)
        for word in [seed["b"], *seed["q"]][: self.k - 1]:
            power = times(power, square)
            out ^= _parity(power & word)
        return out


def cubic5(n: int) -> Power:
    return Power(n, 2)


def cubic5_int(n: int) -> Power:
    return Power(n, 2, "int")


class AndOrder(Scheme):
    """(2^(t+1) - 1)-wise: parities of masks with all ANDs of up to t index bits; t = 2 is quad7."""

    def __init__(self, n: int, t: int = 2):
        object.__setattr__(self, "n", n)
        object.__setattr__(self, "t", t)
        object.__setattr__(self, "name", {1: "linear3", 2: "quad7"}.get(t, f"and{t}"))
        object.__setattr__(self, "independence", 2 ** (t + 1) - 1)
        object.__setattr__(self, "summable", t <= 2)

    @property
    def groups(self) -> list[tuple[int, ...]]:
        return [c for size in range(2, self.t + 1) for c in combinations(range(self.n), size)]

    def seed_bits(self) -> int:
        return 1 + self.n + len(self.groups)

    def seed_words(self) -> int:
        return -(-len(self.groups) // WORD_BITS)

    def terms(self, key: str, d: Dialect = SPARK) -> list[dict[str, str]]:
        out = {}
        for w in range(self.seed_words()):
            said = []
            for k, group in enumerate(self.groups[w * WORD_BITS : (w + 1) * WORD_BITS]):
                bit = " & ".join(d.shr(key, b) for b in group)
                said.append(d.shl(f"({bit} & {d.long(1)})", k))
            out[f"g{w}"] = " | ".join(said)
        return [out] if out else []

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        own = f"{d.pop(f'({key} & {seed}a)')} + {seed}s0"
        return " + ".join([own] + [d.pop(f"(g{w} & {d.at(f'{seed}q', w)})") for w in range(self.seed_words())])

    def python_bit(self, i: int, seed: dict) -> int:
        out = seed["s0"] ^ _parity(i & seed["a"])
        for k, group in enumerate(self.groups):
            if seed["q"][k // WORD_BITS] >> (k % WORD_BITS) & 1:
                out ^= int(all(i >> b & 1 for b in group))
        return out


def quad7(n: int) -> AndOrder:
    return AndOrder(n, 2)


class Poly(Scheme):
    """k-wise: the low bit of a polynomial with k coefficients over the prime field."""

    def __init__(self, n: int, k: int = 4, mersenne: bool = True):
        if (1 << n) > PRIME:
            raise ValueError("indexes must be below the prime")
        object.__setattr__(self, "n", n)
        object.__setattr__(self, "k", k)
        object.__setattr__(self, "mersenne", mersenne)
        object.__setattr__(self, "name", f"poly{k}")
        object.__setattr__(self, "independence", k)

    def seed_bits(self) -> int:
        return self.k * self.n

    def seed_words(self) -> int:
        return self.k

    def _reduced(self, x: str, d: Dialect) -> str:
        """x mod the prime. Folding the high bits onto the low ones replaces a division."""
        if not self.mersenne:
            return d.mod(x, d.long(PRIME))
        p = d.long(PRIME)
        once = f"(({x} & {p}) + {d.shr(x, 31)})"
        twice = f"(({once} & {p}) + {d.shr(once, 31)})"
        return f"(CASE WHEN {twice} >= {p} THEN {twice} - {p} ELSE {twice} END)"

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        said = d.at(f"{seed}q", self.k - 1)
        for j in range(self.k - 2, -1, -1):
            once = f"({said} * {key} + {d.at(f'{seed}q', j)})"
            # between steps one fold keeps the product small enough; only the last must be exact
            p = d.long(PRIME)
            said = self._reduced(once, d) if j == 0 or not self.mersenne else f"(({once} & {p}) + {d.shr(once, 31)})"
        return said

    def python_bit(self, i: int, seed: dict) -> int:
        return sum(c * pow(i, j, PRIME) for j, c in enumerate(seed["q"][: self.k])) % PRIME & 1


class Toeplitz2(Scheme):
    """Two-wise hashing to m bits by a matrix that is constant along diagonals; the sign is its first bit."""

    def __init__(self, n: int, m: int = 1):
        object.__setattr__(self, "n", n)
        object.__setattr__(self, "m", m)
        object.__setattr__(self, "name", "toeplitz2")
        object.__setattr__(self, "independence", 2)
        object.__setattr__(self, "summable", True)

    def seed_bits(self) -> int:
        return self.n + 2 * self.m - 1

    def seed_words(self) -> int:
        return 2  # the diagonals, and the vector that is added

    def row_bit(self, key: str, seed: str, r: int, d: Dialect = SPARK) -> str:
        row = f"({d.shr(d.at(f'{seed}q', 0), r)} & {d.long(self.mask)})"
        return f"({d.pop(f'({key} & {row})')} + ({d.shr(d.at(f'{seed}q', 1), r)} & 1))"

    def value_sql(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        return " + ".join(f"({1 << r} * ({self.row_bit(key, seed, r, d)} & 1))" for r in range(self.m))

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        return self.row_bit(key, seed, 0, d)

    def python_bit(self, i: int, seed: dict) -> int:
        return _parity(i & seed["q"][0] & self.mask) ^ (seed["q"][1] & 1)


class Tab(Scheme):
    """Table lookups by chunks of the index: three-wise, or four-wise with derived chunks."""

    def __init__(self, n: int, chunk_bits: int = 8, k: int = 3):
        if k not in (3, 4):
            raise ValueError("tables are 3-wise or 4-wise")
        object.__setattr__(self, "n", n)
        object.__setattr__(self, "chunk_bits", chunk_bits)
        object.__setattr__(self, "k", k)
        object.__setattr__(self, "name", "tab2" if k == 3 else "tab4")
        object.__setattr__(self, "independence", k)

    @property
    def lookups(self) -> list[tuple[tuple[int, ...], int]]:
        """(chunks that are summed, most that the sum can be) of each lookup."""
        chunks = -(-self.n // self.chunk_bits)
        own = [(c,) for c in range(chunks)]
        if self.k == 3:
            sums = own
        else:
            while len(own) & (len(own) - 1):
                own.append(())
            def derived(vector: list[tuple[int, ...]]) -> list[tuple[int, ...]]:
                if len(vector) == 1:
                    return vector
                half = len(vector) // 2
                u, v = vector[:half], vector[half:]
                return derived(u) + derived(v) + derived([a + b for a, b in zip(u, v, strict=True)])
            sums = [x for x in derived(own) if x]
        return [(x, len(x) * ((1 << self.chunk_bits) - 1)) for x in sums]

    def _places(self) -> list[int]:
        at, out = 0, []
        for _, most in self.lookups:
            out.append(at)
            at += most // WORD_BITS + 1
        return [*out, at]

    def seed_bits(self) -> int:
        return sum(most + 1 for _, most in self.lookups)

    def seed_words(self) -> int:
        return self._places()[-1]

    def terms(self, key: str, d: Dialect = SPARK) -> list[dict[str, str]]:
        chunk = lambda c: f"({d.shr(key, c * self.chunk_bits)} & {d.long((1 << self.chunk_bits) - 1)})"
        return [{f"c{k}": " + ".join(map(chunk, x)) for k, (x, _) in enumerate(self.lookups)}]

    def bits(self, key: str, seed: str, d: Dialect = SPARK) -> str:
        places = self._places()
        one = lambda k: f"({d.shr(d.at(f'{seed}q', f'{places[k]} + ' + d.shr(f'c{k}', 5)), f'(c{k} & 31)')} & 1)"
        return " + ".join(one(k) for k in range(len(self.lookups)))

    def python_bit(self, i: int, seed: dict) -> int:
        out, places = 0, self._places()
        for k, (x, _) in enumerate(self.lookups):
            v = sum(i >> (c * self.chunk_bits) & ((1 << self.chunk_bits) - 1) for c in x)
            out ^= seed["q"][places[k] + v // WORD_BITS] >> (v % WORD_BITS) & 1
        return out


#: The schemes by name, each over a domain of n bits.
SCHEMES = {
    "linear3": Linear3, "linear2": Linear2, "pairor3": PairOr3, "cubic5": cubic5, "fourwise": cubic5, "cubic5_int": cubic5_int,
    "power3": lambda n: Power(n, 3), "quad7": quad7, "and3": lambda n: AndOrder(n, 3), "poly2": lambda n: Poly(n, 2), "poly4": lambda n: Poly(n, 4), "poly5": lambda n: Poly(n, 5),
    "toeplitz2": Toeplitz2, "tab2": lambda n: Tab(n, 8, 3), "tab2_16": lambda n: Tab(n, 16, 3), "tab4": lambda n: Tab(n, 8, 4),
}
