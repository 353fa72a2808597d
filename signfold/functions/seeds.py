"""Seeds from one integer mixer, the same on every run and in every engine."""

from __future__ import annotations

import zlib
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from .schemes import PRIME, WORD_BITS, Poly, Scheme

_M = 2**64 - 1
#: A sketch's seeds are broadcast; more than this many are refused.
MOST_SEEDS = 1_000_000
COLUMNS = "grp int, copy int, s0 int, a bigint, b bigint, q array<bigint>, low int, zmask bigint"


def mixed(x: int) -> int:
    """One step of the public splitmix generator."""
    x = (x + 0x9E3779B97F4A7C15) & _M
    x = (x ^ (x >> 30)) * 0xBF58476D1CE4E5B9 & _M
    x = (x ^ (x >> 27)) * 0x94D049BB133111EB & _M
    return x ^ (x >> 31)


def derived(scheme: Scheme, seed: dict) -> dict:
    """seed with what sums need of it: low, the number of trailing zeros of a (n + 1 if a is 0, a bit
    that no end of an interval reaches), and zmask, whose bit k is the parity of zero pairs of a among pairs below k."""
    a, z, parity = seed["a"], 0, 0
    low = (a & -a).bit_length() - 1 if a else scheme.n + 1
    for k in range(scheme.n // 2 + 1):
        z |= parity << k
        parity ^= (a >> 2 * k & 3) == 0
    return seed | {"low": low, "zmask": z}


def make_seeds(scheme: Scheme, s1: int, s2: int, seed: int = 1) -> list[dict]:
    """Seeds of s2 groups of s1 copies. A relation's pair shares them; other copies are independent."""
    if s1 * s2 > MOST_SEEDS:
        raise ValueError(f"{s1 * s2} seeds; at most {MOST_SEEDS} are broadcast")
    out = []
    for grp in range(s2):
        for copy in range(s1):
            start = mixed(mixed(seed) ^ (zlib.crc32(scheme.name.encode()) << 32) ^ (grp << 20 | copy))
            draw = lambda k, start=start: mixed(start ^ mixed(k + 1))
            words = [draw(10 + k) % PRIME if isinstance(scheme, Poly) else draw(10 + k) & ((1 << min(scheme.n, 62)) - 1 if scheme.name.startswith("power") else (1 << 62) - 1 if scheme.name == "toeplitz2" else (1 << WORD_BITS) - 1) for k in range(scheme.seed_words())]
            row = {"grp": grp, "copy": copy, "s0": draw(0) & 1, "a": draw(1) & scheme.mask, "b": draw(2) & scheme.mask, "q": words}
            out.append(derived(scheme, row))
    return out


def seeds_frame(spark: SparkSession, seeds: Sequence[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(s[c.split(" ")[0]] for c in COLUMNS.split(", ")) for s in seeds], COLUMNS)


def seeds_sql(seeds: Sequence[dict]) -> str:
    """The seeds as DuckDB rows (grp, copy, s0, a, b, q, low, zmask)."""
    row = lambda s: f"({s['grp']}, {s['copy']}, {s['s0']}, {s['a']}::BIGINT, {s['b']}::BIGINT, {s['q']}::BIGINT[], {s['low']}, {s['zmask']}::BIGINT)"
    return "VALUES " + ", ".join(map(row, seeds))


def fingerprint(scheme: Scheme, seeds: Sequence[dict]) -> str:
    """Sketches may be combined only if this agrees."""
    said = repr([(s["grp"], s["copy"], s["s0"], s["a"], s["b"], s["q"]) for s in seeds])
    return f"{scheme.name}-{scheme.n}-{zlib.crc32(said.encode()):08x}"
