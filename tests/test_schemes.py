"""Independence by running over all seeds, worked examples, and Spark against plain integers."""

import itertools
from collections import Counter

import pytest

from signfold.functions.dialect import DUCK
from signfold.functions.schemes import FIELD, PRIME, SCHEMES, AndOrder, Poly, Power, Tab, field_multiply
from signfold.functions.seeds import derived, fingerprint, make_seeds, seeds_frame, seeds_sql
from signfold.plans.queries import rao_bound


def all_seeds(name, n):
    scheme = SCHEMES[name](n)
    pairs = len(scheme.groups) if isinstance(scheme, AndOrder) else 0
    for s0, a in itertools.product(range(2), range(1 << n)):
        for b in range(1 << n) if name.startswith(("cubic", "power")) else [0]:
            for q in range(1 << pairs):
                yield {"s0": s0, "a": a, "b": b, "q": [q]}


@pytest.mark.parametrize(("name", "n", "k"), [("linear3", 3, 3), ("pairor3", 4, 3), ("cubic5", 3, 5), ("quad7", 3, 7)])
def test_k_wise_independence(name, n, k):
    scheme = SCHEMES[name](n)
    seeds = list(all_seeds(name, n))
    rows = [[scheme.python_bit(i, s) for i in range(1 << n)] for s in seeds]
    for chosen in itertools.islice(itertools.combinations(range(1 << n), min(k, 1 << n)), 40):
        counts = Counter(tuple(r[i] for i in chosen) for r in rows)
        assert set(counts.values()) == {len(seeds) >> len(chosen)}, chosen


def test_linear3_is_not_four_wise():
    scheme = SCHEMES["linear3"](3)
    counts = Counter(tuple(scheme.python_bit(i, s) for i in (0, 1, 2, 3)) for s in all_seeds("linear3", 3))
    assert len(counts) < 16


def test_integer_cube_is_not_four_wise():
    """Truncated integer cubes have index sets whose indexes and cubes both cancel; field cubes have none."""
    n = 4
    cube = {"int": lambda i: i**3 % (1 << n), "field": lambda i: field_multiply(i, field_multiply(i, i, n), n)}
    bad = {k: sum(a ^ b ^ c ^ d == 0 and f(a) ^ f(b) ^ f(c) ^ f(d) == 0 for a, b, c, d in itertools.combinations(range(1 << n), 4)) for k, f in cube.items()}
    assert bad["field"] == 0 < bad["int"]


@pytest.mark.parametrize("n", [4, 8, 12, 14, 20, 30, 32])
def test_field_polynomials_are_irreducible(n):
    def power(x, e):
        out = 1
        while e:
            out, x, e = field_multiply(out, x, n) if e & 1 else out, field_multiply(x, x, n), e >> 1
        return out

    def gcd(a, b):
        while b:
            while a.bit_length() >= b.bit_length() and a:
                a ^= b << (a.bit_length() - b.bit_length())
            a, b = b, a
        return a

    assert power(2, 1 << n) == 2
    for p in (p for p in range(2, n + 1) if n % p == 0 and all(p % k for k in range(2, p))):
        assert gcd(FIELD[n], power(2, 1 << n // p) ^ 2) == 1


def test_worked_generator_examples():
    seed = {"s0": 1, "a": 7469, "b": 346, "q": []}
    assert 2500**3 & 0xFFFF == 37952
    assert SCHEMES["linear3"](16).python_bit(2500, seed) == 0
    assert SCHEMES["cubic5_int"](16).python_bit(2500, seed) == 1
    assert SCHEMES["quad7"](4).python_bit(0b0110, {"s0": 0, "a": 0b1011, "b": 0, "q": [0b101101]}) == 0


def test_seed_sizes():
    assert [SCHEMES[k](32).seed_bits() for k in ("quad7", "cubic5", "linear3", "pairor3")] == [529, 65, 33, 33]
    assert Poly(30, 4).seed_bits() == 2 * Poly(30, 2).seed_bits()


def test_three_wise_array_and_bounds():
    """Eight runs of four columns: linear3 over two bits, an array of strength three with the fewest runs."""
    rows = [[SCHEMES["linear3"](2).python_bit(i, s) for i in range(4)] for s in all_seeds("linear3", 2)]
    assert len(rows) == 8 == rao_bound(4, 2, 3)
    for c in itertools.combinations(range(4), 3):
        assert set(Counter(tuple(r[i] for i in c) for r in rows).values()) == {1}


@pytest.mark.parametrize("name", sorted(SCHEMES))
def test_spark_and_duckdb_agree_with_integers(spark, name):
    import duckdb

    n = 12 if name in ("quad7", "and3", "power3") else 20 if name.startswith(("cubic", "four")) else 30
    scheme = SCHEMES[name](n)
    seeds = make_seeds(scheme, 3, 1)
    keys = [0, 1, 2, 3, 77, 1023, (1 << n) - 1, (1 << n) // 3]
    want = {(k, s["copy"]): 1 - 2 * scheme.python_bit(k, s) for k in keys for s in seeds}
    df = scheme.with_terms(spark.createDataFrame([(k,) for k in keys], "key long"), "key").crossJoin(seeds_frame(spark, seeds))
    assert {(r["key"], r["copy"]): r["s"] for r in df.select("key", "copy", scheme.sign("key").alias("s")).collect()} == want
    inner = f"SELECT * FROM (VALUES {', '.join(f'({k}::BIGINT)' for k in keys)}) t(key)"
    for layer in scheme.terms("key", DUCK):
        inner = f"SELECT *, {', '.join(f'{v} AS {k}' for k, v in layer.items())} FROM ({inner})"
    got = duckdb.sql(f"SELECT key, copy, {scheme.sign_sql('key', '', DUCK)} FROM ({inner}), ({seeds_sql(seeds)}) AS s(grp, copy, s0, a, b, q, low, zmask)").fetchall()
    assert {(k, c): s for k, c, s in got} == want


def test_tables_combine_chunks():
    t = Tab(16, 8, 4)
    assert [x for x, _ in t.lookups] == [(0,), (1,), (0, 1)]
    assert len(Tab(32, 8, 4).lookups) == 9
    assert Poly(30, 2).python_bit(5, {"q": [PRIME - 1, 1]}) == (PRIME - 1 + 5) % PRIME & 1
    assert Power(8, 3).independence == 7


def test_seeds_are_stable_and_told_apart():
    s = SCHEMES["pairor3"](12)
    assert make_seeds(s, 4, 2) == make_seeds(s, 4, 2) != make_seeds(s, 4, 2, seed=2)
    assert fingerprint(s, make_seeds(s, 4, 2)) != fingerprint(s, make_seeds(s, 4, 2, seed=2))
    assert derived(s, {"a": 0, "s0": 0, "b": 0, "q": []})["low"] == 13
    with pytest.raises(ValueError, match="even"):
        SCHEMES["pairor3"](11)
