"""Covers and sums against visiting every point."""

import itertools

import pytest
from pyspark.sql import functions as F

from signfold.functions import dyadic as D
from signfold.functions import rangesum as R
from signfold.functions.schemes import SCHEMES
from signfold.functions.seeds import derived, make_seeds, seeds_frame
from signfold.operators.sketch import sketch_intervals


def intervals(spark, n):
    return spark.createDataFrame([(a, b) for a in range(1 << n) for b in range(a, 1 << n)], "lo long, hi long")


@pytest.mark.parametrize("n", [1, 2, 5, 6])
def test_covers_are_least_and_agree(spark, n):
    rows = intervals(spark, n).select("lo", "hi", D.dyadic_cover("lo", "hi", n).alias("c"), D.cut_cover("lo", "hi", n).alias("k"), D.quaternary_cover("lo", "hi", n + n % 2).alias("q")).collect()
    for r in rows:
        want = D.python_cover(r["lo"], r["hi"], n)
        assert sorted((b["level"], b["q"]) for b in r["c"]) == sorted(want)
        if (r["lo"], r["hi"]) != (0, (1 << n) - 1):  # from its cut-point the whole domain falls into two halves or one
            assert sorted((b["level"], b["q"]) for b in r["k"]) == sorted(want)
        points = sorted(p for b in r["q"] for p in range(b["q"] << b["level"], b["q"] + 1 << b["level"]))
        assert points == list(range(r["lo"], r["hi"] + 1)) and all(b["level"] % 2 == 0 for b in r["q"])
        if n >= 2:
            assert len(want) <= 2 * (n - 1)


def test_greedy_cover_is_the_same():
    for lo, hi in itertools.combinations_with_replacement(range(64), 2):
        assert sorted(D.greedy_cover(lo, hi, 6)) == sorted(D.python_cover(lo, hi, 6))


def test_worked_cover_and_ancestors(spark):
    row = spark.range(1).select(D.dyadic_cover(F.lit(100), F.lit(200), 8).alias("c"), D.cut_point(F.lit(100).cast("long"), F.lit(200).cast("long")).alias("p"), D.ancestors(F.lit(8).cast("long"), 4).alias("a")).first()
    blocks = sorted((b["q"] << b["level"], (b["q"] + 1) << b["level"]) for b in row["c"])
    assert blocks == [(100, 104), (104, 112), (112, 128), (128, 192), (192, 200), (200, 201)]
    assert row["p"] == 128 and [1 << a["level"] for a in row["a"]] == [1, 2, 4, 8, 16]


@pytest.mark.parametrize("name", ["linear3", "linear2", "pairor3", "toeplitz2"])
@pytest.mark.parametrize("form", ["closed", "cover", "scan"])
def test_sums_for_all_intervals(spark, name, form):
    n = 4
    scheme = SCHEMES[name](n)
    if form == "scan" and name == "pairor3":
        return
    masks = range(1 << n)
    seeds = [derived(scheme, {"grp": s0, "copy": a, "s0": s0, "a": a, "b": 0, "q": [a, s0]}) for s0 in (0, 1) for a in masks]
    rows = intervals(spark, n).crossJoin(seeds_frame(spark, seeds)).select("lo", "hi", "grp", "copy", R.range_sum(scheme, "lo", "hi", form=form).alias("g")).collect()
    signs = {(s["grp"], s["copy"]): [1 - 2 * scheme.python_bit(i, s) for i in range(1 << n)] for s in seeds}
    for r in rows:
        assert r["g"] == sum(signs[r["grp"], r["copy"]][r["lo"] : r["hi"] + 1]), r


def test_worked_sums(spark):
    line, pair = SCHEMES["linear3"](8), SCHEMES["pairor3"](8)
    one = lambda s0: derived(pair, {"grp": s0, "copy": 0, "s0": s0, "a": 184, "b": 0, "q": []})
    df = spark.createDataFrame([(100, 202, 124, 197)], "lo long, hi long, x long, y long").crossJoin(seeds_frame(spark, [one(0), one(1)]))
    got = {r["grp"]: r for r in df.select("grp", R.range_sum(line, "lo", "hi").alias("g"), R.prefix_sum(line, "lo").alias("p"), R.prefix_sum(line, "(hi + 1)").alias("e"), R.range_sum(pair, "x", "y").alias("h")).collect()}
    assert (got[0]["e"], got[0]["p"], got[0]["g"]) == (-5, -4, -1)
    assert (got[0]["h"], got[1]["h"]) == (-12, 12)


def test_uniform_totals_of_pairor3(spark):
    pair = SCHEMES["pairor3"](4)
    seeds = [derived(pair, {"grp": s0, "copy": a, "s0": s0, "a": a, "b": 0, "q": []}) for s0 in (0, 1) for a in range(16)]
    assert {abs(r["g"]) for r in seeds_frame(spark, seeds).select(R.prefix_sum(pair, "16L").alias("g")).collect()} == {4}


def test_quadratic_sums():
    q = SCHEMES["quad7"](6)
    for s in make_seeds(q, 12, 1):
        signs = [1 - 2 * q.python_bit(i, s) for i in range(64)]
        for lo, hi in itertools.combinations_with_replacement(range(64), 2):
            assert R.quad7_range_sum(q, s, lo, hi) == sum(signs[lo : hi + 1])


def test_prime_polynomials_of_two_coefficients():
    for p, c0, c1 in itertools.product((7, 13), range(7), range(7)):
        for g in range(p + 1):
            assert R.poly2_prefix_sum({"q": [c0, c1]}, g, p) == sum(1 - 2 * ((c1 * i + c0) % p & 1) for i in range(g))


def test_degrees_and_refusals(spark):
    top = {k: max(R.degree(SCHEMES[k](6), s) for s in make_seeds(SCHEMES[k](6), 8, 1)) for k in ("linear3", "pairor3", "quad7", "cubic5", "cubic5_int", "poly4")}
    assert (top["linear3"], top["pairor3"], top["quad7"]) == (1, 2, 2) and top["poly4"] > 2 and top["cubic5_int"] > 2
    c = SCHEMES["cubic5"](6)
    df = spark.createDataFrame([(1, 2)], "lo long, hi long")
    with pytest.raises(R.NotRangeSummable):
        sketch_intervals(df, "lo", "hi", c, make_seeds(c, 2, 1))
    with pytest.raises(R.NotRangeSummable):
        sketch_intervals(df, "lo", "hi", c, make_seeds(c, 2, 1), "enumerate")


def test_evaluations_of_the_scan():
    """At the worst end the mean over seeds is near two, at random ends near one."""
    n, seeds = 12, make_seeds(SCHEMES["linear3"](12), 2000, 1)
    count = lambda g: sum(bin(g & ((s["a"] & -s["a"]) * 2 - 1 if s["a"] else (1 << n) - 1)).count("1") for s in seeds) / len(seeds)
    assert abs(count((1 << n) - 1) - 2) < 0.1
    assert abs(sum(count(g) for g in range(0, 1 << n, 97)) / len(range(0, 1 << n, 97)) - 1) < 0.1


@pytest.mark.parametrize("rows", [[], [(0, 15)], [(3, 3), (None, 4), (5, 2), (-1, 3), (2, 16), (0, 0)]])
def test_edges_are_left_out(spark, rows):
    pair = SCHEMES["pairor3"](4)
    seeds = make_seeds(pair, 2, 1)
    df = spark.createDataFrame(rows, "lo long, hi long")
    good = [(a, b) for a, b in rows if a is not None and 0 <= a <= b < 16]
    want = {s["copy"]: sum(1 - 2 * pair.python_bit(i, s) for a, b in good for i in range(a, b + 1)) for s in seeds}
    for method in ("range_sum", "prefix_sum", "cover_sum", "cover_fused", "enumerate"):
        got = {r["copy"]: r["x"] for r in sketch_intervals(df, "lo", "hi", pair, seeds, method).collect()}
        assert got == (want if good else {}), method


def test_field_cubes_are_quadratic_and_so_summable():
    for name in ("cubic5", "quad7", "pairor3", "linear3"):
        scheme = SCHEMES[name](6)
        for s in make_seeds(scheme, 6, 1):
            assert R.degree(scheme, s) <= 2
            signs = [1 - 2 * scheme.python_bit(i, s) for i in range(64)]
            for lo, hi in itertools.combinations_with_replacement(range(0, 64, 3), 2):
                assert R.quadratic_range_sum(scheme, s, lo, hi) == sum(signs[lo : hi + 1])
