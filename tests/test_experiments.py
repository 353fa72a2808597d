"""Kernels and engines, what the experiments show, and that the bench runs what it counts."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import bench
from signfold.functions import kernels
from signfold.functions.encode import valid_intervals, valid_points
from signfold.functions.rangesum import NotRangeSummable
from signfold.functions.schemes import FIELD, SCHEMES, Power, field_multiply
from signfold.functions.seeds import make_seeds
from signfold.operators import extras, mapped, relops, selectivity, sketch
from signfold.plans import experiments as E
from signfold.plans import workloads as W
from signfold.plans.queries import QUERIES

random.seed(11)
NAMES = [("linear3", 14), ("linear2", 12), ("pairor3", 14), ("cubic5", 12), ("cubic5_int", 12), ("power3", 10), ("quad7", 12), ("and3", 8), ("poly2", 30), ("poly4", 30), ("toeplitz2", 12), ("tab2", 16), ("tab2_16", 16), ("tab4", 30)]


def as_map(df):
    return {(r["grp"], r["copy"]): r["x"] for r in df.collect()}


@pytest.mark.parametrize("name,n", NAMES)
def test_kernels_equal_plain_integers(name, n):
    scheme = SCHEMES[name](n)
    seeds = make_seeds(scheme, 35, 2) if not name.startswith("tab") else make_seeds(scheme, 3, 1)
    keys = np.array([random.randrange(1 << n) for _ in range(60)])
    w = np.array([random.choice([-7, 0, 1, 5, 1 << 41]) for _ in keys])
    c = kernels.Counters(scheme, seeds, "sign")
    c.add(keys, w)
    c.add(keys[:9], w[:9])
    want = [sum(int(v) * (1 - 2 * (scheme.python_bit(int(k), s) & 1)) for k, v in [*zip(keys, w), *zip(keys[:9], w[:9])]) for s in seeds]
    assert c.counters().tolist() == want
    if not kernels.has_prefix(scheme):  # "and3" and all schemes without a closed form
        with pytest.raises(ValueError):
            kernels.prefix_values(scheme, seeds)
        return
    ends = np.array([0, 1, 1 << n, *(random.randrange((1 << n) + 1) for _ in range(5))])
    c = kernels.Counters(scheme, seeds, "prefix")
    c.add(ends, np.arange(1, len(ends) + 1))
    signs = [np.cumsum([0] + [1 - 2 * (scheme.python_bit(i, s) & 1) for i in range(1 << n)]) for s in seeds]
    assert c.counters().tolist() == [sum((j + 1) * int(g[e]) for j, e in enumerate(ends)) for g in signs]


def test_powers_in_the_field(spark):
    for n in FIELD:
        scheme = Power(n, 3)
        keys = [0, 1, (1 << n) - 1, *(random.randrange(1 << n) for _ in range(12))]
        if n > 30:
            with pytest.raises(ValueError):
                scheme.terms("key")
            continue
        rows = scheme.with_terms(spark.createDataFrame([(k,) for k in keys], "key long"), "key").collect()
        for r in rows:
            square = field_multiply(r["key"], r["key"], n)
            cube = field_multiply(r["key"], square, n)
            assert (r["p3"], r["p5"]) == (cube, field_multiply(cube, square, n))


@pytest.mark.parametrize("name", ["linear3", "pairor3", "cubic5"])
def test_both_engines_give_the_same_counters(spark, name):
    scheme = SCHEMES[name](12)
    seeds = make_seeds(scheme, 40, 4)
    keys = spark.createDataFrame([(random.randrange(1 << 12), random.randrange(-3, 9)) for _ in range(900)] + [(None, 1), (-1, 1), (1 << 12, 1)], "key long, v long")
    a, b = (sketch.sketch_points(keys, "key", scheme, seeds, "v", engine=e) for e in ("sql", "arrays"))
    assert as_map(a) == as_map(b) and len(as_map(a)) == 160
    assert as_map(sketch.sketch_points(keys, "key", scheme, seeds, "v")) == as_map(a)
    assert sketch.sketch_points(keys.limit(0), "key", scheme, seeds, engine="arrays").count() == 0
    if name == "cubic5":
        with pytest.raises(NotRangeSummable):
            sketch.sketch_intervals(keys, "key", "key", scheme, seeds)
        return
    spans = keys.select(F.least("key", F.lit(3000)).alias("lo"), (F.least("key", F.lit(3000)) + F.abs("v")).alias("hi"))
    assert as_map(sketch.sketch_intervals(spans, "lo", "hi", scheme, seeds, engine="sql")) == as_map(sketch.sketch_intervals(spans, "lo", "hi", scheme, seeds, engine="arrays"))


def test_kernels_are_dealt_over_tasks(spark):
    scheme = SCHEMES["pairor3"](12)
    plan = sketch.sketch_points(spark.range(50).withColumnRenamed("id", "key"), "key", scheme, make_seeds(scheme, 200, 1))
    said = plan._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in said and "REPARTITION_BY_NUM" in said


def test_cubes_stay_in_generated_code(spark):
    scheme = SCHEMES["cubic5"](30)
    plan = sketch.sketch_points(spark.range(50).withColumnRenamed("id", "key"), "key", scheme, make_seeds(scheme, 4, 1))
    said = plan._jdf.queryExecution().optimizedPlan().toString()
    assert "lambda" not in said and len(said) < 20_000


def test_values_outside_the_domain_are_left_or_refused(spark):
    points = spark.createDataFrame([(3,), (None,), (99,)], "key long")
    assert valid_points(points, "key", 4).count() == 1
    with pytest.raises(Exception, match="outside the domain"):
        valid_points(points, "key", 4, "refuse").collect()
    spans = spark.createDataFrame([(1, 3), (None, 3), (5, 2)], "lo long, hi long")
    assert valid_intervals(spans, "lo", "hi", 4).count() == 1
    with pytest.raises(Exception, match="outside the domain"):
        valid_intervals(spans, "lo", "hi", 4, "refuse").collect()


def test_errors_by_skew(spark, small):
    """Uniform keys: pairor3 errs least and linear3 most, where ten medians don't help it, as most of its counters
    vanish; elsewhere ten err less than one. The model holds beyond a coefficient of 1."""
    flat = {r["scheme"]: r for r in QUERIES["zipf_errors_0"](spark, small).collect()}
    steep = {r["scheme"]: r for r in QUERIES["zipf_errors_2"](spark, small).collect()}
    assert flat["pairor3"]["one_median"] < flat["cubic5"]["one_median"] < flat["linear3"]["one_median"] / 2
    assert flat["linear3"]["ten_medians"] > 2 * flat["cubic5"]["ten_medians"]
    assert steep["pairor3"]["one_median"] < 3 * steep["pairor3"]["predicted"] and steep["pairor3"]["predicted"] < 3 * steep["pairor3"]["one_median"]
    for rows in (flat, steep):
        assert all(rows[k]["ten_medians"] < rows[k]["one_median"] for k in ("pairor3", "cubic5"))


def test_mapping_errs_more_than_direct_sketches(spark, small):
    few = QUERIES["spatial_errors_few_words_shipq_span"](spark, small).collect()
    assert [r["words"] for r in sorted(few, key=lambda r: r["words"])] == list(E.FEW_WORDS)
    assert sum(r["ratio"] for r in few) / len(few) > 1 and all(abs(r["memory"] - r["ratio"] ** 2) < 1e-9 * r["memory"] for r in few)
    regions = QUERIES["region_errors_0.5"](spark, small).collect()
    mean = {k: sum(r["error"] for r in regions if r["scheme"] == k) / 10 for k in ("pairor3", "dyadic_map")}
    assert mean["pairor3"] < mean["dyadic_map"]


def test_regions_lie_inside_the_grid(spark, small):
    assert len(W.REGIONS) == 10 and all(0 <= x0 < x1 <= 1023 and 0 <= y0 < y1 <= 1023 for _, x0, x1, y0, y1 in W.REGIONS)
    rows = W.region_points(spark, small, 1.0)
    assert rows.count() == W.read(spark, small, "lineitem").count()
    box = rows.agg(F.min("gx"), F.max("gx"), F.min("gy"), F.max("gy")).first()
    assert min(box) >= 0 and max(box) <= 1023


def test_mapped_cells_are_all_pairs_of_ancestors(spark):
    cells = spark.createDataFrame([(3, 5, 2), (3, 6, 1), (12, 0, 4)], "gx long, gy long, w long")
    want = {}
    for x, y, w in [(3, 5, 2), (3, 6, 1), (12, 0, 4)]:
        for i, j in itertools.product(range(5), repeat=2):
            key = ((1 << 4 - i) + (x >> i)) * 32 + (1 << 4 - j) + (y >> j)
            want[key] = want.get(key, 0) + w
    assert {r["key"]: r["w"] for r in selectivity.map_cells(cells, 4).collect()} == want


def brute_buckets(counts, cells, many):
    """Least squared error of `many` buckets, by all ways to cut."""
    best = None
    for cuts in itertools.combinations(range(1, cells), many - 1):
        edges = [0, *cuts, cells]
        cost = sum(sum((c - sum(counts[a:b]) / (b - a)) ** 2 for c in counts[a:b]) for a, b in itertools.pairwise(edges))
        best = cost if best is None else min(best, cost)
    return best


def test_histograms_by_both_strategies(spark, small):
    counts = [5, 5, 1, 1, 9, 9, 9, 0, 0, 4]
    count = lambda lo, hi: float(sum(counts[lo : hi + 1]))
    found = selectivity.build_histogram(count, 0, 9, 4, "optimal")
    cost = sum(sum((c - n / (hi - lo + 1)) ** 2 for c in counts[lo : hi + 1]) for lo, hi, n in found)
    assert abs(cost - brute_buckets(counts, 10, 4)) < 1e-9
    for name in ("histogram_built", "histogram_optimal"):
        rows = sorted(map(tuple, QUERIES[name](spark, small).select("lo", "hi", "estimate").collect()))
        assert rows[0][0] == 0 and rows[-1][1] == 4095 and all(a[1] + 1 == b[0] for a, b in itertools.pairwise(rows)) and len(rows) <= 8
        x = sketch.sketch_points(W.order_days(spark, small), "key", E._P12, E.PS12)
        buckets = spark.createDataFrame([(k, lo, hi) for k, (lo, hi, _) in enumerate(rows)], "bucket long, lo long, hi long")
        want = {r["bucket"]: r["estimate"] for r in sketch.sketch_histogram(x, E._P12, E.PS12, buckets, E.S1).collect()}
        assert all(abs(want[k] - n) < 1e-6 * max(1, abs(n)) for k, (_, _, n) in enumerate(rows))


def test_count_min_is_an_upper_bound(spark, small):
    keys = W.part_keys(spark, small)
    x = extras.count_min(keys, "key", W.KEY, 5, 6)
    exact = sketch.exact_self_join(keys, "key").first()["size"]
    assert extras.count_min_join(x, x).first()["estimate"] >= exact
    assert {r["n"] for r in x.groupBy("copy").agg(F.sum("x").alias("n")).collect()} == {keys.count()}


def test_mapped_vectors_take_weights(spark):
    rows = spark.createDataFrame([(2, 5, 3), (2, 5, 1), (0, 7, 2)], "lo long, hi long, v long")
    got = {r["key"]: r["w"] for r in mapped.interval_vector(rows, "lo", "hi", 3, "v").collect()}
    assert got == {(1 << 2) + 1: 4, (1 << 2) + 2: 4, 1: 2}
    points = {r["key"]: r["w"] for r in mapped.point_vector(rows, "lo", 3, "v").collect()}
    assert points[1] == 6 and points[8 + 2] == 4 and points[8] == 2


@pytest.mark.parametrize("engine", ["arrays", "sql"])
def test_bench_signs_every_key_for_every_seed(spark, engine):
    """Each timed run sketches keys of its own, all of them, for all seeds."""
    scheme, seen = SCHEMES["pairor3"](30), []
    seeds = make_seeds(scheme, 7, 1)
    for run in (0, 1):
        keys = [r["key"] for r in bench.fresh_keys(spark, 500, 30, run).collect()]
        got = as_map(bench.sign_plan(spark, "pairor3", 30, engine, 500, 7, run))
        assert got == {(s["grp"], s["copy"]): sum(1 - 2 * (scheme.python_bit(k, s) & 1) for k in keys) for s in seeds}
        seen.append(set(keys))
    assert len(seen[0]) == 500 and not seen[0] & seen[1]
    built = []
    assert len(bench.timed(lambda run: built.append(run) or spark.range(1), runs=2)) == 2 and built == [0, 1, 2]


def test_quadratic_sums_equal_the_reduction(spark):
    from signfold.functions.rangesum import quad7_range_sum

    scheme = SCHEMES["quad7"](20)
    seeds = make_seeds(scheme, 3, 1)
    spans = [tuple(sorted((random.randrange(1 << 20), random.randrange(1 << 20)))) for _ in range(12)] + [(0, (1 << 20) - 1), (7, 7)]
    got = as_map(sketch.sketch_intervals(spark.createDataFrame(spans, "lo long, hi long"), "lo", "hi", scheme, seeds))
    assert got == {(s["grp"], s["copy"]): sum(quad7_range_sum(scheme, s, lo, hi) for lo, hi in spans) for s in seeds}


def test_range_joins_beyond_their_bounds(spark, monkeypatch):
    """More intervals than a loop broadcasts, and longer ones than bins are made for, are joined all the same."""
    points = spark.createDataFrame([(k * 37 % 4096, f"p{k}") for k in range(300)], "key long, name string")
    spans = [(k * 11 % 4000, min(4095, k * 11 % 4000 + (k * k) % 3900)) for k in range(60)]
    intervals = spark.createDataFrame([(lo, hi, f"i{k}") for k, (lo, hi) in enumerate(spans)], "lo long, hi long, what string")
    want = sorted((k * 37 % 4096, f"p{k}", lo, hi, f"i{j}") for k in range(300) for j, (lo, hi) in enumerate(spans) if lo <= k * 37 % 4096 <= hi)
    monkeypatch.setattr(relops, "LOOP_ROWS", 5)
    monkeypatch.setattr(relops, "MOST_BINS", 3)
    for strategy in ("loop", "bins", "dyadic"):
        assert sorted(map(tuple, relops.interval_join(points, intervals, "key", "lo", "hi", strategy, n=12).collect())) == want
