"""Moments over all seeds, linearity, estimates, spatial joins, stores."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from signfold.functions.schemes import SCHEMES
from signfold.functions.seeds import derived, make_seeds
from signfold.operators import mapped, relops, selectivity, sketch, spatial, variance
from signfold.operators.advise import recommend
from signfold.sources import io

R, S = {0: 3, 1: 1, 5: 2, 9: 4, 14: 1}, {1: 2, 5: 1, 6: 3, 9: 1}


def vector(spark, v):
    return spark.createDataFrame(list(v.items()), "key long, w long")


def counters(scheme, v, seeds):
    return [sum(w * (1 - 2 * scheme.python_bit(k, s)) for k, w in v.items()) for s in seeds]


@pytest.mark.parametrize("name", ["linear3", "pairor3"])
def test_mean_and_variance_over_all_seeds(spark, name):
    scheme = SCHEMES[name](4)
    seeds = [{"s0": s0, "a": a, "b": 0, "q": []} for s0 in (0, 1) for a in range(16)]
    x = [a * b for a, b in zip(counters(scheme, R, seeds), counters(scheme, S, seeds), strict=True)]
    mean = sum(x) / len(x)
    exact = sum(w * S.get(k, 0) for k, w in R.items())
    assert mean == exact
    var = sum(v * v for v in x) / len(x) - mean**2
    assert abs(variance.variance_walsh(scheme, R, S) - var) < 1e-9
    four = variance.variance_fourwise(vector(spark, R), vector(spark, S)).first()[0]
    extra = variance.variance_three_wise_extra(vector(spark, R), vector(spark, S), name == "pairor3", 4).first()[0]
    assert abs(four + extra - var) < 1e-9


def test_uniform_data_has_no_variance():
    flat = dict.fromkeys(range(64), 3)
    assert variance.variance_walsh(SCHEMES["pairor3"](6), flat, flat) == 0
    assert variance.variance_walsh(SCHEMES["linear3"](6), flat, flat) > 0
    model = variance.variance_pairor_model(64 * 9, 64 * 9, 64 * 9, 64 * 81, 192, 192, 3)
    assert model == 0


def test_one_positive_frequency_has_no_extra(spark):
    one, s = {3: 7}, {3: 2}
    assert variance.variance_three_wise_extra(vector(spark, one), vector(spark, s), False, 4).first()[0] == 0


def test_parity_counts():
    assert variance.pair_parity_counts(1) == (40, 24)
    for m in range(1, 6):
        z, y = variance.pair_parity_counts(m)
        assert (z - y, z + y) == (16**m, 64**m)
    n, h = 4, lambda i: ((i | i >> 1) & 1) ^ ((i >> 2 | i >> 3) & 1)
    z = sum(h(i) ^ h(j) ^ h(k) ^ h(i ^ j ^ k) == 0 for i, j, k in itertools.product(range(1 << n), repeat=3))
    assert z == variance.pair_parity_counts(2)[0]


def test_linearity_and_layouts(spark):
    scheme = SCHEMES["pairor3"](8)
    seeds = make_seeds(scheme, 4, 2)
    random.seed(1)
    keys = [random.randrange(256) for _ in range(500)] + [None, -1, 256]
    df = spark.createDataFrame([(k, i % 2) for i, k in enumerate(keys)], "key long, half int")
    whole = {(r["grp"], r["copy"]): r["x"] for r in sketch.sketch_points(df, "key", scheme, seeds).collect()}
    valid = {}
    for k in keys:
        if k is not None and 0 <= k < 256:
            valid[k] = valid.get(k, 0) + 1
    assert list(whole[s["grp"], s["copy"]] for s in seeds) == counters(scheme, valid, seeds)
    halves = [sketch.sketch_points(df.where(f"half = {h}"), "key", scheme, seeds) for h in (0, 1)]
    as_map = lambda d: {(r["grp"], r["copy"]): r["x"] for r in d.collect()}
    assert as_map(sketch.merge(*halves)) == whole
    assert as_map(sketch.subtract(sketch.merge(*halves), halves[1])) == as_map(halves[0])
    for pre in (False, "auto"):
        assert as_map(sketch.sketch_points(df, "key", scheme, seeds, preaggregate=pre)) == whole
    assert as_map(sketch.arrow_sketch_points(df, "key", seeds, scheme)) == whole
    assert sketch.to_arrays(sketch.merge(*halves)).first()["counters"] == [whole[k] for k in sorted(whole)]


def test_estimates_fall_within_deviations(spark):
    scheme, s1 = SCHEMES["pairor3"](8), 64
    seeds = make_seeds(scheme, s1, 5)
    random.seed(2)
    r = {k: random.randrange(1, 9) for k in range(0, 256, 2)}
    s = {k: random.randrange(1, 9) for k in range(0, 256, 3)}
    a, b = (sketch.sketch_points(vector(spark, v), "key", scheme, seeds, "w") for v in (r, s))
    exact = sum(w * s.get(k, 0) for k, w in r.items())
    got = sketch.estimate(a, b, s1).first()[0]
    assert abs(got - exact) < 5 * (variance.variance_walsh(scheme, r, s) / s1) ** 0.5
    # a whole table's pair-or sketch is exact where the other side is uniform over the domain
    flat = sketch.sketch_points(spark.range(256).withColumnRenamed("id", "key"), "key", scheme, seeds)
    assert sketch.estimate(flat, flat, s1).first()[0] == 256


def test_exact_joins(spark):
    random.seed(3)
    spans = [(a, a + random.randrange(9)) for a in (random.randrange(240) for _ in range(200))]
    pts = [random.randrange(256) for _ in range(300)]
    p, i = spark.createDataFrame([(k,) for k in pts], "key long"), spark.createDataFrame(spans, "lo long, hi long")
    want = sum(lo <= k <= hi for k in pts for lo, hi in spans)
    assert sketch.exact_point_interval(p, "key", i, "lo", "hi").first()[0] == want
    assert mapped.exact_mapped_join(p, "key", i, "lo", "hi", 8).first()[0] == want
    assert mapped.mapped_size(p, i, 8).first()[0] == want
    for strategy in ("dyadic", "bins", "loop"):
        assert relops.interval_join(p, i, "key", "lo", "hi", strategy, n=8, width=5).count() == want


def test_spatial_joins(spark):
    random.seed(4)
    make = lambda n: [(a, a + random.randrange(6)) for a in (random.randrange(50) for _ in range(n))]
    x, y = make(40), make(30)
    a, b = (spark.createDataFrame(v, "lo long, hi long") for v in (x, y))
    want = sum(p[0] <= q[1] and q[0] <= p[1] for p in x for q in y)
    assert spatial.exact_overlap(a, b).first()[0] == want
    assert spatial.exact_left_form(a, b).first()[0] == want
    wa, wb = spatial.separate_endpoints(a, b)
    twice = sketch.exact_point_interval(spatial.endpoints(wa), "key", wb, "lo", "hi").first()[0] + sketch.exact_point_interval(spatial.endpoints(wb), "key", wa, "lo", "hi").first()[0]
    assert twice == 2 * want
    scheme = SCHEMES["pairor3"](8)
    seeds = [derived(scheme, {"grp": 0, "copy": k, "s0": k & 1, "a": k >> 1, "b": 0, "q": []}) for k in range(512)]
    assert spatial.estimate_spatial(a, b, scheme, seeds, 8, 512).first()[0] == want  # the mean over every seed


def test_two_dimensions_and_histograms(spark):
    scheme = SCHEMES["pairor3"](4)
    s = lambda order: [derived(scheme, {"grp": 0, "copy": k, "s0": k & 1, "a": order(k), "b": 0, "q": []}) for k in range(1024)]
    first, second = s(lambda k: (k >> 1) & 15), s(lambda k: (k >> 5) & 15)
    pts = spark.createDataFrame([(1, 2), (3, 9), (7, 7), (7, 7), (15, 0)], "gx long, gy long")
    got = selectivity.estimate_rectangle(selectivity.sketch_points_2d(pts, "gx", "gy", scheme, first, second), scheme, first, second, (0, 7, 2, 9), 1024)
    assert got.first()[0] == 4
    data = [5] * 8 + [1] * 8 + [9] * 16
    count = lambda lo, hi: float(sum(data[lo : hi + 1]))
    assert [b[:2] for b in selectivity.build_histogram(count, 0, 31, 3)] == [(0, 7), (8, 15), (16, 31)]
    assert [b[:2] for b in selectivity.build_histogram(count, 0, 31, 3, "optimal")] == [(0, 7), (8, 15), (16, 31)]


def test_sizing_and_advice():
    assert sketch.plan_copies(0.1, 0.05, 100.0, 10.0) == (800, 6)
    assert variance.equivalent_memory(8) == 64 and variance.sketch_words(100, 10) == 1000
    assert variance.approx_trial_ratio(27) < 1 < variance.approx_trial_ratio(28)
    assert recommend(0.5, 20, 4096) == "pairor3" and recommend(3, 2000, 4096) == "dyadic_map" and recommend(2, 2, 4096, 5.0, True) == "linear3"
    q = SCHEMES["quad7"](8)
    seed = make_seeds(q, 1, 1)[0]
    assert abs(variance.approx_range_sum(q, seed, 0, 255, 20000) - sum(1 - 2 * q.python_bit(i, seed) for i in range(256))) < 8


def test_store_refuses_other_seeds(spark, tmp_path):
    scheme = SCHEMES["pairor3"](8)
    seeds = make_seeds(scheme, 2, 1)
    x = sketch.sketch_points(spark.range(50).withColumnRenamed("id", "key"), "key", scheme, seeds)
    path = f"file://{tmp_path}/store"
    io.save_sketch(x, path, "r", scheme, seeds)
    assert sorted(io.load_sketch(spark, path, "r", scheme, seeds).collect()) == sorted(x.collect())
    with pytest.raises(io.NotCombinable):
        io.load_sketch(spark, path, "r", scheme, make_seeds(scheme, 2, 1, seed=9))
    for kind in ("csv", "json", "orc", "parquet"):
        io.write_relation(x, f"file://{tmp_path}/{kind}", kind)
        back = io.read_relation(spark, f"file://{tmp_path}/{kind}", ["grp", "copy", "x"], kind, "grp int, copy int, x long")
        assert sorted(back.collect()) == sorted(x.collect())
    with pytest.raises(ValueError, match="schema"):
        io.read_relation(spark, "x", kind="csv")
    io.noop(x)


def test_plans_stay_native(spark, small):
    from signfold.plans import workloads as W

    scheme = SCHEMES["pairor3"](30)
    lines = W.read(spark, small, "lineitem").where("l_quantity > 25").select(F.col("l_partkey").alias("key"))
    plan = sketch.sketch_points(lines, "key", scheme, make_seeds(scheme, 4, 1))._jdf.queryExecution().toString()
    assert "Python" not in plan and "BroadcastNestedLoopJoin" in plan and "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,25.0)" in plan
    assert "ReadSchema: struct<l_partkey:bigint,l_quantity:double>" in plan and "partial_sum" in plan
