"""Large totals, sizes and odd times, by small tables that make them."""

from datetime import datetime, timedelta

import duckdb
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from signfold.functions.seeds import make_seeds
from signfold.llm import piece_sampling
from signfold.llm.queries import tokenizer_path
from signfold.operators import sketch, variance
from signfold.plans import experiments, queries
from signfold.plans import workloads as W
from signfold.plans.queries import ORACLES, QUERIES, scheme_of


def vector(spark, rows):
    return spark.createDataFrame(rows, "key long, w long")


def test_a_total_beyond_a_bigint_is_given_whole(spark, small, monkeypatch):
    r, s = [(k, 3000 + k) for k in range(32)], [(k, 200_000 + k) for k in range(32)]
    monkeypatch.setattr(queries, "_small", lambda spark, d, k: vector(spark, r if k == "suppkey" else s))
    w, v = dict(r), dict(s)
    want = sum(w[i] * w[j] * v[k] * v[i ^ j ^ k] for i in w for j in w if i != j for k in w if k not in (i, j))
    assert want > 1 << 63
    assert int(QUERIES["var_linear3_small"](spark, small).first()["extra"]) == want


def test_products_of_counts_may_outgrow_a_bigint(spark):
    r, s = vector(spark, [(1, 10**6), (2, 10**6)]), vector(spark, [(4, 10**6), (7, 10**6)])
    assert int(variance.variance_three_wise_extra(r, s, False, 4, wide=True).first()["extra"]) == 4 * 10**24
    assert int(variance.variance_three_wise_extra(r, s, True, 4, wide=True).first()["extra"]) == 4 * 10**24 * (1 - 2 * (sum(((k | k >> 1) & 5).bit_count() for k in (1, 2, 4, 7)) % 2))


def test_sizes_by_words_may_outgrow_a_bigint(spark, small, monkeypatch):
    size = 10**15
    monkeypatch.setattr(experiments.spatial, "exact_overlap", lambda a, b: spark.createDataFrame([(size,)], "size long"))
    p = lambda a, b, scheme, *rest: spark.createDataFrame([(0, c, 2 * size + (3 if scheme.name == "pairor3" else 6)) for c in range(40_960)], "grp int, copy int, p long").withColumn("p", F.col("p").cast(sketch.WIDE))
    monkeypatch.setattr(experiments.spatial, "half_products", p)
    rows = QUERIES["spatial_errors_shipq_lead"](spark, small).collect()
    assert len(rows) == 5 and all(r["ratio"] == 2 and r["pairor3"] == 3 / (2 * size) for r in rows)


def test_gaps_of_sessions_are_between_whole_seconds(spark, tmp_path):
    """Steps of three hours and up to half a second more keep a session, three hours and a second end it."""
    start = datetime(2024, 1, 2)
    at = {1: (0.1, 10_800.7, 30_000), 2: (0.9, 10_801.1, 40_000.2), 3: (5, 10_805, 50_000), 4: (7, 10_808, 60_000), 5: (7.9, 10_808.1, 70_000), 6: (0, 200_000)}
    rows = [(u, start + timedelta(seconds=t), "view") for u, times in at.items() for t in times]
    spark.createDataFrame(rows, "user_id long, ts timestamp, event_type string").write.parquet(str(tmp_path / "events.parquet"))
    s = scheme_of("pairor3", W.SECOND)
    want = sketch.sketch_intervals(W.sessions(spark, str(tmp_path)), "lo", "hi", s, make_seeds(s, 4, 1))
    assert sorted(QUERIES["stream_sessions_intervals"](spark, str(tmp_path)).collect()) == sorted(want.collect())


@pytest.mark.parametrize("name", "approx_rangesum approx_ratio_curve copies_plan dyadic_levels oa_linear3 pair_parity_counts rao_bounds seed_sizes string_bits table_extremes xor_and_degree xor_and_degree_all".split())
def test_a_given_table_is_read(spark, small, tmp_path, name):
    """Without tables there is no result; with them it is the SQL's."""
    with pytest.raises(AnalysisException):
        QUERIES[name](spark, str(tmp_path)).collect()
    con = duckdb.connect()
    for t in ("lineitem", "orders", "supplier"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    df, said = QUERIES[name](spark, small), con.execute(ORACLES[name])
    names = [c[0] for c in said.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(map(tuple, df.select(*names).collect())) == sorted(said.fetchall())


@pytest.mark.parametrize("keys", [[7], [1, 2, 4, 8, 16, 32], [69], [-3, None, 12], [64], [None], []])
def test_degrees_are_the_forms_own_on_any_keys(spark, tmp_path, keys):
    """Terms in the bits that the keys have: points without a key don't make terms that no form has."""
    spark.createDataFrame([(k,) for k in keys], "l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    span, want = 0, {}
    for k in keys:
        span |= (k or 0) & 63
    masks = [m for m in range(64) if m & span == m]
    for name in ("linear3", "pairor3", "quad7", "cubic5", "cubic5_int", "poly4"):
        scheme = scheme_of(name, 6)
        tables = [{k: scheme.python_bit(k, s) & 1 for k in masks} for s in make_seeds(scheme, 8, 1)]
        want[name] = max(m.bit_count() for t in tables for m in masks if not m or sum(t[k] for k in masks if k & m == k) % 2)
        want[name] = want[name] if any(k is not None for k in keys) else None
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    got = {r["scheme"]: r["degree"] for r in QUERIES["xor_and_degree_all"](spark, str(tmp_path)).collect()}
    assert got == want and dict(con.execute(ORACLES["xor_and_degree_all"]).fetchall()) == want


def test_sets_of_all_texts_are_weighed_together(monkeypatch):
    """The numbers that place sets are made by batch, not by text, and a text's samples don't depend on the others."""
    t = piece_sampling.Lattices(piece_sampling.Pieces(tokenizer_path("piece_bpe_32k.model")), 1_000_000)
    texts, p, calls = [f"some words {k} and a few others" for k in range(200)] + ["", None, "x"], piece_sampling.Sampling(k=2), []
    steps = piece_sampling._steps01
    monkeypatch.setattr(piece_sampling, "_steps01", lambda *a: calls.append(1) or steps(*a))
    together = list(piece_sampling.sample_texts(texts, list(range(len(texts))), t, p))
    assert len(calls) < 100
    alone = [next(iter(piece_sampling.sample_texts([x], [k], t, p))) for k, x in enumerate(texts)]
    seen = lambda of: [(ids.tolist(), f.log, f.perturbed, f.inclusion) for ids, f in of]
    assert list(map(seen, together)) == list(map(seen, alone))
