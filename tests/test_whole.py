"""Workloads are whole: nothing is capped, sampled or left out as tables grow."""

from datetime import date, datetime, timedelta

import duckdb
import pytest
from pyspark.sql import functions as F

from signfold.functions.seeds import make_seeds
from signfold.operators import sketch
from signfold.plans import workloads as W
from signfold.plans.queries import ORACLES, QUERIES, S1, S2, scheme_of


def test_zipf_points_draws_every_line(spark, tmp_path):
    lines = spark.range(120_000).select(F.floor(F.col("id") / 4).alias("l_orderkey"), (F.col("id") * 7919 % 20_000).alias("l_partkey"), (F.col("id") * 31 % 1000).alias("l_suppkey"), (F.col("id") % 4).cast("int").alias("l_linenumber"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    flat = W.zipf_points(spark, str(tmp_path), 0.0).agg(F.count("*").alias("n"), F.count_distinct("key").alias("keys"), F.max("key").alias("last")).first()
    assert flat["n"] == 120_000 and flat["keys"] > 15_000 and flat["last"] > 16_300
    steep = W.zipf_points(spark, str(tmp_path), 2.0)
    assert steep.count() == 120_000 and steep.where("key > 0").count() > 40_000


def signs(scheme, seeds, keys):
    return {(s["grp"], s["copy"]): sum(w * (1 - 2 * scheme.python_bit(k, s)) for k, w in keys.items()) for s in seeds}


@pytest.mark.parametrize("name", ["cubic5", "cubic5_int"])
def test_cubic5_counts_keys_beyond_20_bits(spark, tmp_path, name):
    keys = {5: 1, 9: 3, 1 << 20: 2, (1 << 20) + 77: 1, (1 << 29) + 3: 4}
    rows = [(k, k) for k, w in keys.items() for _ in range(w)]
    spark.createDataFrame(rows, "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    scheme = scheme_of(name, W.KEY)
    seeds = make_seeds(scheme, S1, 2)
    got = {(r["grp"], r["copy"]): r["x"] for r in QUERIES[f"gen_{name}"](spark, str(tmp_path)).collect()}
    assert got == signs(scheme, seeds, dict.fromkeys(keys, 1))


def test_joinsize_cubic5_counts_keys_beyond_20_bits(spark, tmp_path):
    lines, orders = {3: 2, (1 << 20) + 1: 5, (1 << 21) + 9: 4}, {3: 1, (1 << 20) + 1: 1, (1 << 21) + 9: 1}
    spark.createDataFrame([(k,) for k, w in lines.items() for _ in range(w)], "l_orderkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.createDataFrame([(k,) for k in orders], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    scheme = scheme_of("cubic5", W.KEY)
    seeds = make_seeds(scheme, S1, S2)
    x, y = signs(scheme, seeds, lines), signs(scheme, seeds, orders)
    means = sorted(sum(x[g, c] * y[g, c] for c in range(S1)) / S1 for g in range(S2))
    assert QUERIES["joinsize_cubic5_lineitem_orders"](spark, str(tmp_path)).first()["estimate"] == means[S2 // 2]


@pytest.mark.parametrize("strategy", ["dyadic", "bins", "loop"])
def test_interval_join_all_joins_every_span(spark, tmp_path, strategy):
    days = {1: [0, 7, 7, 40], 2: [13, 13], 3: [1, 99], 4: [50, 60], 5: [1, 99, 30]}
    rows = [(c, date(1995, 1, 1) + timedelta(t)) for c, ts in days.items() for t in ts]
    spark.createDataFrame(rows, "o_custkey long, o_orderdate date").write.parquet(f"{tmp_path}/orders.parquet")
    every = [t for ts in days.values() for t in ts]
    want = {(min(ts), max(ts)): sum(min(ts) <= t <= max(ts) for t in every) for ts in days.values()}
    got = QUERIES[f"interval_join_all_{strategy}"](spark, str(tmp_path)).collect()
    assert {(r["lo"], r["hi"]): r["rows"] for r in got} == want and len(got) == len(want)


def test_interval_join_all_equals_its_sql(spark, small):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{small}/orders.parquet'")
    want = sorted(con.execute(ORACLES["interval_join_all_dyadic"]).fetchall())
    assert sorted(tuple(r) for r in QUERIES["interval_join_all_dyadic"](spark, small).select("lo", "hi", "rows").collect()) == want


def test_stream_sessions_are_those_of_the_batch(spark, tmp_path):
    """Files of a chunk out of order in time, and sessions that are open at the end."""
    rows = [(u, datetime(2024, 1, 1) + timedelta(hours=7 * k + u, minutes=11 * (k % 5))) for u in range(6) for k in range(40)]
    rows += [(u, t + timedelta(minutes=50)) for u, t in rows]
    events = spark.createDataFrame([(u, t, "view") for u, t in sorted(rows, key=lambda r: r[1], reverse=True)], "user_id long, ts timestamp_ntz, event_type string")
    events.repartition(3).sortWithinPartitions(F.desc("ts")).write.parquet(f"{tmp_path}/events.parquet")
    scheme = scheme_of("pairor3", W.SECOND)
    want = sketch.sketch_intervals(W.sessions(spark, str(tmp_path)), "lo", "hi", scheme, make_seeds(scheme, 4, 1))
    got = QUERIES["stream_sessions_intervals"](spark, str(tmp_path))
    assert sorted(map(tuple, got.select("grp", "copy", "x").collect())) == sorted(map(tuple, want.select("grp", "copy", "x").collect()))


def test_degrees_of_all_six_schemes(spark, small):
    """By the sum over all inputs below a mask, for each mask: the coefficients of the polynomial."""
    want = {}
    for name in ("linear3", "pairor3", "quad7", "cubic5", "cubic5_int", "poly4"):
        scheme = scheme_of(name, 6)
        for s in make_seeds(scheme, 8, 1):
            table = [scheme.python_bit(k, s) & 1 for k in range(64)]
            wide = [m.bit_count() for m in range(64) if sum(table[k] for k in range(64) if k & m == k) % 2]
            want[name] = max(want.get(name, 0), *wide, 0)
    assert {r["scheme"]: r["degree"] for r in QUERIES["xor_and_degree_all"](spark, small).collect()} == want
    assert want["cubic5"] == 2 and want["cubic5_int"] > 2 and want["poly4"] > 2
