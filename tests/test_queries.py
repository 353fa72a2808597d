"""Registered queries against their SQL, on the smallest tables."""

from collections import Counter

import duckdb
import pytest

import __spark_entry__ as entry
from signfold.plans.queries import ORACLES, PAIRS, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One or two of each kind; all are run with their SQL by the driver.
CHOSEN = [
    "exact_join_lineitem_orders", "exact_overlap_shipq_lead", "gen_cubic5", "gen_quad7", "gen_tab4", "gen_poly4", "sketch_points_partkey", "rollup_counters", "cube_counters",
    "rangesum_pairor3_digits", "rangesum_linear3_cover", "rangesum_quad7", "joinsize_pairor3_lineitem_orders", "estimate_median10", "pointinterval_pairor3_shipq_orderday", "map_intervals", "mapped_estimate", "mapped_ratio_shipq_orderday",
    "min_cover", "quaternary_cover", "cut_cover", "cut_points", "var_pairor3_small", "var_fourwise_partkey_self", "spatial_pairor3_shipq_span", "spatial_dyadic_map_shipq_span", "histogram_orderday", "select2d_pairor3_middle", "zipf_exact_1",
    "interval_join_dyadic", "asof_events", "asof_events_sliced", "window_moving_sketch", "sql_xi_udf", "sql_rangesum_udf", "udtf_cover_lateral", "stream_running", "stream_tumbling", "stream_array_state",
    "zipf_selfjoin_0", "zipf_errors_1", "scheme_compare", "spatial_errors_few_words_lead_span", "region_errors_1", "table_extremes", "approx_rangesum", "zipf_datasource", "stream_sessions_intervals",
    "select2d_dyadic_map_middle", "flagship_overlap", "joinsize_cubic5_lineitem_supplier", "histogram_partkey", "count_min_selfjoin", "pivot_of_estimates", "map_of_estimates", "xor_and_degree_all",
]


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_its_sql(spark, duck, small, name):
    df = QUERIES[name](spark, small)
    got = Counter(tuple(map(repr, (r[c] for c in sorted(df.columns)))) for r in df.collect())
    said = duck.execute(ORACLES[name])
    names = [x[0] for x in said.description]
    order = [names.index(c) for c in sorted(names)]
    assert sorted(names) == sorted(df.columns)
    assert got == Counter(tuple(map(repr, (r[k] for k in order))) for r in said.fetchall())


def test_queries_without_sql(spark, small):
    """The sweep of memory is the one of few words, which has SQL, with other sizes; histograms have tests."""
    lacking = {k for k in QUERIES if k not in ORACLES}
    assert lacking == {"histogram_built", "histogram_optimal", *(f"spatial_errors_{a}_{b}" for a, b in PAIRS)}
    rows = QUERIES["spatial_errors_shipq_span"](spark, small).collect()
    assert sorted(r["words"] for r in rows) == [4096, 8192, 16384, 24576, 40960]
    least = max(rows, key=lambda r: r["words"])
    assert least["pairor3"] < 0.2 and all(r["families"] == 40960 // r["words"] for r in rows)


def test_entry(spark):
    row = entry.entry(spark).first()
    assert row["exact"] > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_extremes(spark, small):
    """Mapping against direct sketches: less for large and skewed, more for large and uniform, most for small and uniform."""
    got = {(r["intervals"], r["points"]): r["ratio"] for r in QUERIES["table_extremes"](spark, small).collect()}
    assert got["large", "skewed"] < 1 < 2 < got["large", "uniform"] < got["small", "uniform"]
    assert got["large", "skewed"] < got["small", "skewed"] < got["small", "uniform"]
