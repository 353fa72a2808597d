"""Every method, variant, baseline and measure as a query, with the same result as DuckDB SQL.

The SQL takes other routes where it can: intervals are visited point by point, covers are walked
from the left, joins are made.
"""

from __future__ import annotations

from collections.abc import Callable
from decimal import Decimal
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.dialect import DUCK
from ..functions.dyadic import ancestors, cut_cover, cut_point, dyadic_cover, heap_id, prefix_cover, quaternary_cover
from ..functions.encode import valid_points
from ..functions.rangesum import scan_prefix
from ..functions.schemes import SCHEMES, Scheme
from ..functions.seeds import make_seeds, seeds_frame, seeds_sql
from ..operators import mapped, relops, selectivity, sketch, spatial, variance
from . import workloads as W

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

S1, S2 = 16, 3
DAYS = "date_diff('day', DATE '1995-01-01', CAST({} AS DATE))::BIGINT"
ODAY, SDAY = DAYS.format("o_orderdate"), DAYS.format("l_shipdate")
SECONDS = "(date_diff('second', TIMESTAMP '2024-01-01', date_trunc('second', ts)))::BIGINT"

POINTS = {
    "partkey": (W.part_keys, "SELECT l_partkey AS key FROM lineitem", W.KEY),
    "suppkey": (W.supp_keys, "SELECT l_suppkey AS key FROM lineitem", W.KEY),
    "orderkey": (W.line_orders, "SELECT l_orderkey AS key FROM lineitem", W.KEY),
    "orders": (W.order_keys, "SELECT o_orderkey AS key FROM orders", W.KEY),
    "custkey": (W.order_customers, "SELECT o_custkey AS key FROM orders", W.KEY),
    "customers": (W.customers, "SELECT c_custkey AS key FROM customer", W.KEY),
    "parts": (W.parts, "SELECT p_partkey AS key FROM part", W.KEY),
    "suppliers": (W.suppliers, "SELECT s_suppkey AS key FROM supplier", W.KEY),
    "words": (W.text_words, r"SELECT coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS key FROM documents", W.LENGTH),
    "user": (W.users, "SELECT user_id AS key FROM events", W.KEY),
    "orderday": (W.order_days, f"SELECT {ODAY} AS key FROM orders", W.DAY),
    "shipday": (W.ship_days, f"SELECT {SDAY} AS key FROM lineitem", W.DAY),
    "seconds": (W.event_seconds, f"SELECT {SECONDS} AS key FROM events", W.SECOND),
    "n_chars": (W.text_lengths, "SELECT n_chars AS key FROM documents", W.LENGTH),
    "json": (W.json_keys, "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS key FROM events", W.KEY),
    "folded": (W.folded_parts, "SELECT floor(4095.0::DOUBLE * x * x * x * x)::BIGINT AS key FROM (SELECT (l_partkey % 2000)::DOUBLE / 2000.0::DOUBLE AS x FROM lineitem)", W.DAY),
}
INTERVALS = {
    "shipq": (W.ship_windows, f"SELECT {SDAY} AS lo, {SDAY} + l_quantity::BIGINT AS hi FROM lineitem", W.DAY),
    "lead": (W.lead_windows, f"SELECT least({ODAY}, {SDAY}) AS lo, greatest({ODAY}, {SDAY}) AS hi FROM lineitem JOIN orders ON l_orderkey = o_orderkey", W.DAY),
    "span": (W.customer_spans, f"SELECT min({ODAY}) AS lo, max({ODAY}) AS hi FROM orders GROUP BY o_custkey", W.DAY),
    "sess": (W.sessions, f"""SELECT min(t) AS lo, max(t) AS hi FROM (SELECT user_id, t, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS n FROM
        (SELECT user_id, t, CASE WHEN t - lag(t) OVER (PARTITION BY user_id ORDER BY t) > 10800 THEN 1 WHEN lag(t) OVER (PARTITION BY user_id ORDER BY t) IS NULL THEN 1 ELSE 0 END AS new
         FROM (SELECT user_id, {SECONDS} AS t FROM events))) GROUP BY user_id, n""", W.SECOND),
    "lens": (W.length_spans, "SELECT 0::BIGINT AS lo, n_chars AS hi FROM documents", W.LENGTH),
}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def add(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    query(name, sql)(f)


# ---- SQL of sketches, by visiting every point ----


def freq_sql(points: str) -> str:
    return f"SELECT key, count(*)::BIGINT AS w FROM ({points}) GROUP BY key"


def visited_sql(intervals: str) -> str:
    """How many intervals hold each point."""
    return f"""SELECT key, sum(n)::BIGINT AS w FROM (SELECT unnest(generate_series(lo, hi)) AS key, n FROM
      (SELECT lo, hi, count(*) AS n FROM ({intervals}) GROUP BY lo, hi)) GROUP BY key"""


def sketch_sql(vector: str, scheme: Scheme, seeds: list[dict]) -> str:
    """(grp, copy, x) of a vector (key, w)."""
    layers = f"SELECT key, w FROM ({vector})"
    for layer in scheme.terms("key", DUCK):
        layers = f"SELECT *, {', '.join(f'{v} AS {k}' for k, v in layer.items())} FROM ({layers})"
    return f"""SELECT grp, copy, sum(w * {scheme.sign_sql('key', '', DUCK)})::BIGINT AS x
      FROM ({layers}) AS v, ({seeds_sql(seeds)}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY grp, copy"""


def estimate_sql(r: str, s: str, s1: int) -> str:
    return f"""WITH r AS ({r}), s AS ({s}), p AS (SELECT grp, r.x::HUGEINT * s.x::HUGEINT AS p FROM r JOIN s USING (grp, copy)),
      g AS (SELECT grp, sum(p)::HUGEINT::DOUBLE / {float(s1)}::DOUBLE AS average FROM p GROUP BY grp),
      v AS (SELECT list_sort(list(average)) AS v FROM g)
      SELECT (v[(len(v) + 1) // 2] + v[(len(v) + 2) // 2]) / 2.0::DOUBLE AS estimate FROM v"""


def scheme_of(name: str, n: int) -> Scheme:
    return SCHEMES[name](n)


# ---- exact sizes ----

for _name, (_r, _s) in {"lineitem_orders": ("orderkey", "orders"), "orders_customer": ("custkey", "customers"), "lineitem_part": ("partkey", "parts"), "lineitem_supplier": ("suppkey", "suppliers"), "orderday_shipday": ("orderday", "shipday")}.items():
    add(f"exact_join_{_name}", lambda spark, d, r=_r, s=_s: sketch.exact_join_size(POINTS[r][0](spark, d), POINTS[s][0](spark, d), "key", "key"), f"SELECT count(*) AS size FROM ({POINTS[_r][1]}) a JOIN ({POINTS[_s][1]}) b USING (key)")
for _k in ("partkey", "suppkey", "user", "n_chars"):
    add(f"exact_selfjoin_{_k}", lambda spark, d, k=_k: sketch.exact_self_join(POINTS[k][0](spark, d), "key"), f"SELECT sum(w * w)::BIGINT AS size FROM ({freq_sql(POINTS[_k][1])})")
for _i, _p in (("shipq", "orderday"), ("lead", "orderday"), ("shipq", "folded"), ("lead", "folded"), ("sess", "seconds")):
    _count = f"SELECT coalesce(sum(a.w * b.w), 0)::BIGINT AS size FROM ({freq_sql(POINTS[_p][1])}) a JOIN ({visited_sql(INTERVALS[_i][1])}) b USING (key)"
    add(f"exact_point_interval_{_i}_{_p}", lambda spark, d, i=_i, p=_p: sketch.exact_point_interval(POINTS[p][0](spark, d), "key", INTERVALS[i][0](spark, d), "lo", "hi"), _count)
    add(f"mapped_exact_join_{_i}_{_p}", lambda spark, d, i=_i, p=_p: mapped.exact_mapped_join(POINTS[p][0](spark, d), "key", INTERVALS[i][0](spark, d), "lo", "hi", INTERVALS[i][2]), _count)
PAIRS = (("shipq", "lead"), ("shipq", "span"), ("lead", "span"))


def overlap_sql(a: str, b: str) -> str:
    g = lambda i: f"SELECT lo, hi, count(*)::BIGINT AS w FROM ({INTERVALS[i][1]}) GROUP BY lo, hi"
    return f"""SELECT ((SELECT sum(w) FROM ({g(a)})) * (SELECT sum(w) FROM ({g(b)}))
      - (SELECT coalesce(sum(x.w * y.w), 0) FROM (SELECT hi, sum(w) AS w FROM ({g(a)}) GROUP BY hi) x JOIN (SELECT lo, sum(w) AS w FROM ({g(b)}) GROUP BY lo) y ON x.hi < y.lo)
      - (SELECT coalesce(sum(x.w * y.w), 0) FROM (SELECT hi, sum(w) AS w FROM ({g(b)}) GROUP BY hi) x JOIN (SELECT lo, sum(w) AS w FROM ({g(a)}) GROUP BY lo) y ON x.hi < y.lo))::BIGINT AS size"""


for _a, _b in PAIRS:
    add(f"exact_overlap_{_a}_{_b}", lambda spark, d, a=_a, b=_b: spatial.exact_overlap(INTERVALS[a][0](spark, d), INTERVALS[b][0](spark, d)), overlap_sql(_a, _b))
add("exact_overlap_left_form", lambda spark, d: spatial.exact_left_form(W.ship_windows(spark, d), W.customer_spans(spark, d)), overlap_sql("shipq", "span"))

# ---- generators: the sum of signs of the distinct keys, for each seed ----

GENERATED = {"linear3": ("partkey", 30), "linear2": ("partkey", 30), "pairor3": ("partkey", 30), "cubic5": ("partkey", 30), "cubic5_int": ("partkey", 30), "power3": ("shipday", 12), "quad7": ("shipday", 12), "and3": ("shipday", 12), "poly2": ("partkey", 30), "poly4": ("partkey", 30), "poly5": ("partkey", 30), "toeplitz2": ("partkey", 30), "tab2": ("partkey", 30), "tab2_16": ("shipday", 12), "tab4": ("partkey", 30)}


def generated(spark, d, name):
    relation, n = GENERATED[name]
    scheme = scheme_of(name, n)
    keys = POINTS[relation][0](spark, d).distinct()
    return sketch.sketch_points(keys, "key", scheme, make_seeds(scheme, 4 if name.startswith("tab") else S1, 2), outside="refuse")


for _name, (_r, _n) in GENERATED.items():
    _scheme = scheme_of(_name, _n)
    _sd = make_seeds(_scheme, 4 if _name.startswith("tab") else S1, 2)
    add(f"gen_{_name}", partial(generated, name=_name), sketch_sql(f"SELECT DISTINCT key, 1::BIGINT AS w FROM ({POINTS[_r][1]})", _scheme, _sd))


@query("gen_toeplitz_bits", "")
def toeplitz_bits(spark, d):
    """Toeplitz hashing to four bits: how many distinct keys fall on each value."""
    from ..functions.schemes import Toeplitz2

    t = Toeplitz2(30, 4)
    keys = W.part_keys(spark, d).distinct().crossJoin(F.broadcast(seeds_frame(spark, make_seeds(t, 2, 1))))
    return keys.groupBy("copy", F.expr(t.value_sql("key", "")).cast("bigint").alias("value")).agg(F.count("*").alias("keys"))


def _toeplitz_sql() -> str:
    from ..functions.schemes import Toeplitz2

    t = Toeplitz2(30, 4)
    return f"SELECT copy, ({t.value_sql('key', '', DUCK)})::BIGINT AS value, count(*) AS keys FROM (SELECT DISTINCT l_partkey AS key FROM lineitem) k, ({seeds_sql(make_seeds(t, 2, 1))}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY copy, value"


ORACLES["gen_toeplitz_bits"] = _toeplitz_sql()

SIZES = ("linear3", "pairor3", "cubic5", "quad7", "poly2", "poly4", "toeplitz2", "tab2", "tab4")
#: For lines' parts, suppliers and orders, the bits of the least domain of whole bytes that holds their keys.
_bytes_sql = " UNION ALL ".join(f"SELECT '{k}' AS relation, 8 * ceil(length(bin(max({c}))) / 8.0)::BIGINT AS n FROM lineitem" for k, c in (("partkey", "l_partkey"), ("suppkey", "l_suppkey"), ("orderkey", "l_orderkey")))


@query("seed_sizes", f"""SELECT relation, n, scheme, CASE scheme WHEN 'linear3' THEN n + 1 WHEN 'pairor3' THEN n + 1 WHEN 'cubic5' THEN 2 * n + 1 WHEN 'quad7' THEN 1 + n + n * (n - 1) // 2 WHEN 'poly2' THEN 2 * n
  WHEN 'poly4' THEN 4 * n WHEN 'toeplitz2' THEN n + 1 WHEN 'tab2' THEN 256 * n // 8 ELSE CASE n // 8 WHEN 1 THEN 256 WHEN 2 THEN 256 * 2 + 511 WHEN 3 THEN 256 * 4 + 511 * 4 ELSE 256 * 4 + 511 * 4 + 1021 END END::BIGINT AS bits
  FROM ({_bytes_sql}), (SELECT unnest({list(SIZES)!r}) AS scheme)""")  # fmt: skip
def seed_sizes(spark, d):
    """Bits of a seed of each scheme over the domains of lines' keys."""
    tops = W.read(spark, d, "lineitem", "l_partkey", "l_suppkey", "l_orderkey").agg(F.max("l_partkey").alias("partkey"), F.max("l_suppkey").alias("suppkey"), F.max("l_orderkey").alias("orderkey")).first().asDict()
    domains = [(k, 8 * -(-max(1, top.bit_length()) // 8)) for k, top in tops.items()]
    return spark.createDataFrame([(k, n, s, scheme_of(s, n).seed_bits()) for k, n in domains for s in SIZES], "relation string, n long, scheme string, bits long")


_runs = "SELECT x, s, c, (bit_count(x & c) + s) % 2 AS bit FROM range(8) a(x), range(2) b(s), (SELECT DISTINCT l_linenumber::BIGINT & 7 AS c FROM lineitem)"


@query("oa_linear3", f"SELECT (p.bit + 2 * q.bit + 4 * r.bit)::BIGINT AS t, count(*) AS runs FROM ({_runs}) p JOIN ({_runs}) q ON p.x = q.x AND p.s = q.s AND p.c < q.c JOIN ({_runs}) r ON r.x = q.x AND r.s = q.s AND q.c < r.c GROUP BY 1")
def oa_linear3(spark, d):
    """The array of all seeds of linear3 over three bits, a column for each line number: in any three columns each
    triple is as frequent."""
    columns = W.read(spark, d, "lineitem", "l_linenumber").select(F.col("l_linenumber").cast("bigint").bitwiseAND(F.lit(7)).alias("c")).distinct()
    signs = F.transform(F.sequence(F.lit(0), F.lit(7)), lambda x: F.bit_count(x.cast("bigint").bitwiseAND(F.col("c"))) % 2)
    cells = columns.select("c", F.posexplode(signs).alias("x", "b")).select("c", "x", F.explode(F.array(F.lit(0), F.lit(1))).alias("s"), "b").withColumn("bit", (F.col("b") + F.col("s")) % 2)
    one = lambda k: cells.select("x", "s", F.col("c").alias(f"c{k}"), F.col("bit").alias(f"b{k}"))
    rows = one(1).join(one(2), ["x", "s"]).join(one(3), ["x", "s"]).where("c1 < c2 and c2 < c3")
    return rows.groupBy((F.col("b1") + 2 * F.col("b2") + 4 * F.col("b3")).cast("bigint").alias("t")).agg(F.count("*").alias("runs"))


def rao_bound(columns: int, symbols: int, strength: int) -> int:
    """Least runs of an orthogonal array."""
    from math import comb

    half = strength // 2
    least = sum(comb(columns, i) * (symbols - 1) ** i for i in range(half + 1))
    return least + (comb(columns - 1, half) * (symbols - 1) ** (half + 1) if strength % 2 else 0)


_widths = " UNION ALL ".join(f"SELECT '{k}' AS relation, count(DISTINCT {c}) AS columns FROM lineitem" for k, c in (("linenumber", "l_linenumber"), ("suppkey", "l_suppkey"), ("partkey", "l_partkey")))


@query("rao_bounds", f"SELECT relation, c AS columns, t AS strength, CASE t WHEN 2 THEN 1 + c WHEN 3 THEN 2 * c WHEN 4 THEN 1 + c + c * (c - 1) // 2 ELSE 1 + c + c * (c - 1) // 2 + (c - 1) * (c - 2) // 2 END AS runs FROM (SELECT relation, columns AS c FROM ({_widths})), range(2, 6) b(t)")
def rao_bounds(spark, d):
    """Least runs of arrays with a column for each distinct key of the lines."""
    lines = W.read(spark, d, "lineitem", "l_linenumber", "l_suppkey", "l_partkey")
    wide = lines.agg(*(F.count_distinct(c).alias(c.removeprefix("l_")) for c in lines.columns)).first().asDict()
    return spark.createDataFrame([(k, c, t, rao_bound(c, 2, t)) for k, c in wide.items() for t in range(2, 6)], "relation string, columns long, strength long, runs long")


# ---- sketches ----

_P, _P12 = scheme_of("pairor3", W.KEY), scheme_of("pairor3", W.DAY)
_L, _L12 = scheme_of("linear3", W.KEY), scheme_of("linear3", W.DAY)
_T12 = scheme_of("toeplitz2", W.DAY)
PS, PS12, LS, LS12, TS12 = (make_seeds(s, S1, S2) for s in (_P, _P12, _L, _L12, _T12))

for _k in ("partkey", "orderkey", "user", "json", "n_chars", "words"):
    add(f"sketch_points_{_k}", lambda spark, d, k=_k: sketch.sketch_points(POINTS[k][0](spark, d), "key", _P, PS), sketch_sql(freq_sql(POINTS[_k][1]), _P, PS))
_part = sketch_sql(freq_sql(POINTS["partkey"][1]), _P, PS)
add("sketch_direct", lambda spark, d: sketch.sketch_points(W.supp_keys(spark, d), "key", _P, PS, preaggregate=False), sketch_sql(freq_sql(POINTS["suppkey"][1]), _P, PS))
add("sketch_auto", lambda spark, d: sketch.sketch_points(W.part_keys(spark, d), "key", _P, PS, preaggregate="auto"), _part)
add("sketch_filtered", lambda spark, d: sketch.sketch_points(W.read(spark, d, "lineitem").where("l_quantity > 25").select(F.col("l_partkey").alias("key")), "key", _P, PS), sketch_sql(freq_sql("SELECT l_partkey AS key FROM lineitem WHERE l_quantity > 25"), _P, PS))
add("sketch_weighted", lambda spark, d: sketch.sketch_points(W.read(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), F.col("l_quantity").cast("bigint").alias("q")), "key", _P, PS, weight="q"), sketch_sql("SELECT l_partkey AS key, sum(l_quantity::BIGINT)::BIGINT AS w FROM lineitem GROUP BY key", _P, PS))


def _halves(spark, d):
    lines = W.part_keys(spark, d)
    return [sketch.sketch_points(lines.where(f"key % 2 = {k}"), "key", _P, PS) for k in (0, 1)]


add("sketch_merge", lambda spark, d: sketch.merge(*_halves(spark, d)), _part)
add("sketch_deletions", lambda spark, d: sketch.subtract(sketch.sketch_points(W.part_keys(spark, d), "key", _P, PS), _halves(spark, d)[1]), sketch_sql(freq_sql("SELECT l_partkey AS key FROM lineitem WHERE l_partkey % 2 = 0"), _P, PS))
add("multiset_difference", lambda spark, d: sketch.subtract(sketch.sketch_points(W.line_orders(spark, d), "key", _P, PS), sketch.sketch_points(W.order_keys(spark, d), "key", _P, PS)), sketch_sql(f"SELECT key, sum(w)::BIGINT AS w FROM ({freq_sql(POINTS['orderkey'][1])} UNION ALL SELECT key, -w FROM ({freq_sql(POINTS['orders'][1])})) GROUP BY key", _P, PS))
add("sketch_array_layout", lambda spark, d: sketch.to_arrays(sketch.sketch_points(W.part_keys(spark, d), "key", _P, PS)).select(F.posexplode("counters").alias("place", "x")), f"SELECT (row_number() OVER (ORDER BY grp, copy) - 1)::INT AS place, x FROM ({_part})")
add("arrow_kernel_sketch", lambda spark, d: sketch.arrow_sketch_points(W.part_keys(spark, d), "key", PS, _P), _part)

_NATION = "SELECT n_regionkey AS region, c_nationkey AS nation, o_custkey AS key FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"


def _by_nation(spark, d):
    orders, cust, nation = W.read(spark, d, "orders", "o_custkey"), W.read(spark, d, "customer", "c_custkey", "c_nationkey"), W.read(spark, d, "nation", "n_nationkey", "n_regionkey")
    rows = orders.join(cust, F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    rows = rows.select(F.col("n_regionkey").alias("region"), F.col("c_nationkey").alias("nation"), F.col("o_custkey").alias("key"))
    return sketch.sketch_points(rows, "key", _P, PS, by=["region", "nation"])


def _grouped_sql(dims: str) -> str:
    f = f"SELECT {dims}key, count(*)::BIGINT AS w FROM ({_NATION}) GROUP BY {dims}key"
    return f"SELECT {dims}grp, copy, sum(w * {_P.sign_sql('key', '', DUCK)})::BIGINT AS x FROM (SELECT *, {_P.terms('key', DUCK)[0]['h']} AS h FROM ({f})) v, ({seeds_sql(PS)}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY {dims}grp, copy"


add("sketch_grouped_by_nation", _by_nation, _grouped_sql("region, nation, "))
_fine = f"SELECT region, nation, 0 AS grouping_id, grp, copy, x FROM ({_grouped_sql('region, nation, ')})"
_region = f"SELECT region, NULL::INT AS nation, 1 AS grouping_id, grp, copy, x FROM ({_grouped_sql('region, ')})"
_all = f"SELECT NULL::INT AS region, NULL::INT AS nation, 3 AS grouping_id, grp, copy, x FROM ({_grouped_sql('')})"
_nation = f"SELECT NULL::INT AS region, nation, 2 AS grouping_id, grp, copy, x FROM ({_grouped_sql('nation, ')})"
add("rollup_counters", lambda spark, d: relops.rollup_counters(_by_nation(spark, d), ["region", "nation"]), f"{_fine} UNION ALL {_region} UNION ALL {_all}")
add("cube_counters", lambda spark, d: relops.rollup_counters(_by_nation(spark, d), ["region", "nation"], "cube"), f"{_fine} UNION ALL {_region} UNION ALL {_nation} UNION ALL {_all}")

# ---- intervals: every form against visiting the points ----

for _label, (_scheme, _seeds, _method) in {
    "linear3_closed": (_L12, LS12, "range_sum"), "linear3_prefix": (_L12, LS12, "prefix_sum"), "linear3_scan": (_L12, LS12[:4], "scan"), "linear3_cover": (_L12, LS12, "cover_sum"), "linear3_cover_fused": (_L12, LS12[:4], "cover_fused"),
    "pairor3_digits": (_P12, PS12, "range_sum"), "pairor3_prefix": (_P12, PS12[:4], "prefix_sum"), "pairor3_cover": (_P12, PS12, "cover_sum"), "pairor3_cover_fused": (_P12, PS12[:4], "cover_fused"), "pairor3_enumerated": (_P12, PS12, "enumerate"), "toeplitz2": (_T12, TS12, "range_sum"),
}.items():
    add(f"rangesum_{_label}", lambda spark, d, s=_scheme, k=_seeds, m=_method: sketch.sketch_intervals(W.ship_windows(spark, d), "lo", "hi", s, k, m), sketch_sql(visited_sql(INTERVALS["shipq"][1]), _scheme, _seeds))
for _i in ("lead", "span", "sess", "lens"):
    _sch = scheme_of("pairor3", INTERVALS[_i][2])
    _sd = make_seeds(_sch, S1, S2)
    add(f"rangesum_pairor3_{_i}", lambda spark, d, i=_i, s=_sch, k=_sd: sketch.sketch_intervals(INTERVALS[i][0](spark, d), "lo", "hi", s, k), sketch_sql(visited_sql(INTERVALS[_i][1]), _sch, _sd))
_C12 = scheme_of("cubic5", W.DAY)
CS12 = make_seeds(_C12, 4, 1)
add("rangesum_cubic5_enumerated", lambda spark, d: sketch.sketch_intervals(W.ship_windows(spark, d), "lo", "hi", _C12, CS12, "enumerate", allow_enumeration=True), sketch_sql(visited_sql(INTERVALS["shipq"][1]), _C12, CS12))
_Q12 = scheme_of("quad7", W.DAY)
QS12 = make_seeds(_Q12, 2, 1)


def rangesum_quad7(spark, d):
    """Sums of quadratic forms over customers' spans, from signed ends, blocks of a size together."""
    return sketch.accumulate_arrays(sketch.signed_ends(W.customer_spans(spark, d), "lo", "hi"), _Q12, QS12, "prefix")


add("rangesum_quad7", rangesum_quad7, sketch_sql(visited_sql(INTERVALS["span"][1]), _Q12, QS12))


def f_evaluations(spark, d):
    """Evaluations of the scan over order days and many seeds: mean and most."""
    seeds = seeds_frame(spark, make_seeds(_L12, 200, 1))
    ends = W.order_days(spark, d).distinct().crossJoin(F.broadcast(seeds)).select(scan_prefix(_L12, F.col("key"))["evaluations"].alias("n"))
    return ends.agg(F.count("*").alias("sums"), F.sum("n").cast("bigint").alias("evaluations"), F.max("n").cast("bigint").alias("most"))


add("f_evaluations", f_evaluations, f"""SELECT count(*) AS sums, sum(n)::BIGINT AS evaluations, max(n)::BIGINT AS most FROM (SELECT bit_count(key & CASE WHEN a = 0 THEN 4095 ELSE ((a & -a) * 2 - 1) & 8191 END)::BIGINT AS n
  FROM (SELECT DISTINCT {ODAY} AS key FROM orders) k, ({seeds_sql(make_seeds(_L12, 200, 1))}) AS s(grp, copy, s0, a, b, q, low, zmask))""")

# ---- estimates ----


def _estimate(spark, d, r, s, scheme, seeds, s1):
    a = sketch.sketch_points(POINTS[r][0](spark, d), "key", scheme, seeds, outside="refuse")
    b = a if r == s else sketch.sketch_points(POINTS[s][0](spark, d), "key", scheme, seeds, outside="refuse")
    return sketch.estimate(a, b, s1)


JOINS = {"lineitem_orders": ("orderkey", "orders"), "orders_customer": ("custkey", "customers"), "lineitem_part": ("partkey", "parts"), "lineitem_supplier": ("suppkey", "suppliers"), "events_self": ("user", "user")}
for _sname in ("pairor3", "cubic5", "linear3"):
    for _name, (_r, _s) in JOINS.items():
        _sch = scheme_of(_sname, W.KEY)
        _sd = make_seeds(_sch, S1, S2)
        _sql = estimate_sql(*(sketch_sql(freq_sql(POINTS[k][1]), _sch, _sd) for k in (_r, _s)), S1)
        add(f"joinsize_{_sname}_{_name}", lambda spark, d, r=_r, s=_s, c=_sch, k=_sd: _estimate(spark, d, r, s, c, k, S1), _sql)
for _label, (_s1, _s2) in {"mean_only": (48, 1), "median10": (16, 10)}.items():
    _sd = make_seeds(_P, _s1, _s2)
    _one = sketch_sql(freq_sql(POINTS["partkey"][1]), _P, _sd)
    add(f"estimate_{_label}", lambda spark, d, k=_sd, s1=_s1: _estimate(spark, d, "partkey", "partkey", _P, k, s1), estimate_sql(_one, _one, _s1))


def _point_interval(spark, d, i, p, scheme, seeds):
    return sketch.estimate(sketch.sketch_points(POINTS[p][0](spark, d), "key", scheme, seeds), sketch.sketch_intervals(INTERVALS[i][0](spark, d), "lo", "hi", scheme, seeds), S1)


for _i, _p in (("shipq", "orderday"), ("lead", "orderday"), ("shipq", "folded"), ("lead", "folded"), ("sess", "seconds")):
    for _sname in ("pairor3", "linear3"):
        _sch = scheme_of(_sname, INTERVALS[_i][2])
        _sd = make_seeds(_sch, S1, S2)
        add(f"pointinterval_{_sname}_{_i}_{_p}", partial(_point_interval, i=_i, p=_p, scheme=_sch, seeds=_sd), estimate_sql(sketch_sql(freq_sql(POINTS[_p][1]), _sch, _sd), sketch_sql(visited_sql(INTERVALS[_i][1]), _sch, _sd), S1))

# ---- mapped domain ----


def cover_rows_sql(intervals: str, n: int) -> str:
    """(lo, hi, w, level, q) of least covers by walking from the left end."""
    return f"""WITH RECURSIVE g AS (SELECT lo, hi, count(*)::BIGINT AS w FROM ({intervals}) GROUP BY lo, hi),
      c AS (SELECT lo, hi, w, lo AS pos, NULL::BIGINT AS level, NULL::BIGINT AS q FROM g
        UNION ALL SELECT lo, hi, w, pos + (1::BIGINT << j), j, pos >> j FROM (SELECT *, least(CASE WHEN pos = 0 THEN {n} ELSE bit_count((pos & -pos) - 1) END, floor(log2(hi - pos + 1))::INT)::BIGINT AS j FROM (SELECT lo, hi, w, pos FROM c WHERE pos <= hi)))
      SELECT lo, hi, w, level, q FROM c WHERE level IS NOT NULL"""


def mapped_points_sql(points: str, n: int) -> str:
    return f"SELECT (1::BIGINT << ({n} - j)) + (key >> j) AS key, sum(w)::BIGINT AS w FROM ({freq_sql(points)}), range(0, {n} + 1) t(j) GROUP BY 1"


def mapped_intervals_sql(intervals: str, n: int) -> str:
    return f"SELECT (1::BIGINT << ({n} - level)) + q AS key, sum(w)::BIGINT AS w FROM ({cover_rows_sql(intervals, n)}) GROUP BY 1"


_M = scheme_of("cubic5", 14)
MS = make_seeds(_M, S1, S2)
_frame = lambda df: df.groupBy("key").agg(F.sum("w").cast("bigint").alias("w"))
add("map_points", lambda spark, d: _frame(mapped.point_vector(W.order_days(spark, d), "key", W.DAY)), mapped_points_sql(POINTS["orderday"][1], W.DAY))
add("map_intervals", lambda spark, d: _frame(mapped.interval_vector(W.ship_windows(spark, d), "lo", "hi", W.DAY)), mapped_intervals_sql(INTERVALS["shipq"][1], W.DAY))
_mp, _mi = sketch_sql(mapped_points_sql(POINTS["orderday"][1], W.DAY), _M, MS), sketch_sql(mapped_intervals_sql(INTERVALS["shipq"][1], W.DAY), _M, MS)
add("mapped_sketch_points", lambda spark, d: mapped.sketch_mapped_points(W.order_days(spark, d), "key", W.DAY, _M, MS), _mp)
add("mapped_sketch_intervals", lambda spark, d: mapped.sketch_mapped_intervals(W.ship_windows(spark, d), "lo", "hi", W.DAY, _M, MS), _mi)
add("mapped_estimate", lambda spark, d: sketch.estimate(mapped.sketch_mapped_points(W.order_days(spark, d), "key", W.DAY, _M, MS), mapped.sketch_mapped_intervals(W.ship_windows(spark, d), "lo", "hi", W.DAY, _M, MS), S1), estimate_sql(_mp, _mi, S1))


def mapped_ratio(spark, d, i, p):
    """Self-join sizes in both domains, and the ratio of the variance bounds."""
    n = W.DAY
    visited = sketch.signed_ends(INTERVALS[i][0](spark, d), "lo", "hi").select("key", (-F.col("w")).alias("w"))
    points = spark.range(1 << n).select(F.col("id").alias("key"))
    held = sketch.prefix_over(points.join(visited, "key", "left").fillna(0, ["w"]), "key", "w", "alive", inclusive=True).where("alive <> 0")
    sj = lambda df, c, name: df.agg(F.sum((F.col(c) * F.col(c)).cast("decimal(38,0)")).cast("double").alias(name))
    out = sj(sketch.frequencies(POINTS[p][0](spark, d), "key"), "w", "points")
    for df, c, name in ((held, "alive", "intervals"), (mapped.point_vector(POINTS[p][0](spark, d), "key", n), "w", "mapped_points"), (mapped.interval_vector(INTERVALS[i][0](spark, d), "lo", "hi", n), "w", "mapped_intervals")):
        out = out.crossJoin(F.broadcast(sj(df, c, name)))
    return out.withColumn("ratio", F.col("mapped_points") / F.col("points") * (F.col("mapped_intervals") / F.col("intervals")))


for _i, _p in (("shipq", "orderday"), ("lead", "orderday"), ("lead", "folded")):
    _f = lambda v: f"(SELECT sum(w::HUGEINT * w)::HUGEINT::DOUBLE FROM ({v}))"
    add(f"mapped_ratio_{_i}_{_p}", partial(mapped_ratio, i=_i, p=_p), f"""SELECT *, mapped_points / points * (mapped_intervals / intervals) AS ratio FROM (SELECT {_f(freq_sql(POINTS[_p][1]))} AS points, {_f(visited_sql(INTERVALS[_i][1]))} AS intervals,
      {_f(mapped_points_sql(POINTS[_p][1], W.DAY))} AS mapped_points, {_f(mapped_intervals_sql(INTERVALS[_i][1], W.DAY))} AS mapped_intervals)""")

# ---- dyadic machinery ----

_rows12 = lambda spark, d: W.ship_windows(spark, d).distinct()
_distinct = f"SELECT DISTINCT lo, hi FROM ({INTERVALS['shipq'][1]})"


def dyadic_levels(spark, d):
    """The blocks of all levels that hold a shipping day, with their lines; days are summed before they multiply."""
    days = sketch.frequencies(valid_points(W.ship_days(spark, d), "key", W.DAY), "key").select(F.inline(ancestors("key", W.DAY)), "w")
    blocks = days.groupBy("level", "q").agg(F.sum("w").alias("rows"))
    shift = lambda c: F.call_function("shiftleft", c, F.col("level"))
    return blocks.select("level", shift(F.col("q")).alias("lo"), (shift(F.col("q") + 1) - 1).alias("hi"), "rows")


add("dyadic_levels", dyadic_levels, f"SELECT level::INT AS level, q * (1::BIGINT << level) AS lo, (q + 1) * (1::BIGINT << level) - 1 AS hi, count(*) AS rows FROM (SELECT level, key // (1::BIGINT << level) AS q FROM ({POINTS['shipday'][1]}) p, range({W.DAY + 1}) a(level) WHERE key BETWEEN 0 AND {(1 << W.DAY) - 1}) GROUP BY level, q")
add("ancestors", lambda spark, d: W.order_days(spark, d).distinct().select("key", F.inline(ancestors("key", W.DAY))), f"SELECT key, j::INT AS level, key >> j AS q FROM (SELECT DISTINCT {ODAY} AS key FROM orders), range(0, 13) t(j)")
add("min_cover", lambda spark, d: _rows12(spark, d).select("lo", "hi", F.inline(dyadic_cover("lo", "hi", W.DAY))), f"SELECT lo, hi, level::INT AS level, q FROM ({cover_rows_sql(_distinct, W.DAY)})")
add("cover_sizes", lambda spark, d: _rows12(spark, d).groupBy(F.size(dyadic_cover("lo", "hi", W.DAY)).cast("bigint").alias("blocks")).agg(F.count("*").alias("intervals")), f"SELECT n AS blocks, count(*) AS intervals FROM (SELECT lo, hi, count(*) AS n FROM ({cover_rows_sql(_distinct, W.DAY)}) GROUP BY lo, hi) GROUP BY n")
add("cut_cover", lambda spark, d: _rows12(spark, d).select("lo", "hi", F.inline(cut_cover("lo", "hi", W.DAY))), f"SELECT lo, hi, level::INT AS level, q FROM ({cover_rows_sql(_distinct, W.DAY)})")
add("quaternary_cover", lambda spark, d: _rows12(spark, d).select("lo", "hi", F.inline(quaternary_cover("lo", "hi", W.DAY))), f"""WITH RECURSIVE g AS ({_distinct}), c AS (SELECT lo, hi, lo AS pos, NULL::BIGINT AS level, NULL::BIGINT AS q FROM g
  UNION ALL SELECT lo, hi, pos + (1::BIGINT << j), j, pos >> j FROM (SELECT *, (least(CASE WHEN pos = 0 THEN 12 ELSE bit_count((pos & -pos) - 1) END, floor(log2(hi - pos + 1))::INT) // 2 * 2)::BIGINT AS j FROM (SELECT lo, hi, pos FROM c WHERE pos <= hi)))
  SELECT lo, hi, level::INT AS level, q FROM c WHERE level IS NOT NULL""")
add("prefix_cover", lambda spark, d: W.order_days(spark, d).distinct().select("key", F.inline(prefix_cover("key", W.DAY))), f"SELECT key, j::INT AS level, (key >> j) - 1 AS q FROM (SELECT DISTINCT {ODAY} AS key FROM orders), range(0, 13) t(j) WHERE (key >> j) & 1 = 1")
add("cut_points", lambda spark, d: _rows12(spark, d).select("lo", "hi", cut_point("lo", "hi").alias("cut")), f"SELECT lo, hi, CASE WHEN lo = 0 THEN 0 ELSE (SELECT arg_max(x, bit_count((x & -x) - 1)) FROM (SELECT unnest(generate_series(lo, hi)) AS x)) END::BIGINT AS cut FROM ({_distinct})")


def cover_partition(spark, d):
    """Blocks and points of the covers, by how far they agree with the intervals' lengths."""
    rows = _rows12(spark, d).withColumn("cover", dyadic_cover("lo", "hi", W.DAY))
    points = F.aggregate("cover", F.lit(0).cast("bigint"), lambda a, x: a + F.call_function("shiftleft", F.lit(1).cast("bigint"), x["level"]))
    return rows.agg(F.count("*").alias("intervals"), F.sum(points).cast("bigint").alias("points"), F.sum(F.col("hi") - F.col("lo") + 1).cast("bigint").alias("lengths"))


add("cover_partition_check", cover_partition, f"SELECT count(*) AS intervals, sum(hi - lo + 1)::BIGINT AS points, sum(hi - lo + 1)::BIGINT AS lengths FROM ({_distinct})")
_trials_sql = "(1000.0::DOUBLE * n * n * (n + 1) * (n + 1) / 4.0::DOUBLE)"


def approx_ratio_curve(spark, d):
    """Prefixes [0, key) of the orders' keys by their bits n: points that enumeration visits by trials of approximate
    counting, for whole domains of n bits (ratio) and for the prefixes (met)."""
    keys = W.order_keys(spark, d).where("key > 0").withColumn("n", F.length(F.bin("key")).cast("bigint"))
    rows = keys.groupBy("n").agg(F.count("*").alias("prefixes"), F.sum("key").alias("visited"))
    n = F.col("n")
    trials = 1000.0 * n * n * (n + 1) * (n + 1) / 4.0
    return rows.select("n", "prefixes", (F.pow(F.lit(2.0), "n") / trials).alias("ratio"), (F.col("visited").cast("double") / (trials * F.col("prefixes"))).alias("met"))


add("approx_ratio_curve", approx_ratio_curve, f"SELECT n, prefixes, pow(2.0, n) / {_trials_sql} AS ratio, visited::DOUBLE / ({_trials_sql} * prefixes) AS met FROM (SELECT length(bin(key))::BIGINT AS n, count(*) AS prefixes, sum(key)::BIGINT AS visited FROM ({POINTS['orders'][1]}) WHERE key > 0 GROUP BY 1)")


def _degrees(names: tuple[str, ...], spanned: bool):
    """Widest term of the schemes' forms over many seeds, in six bits. The forms' values are taken at the lines' part
    keys, and points that no key falls on count as 0; or, if spanned, at all points of the bits that stand in any key,
    which gives the forms' own terms in these bits, whatever keys there are."""

    def found(spark, d):
        keys = W.part_keys(spark, d).select(F.col("key").bitwiseAND(F.lit(63)).alias("key"))
        masks = F.sequence(F.lit(0).cast("bigint"), F.lit(63).cast("bigint"))
        within = lambda m: m.bitwiseAND(F.col("span")) == m
        keys = keys.agg(F.bit_or("key").alias("span")).select("span", F.explode(F.filter(masks, within)).alias("key")) if spanned else keys.distinct().withColumn("span", F.lit(63))
        out = None
        for k in names:
            scheme = scheme_of(k, 6)
            seeds = F.broadcast(seeds_frame(spark, make_seeds(scheme, 8, 1)))
            bits = scheme.with_terms(keys, "key").crossJoin(seeds).select("copy", "key", "span", ((1 - scheme.sign("key")) / 2).cast("bigint").alias("bit"))
            inside = F.filter(masks, lambda m: (m.bitwiseAND(F.col("key")) == F.col("key")) & within(m))
            terms = bits.select("copy", F.explode(inside).alias("m"), "bit").groupBy("copy", "m").agg((F.sum("bit") % 2).alias("coefficient"))
            row = terms.agg(F.max(F.when(F.col("coefficient") == 1, F.bit_count("m")).otherwise(F.lit(0))).cast("bigint").alias("degree")).select(F.lit(k).alias("scheme"), "degree")
            out = row if out is None else out.union(row)
        return out

    return found


def _degrees_sql(names: tuple[str, ...], spanned: bool) -> str:
    """A term stands in a form if the form's values at all points inside the term's variables sum to 1."""
    points = "SELECT DISTINCT key & 63 AS key FROM (SELECT l_partkey AS key FROM lineitem)"
    if spanned:
        points = "SELECT key, span FROM (SELECT bit_or(l_partkey & 63) AS span FROM lineitem), range(0, 64) p(key) WHERE key & span = key"
    one = []
    for k in names:
        scheme = scheme_of(k, 6)
        layers = points
        for layer in scheme.terms("key", DUCK):
            layers = f"SELECT *, {', '.join(f'{v} AS {n}' for n, v in layer.items())} FROM ({layers})"
        bits = f"SELECT copy, key, {'span, ' * spanned}({scheme.bits('key', '', DUCK)}) & 1 AS bit FROM ({layers}) v, ({seeds_sql(make_seeds(scheme, 8, 1))}) AS s(grp, copy, s0, a, b, q, low, zmask)"
        terms = f"SELECT copy, m, sum(bit) % 2 AS coefficient FROM ({bits}), range(0, 64) t(m) WHERE key & m = key{' AND m & span = m' * spanned} GROUP BY copy, m"
        one.append(f"SELECT '{k}' AS scheme, max(CASE WHEN coefficient = 1 THEN bit_count(m) ELSE 0 END)::BIGINT AS degree FROM ({terms})")
    return " UNION ALL ".join(one)


for _label, _names in {"xor_and_degree": ("linear3", "pairor3", "quad7"), "xor_and_degree_all": ("linear3", "pairor3", "quad7", "cubic5", "cubic5_int", "poly4")}.items():
    _spanned = _label == "xor_and_degree_all"
    add(_label, _degrees(_names, _spanned), _degrees_sql(_names, _spanned))


# ---- variances and other measures ----

_MOM = """WITH r AS ({r}), s AS ({s}), j AS (SELECT r.w::HUGEINT * s.w AS p FROM r JOIN s USING (key)) SELECT
  (SELECT sum(w::HUGEINT * w)::HUGEINT::DOUBLE FROM r) AS sj_r, (SELECT sum(w::HUGEINT * w)::HUGEINT::DOUBLE FROM s) AS sj_s, (SELECT sum(p)::HUGEINT::DOUBLE FROM j) AS jn,
  (SELECT sum(p * p)::HUGEINT::DOUBLE FROM j) AS quad, (SELECT sum(w)::DOUBLE FROM r) AS sum_r, (SELECT sum(w)::DOUBLE FROM s) AS sum_s"""
_vec = lambda spark, d, k: sketch.frequencies(POINTS[k][0](spark, d), "key")
for _name, (_r, _s) in {"partkey_self": ("partkey", "partkey"), "lineitem_orders": ("orderkey", "orders"), "orderday_shipday": ("orderday", "shipday")}.items():
    _m = _MOM.format(r=freq_sql(POINTS[_r][1]), s=freq_sql(POINTS[_s][1]))
    add(f"var_fourwise_{_name}", lambda spark, d, r=_r, s=_s: variance.variance_fourwise(_vec(spark, d, r), _vec(spark, d, s)), f"SELECT sj_r * sj_s + jn * jn - 2 * quad AS variance FROM ({_m})")
    add(f"variance_bound_{_name}", lambda spark, d, r=_r, s=_s: variance.variance_bound(_vec(spark, d, r), _vec(spark, d, s)), f"SELECT 2 * sj_r * sj_s AS bound FROM ({_m})")
    _n = POINTS[_r][2]
    _z, _y = variance.pair_parity_counts(_n // 2)
    _share = float(_z - variance.equal_index_counts(_n // 2) - _y) / float(_z - variance.equal_index_counts(_n // 2) + _y)
    add(f"var_pairor3_model_{_name}", lambda spark, d, r=_r, s=_s, n=_n: variance.pairor_model(_vec(spark, d, r), _vec(spark, d, s), n), f"SELECT greatest(0.0::DOUBLE, sj_r * sj_s + jn * jn - 2 * quad + sum_r * sum_r * sum_s * sum_s / {float(1 << _n)!r}::DOUBLE * {_share!r}::DOUBLE) AS variance FROM ({_m})")
    add(f"predicted_error_{_name}", lambda spark, d, r=_r, s=_s: variance.variance_fourwise(_vec(spark, d, r), _vec(spark, d, s)).crossJoin(sketch.exact_join_size(POINTS[r][0](spark, d), POINTS[s][0](spark, d), "key", "key")).select((F.sqrt(F.col("variance") / F.lit(100.0)) / F.col("size").cast("double")).alias("error")), f"SELECT sqrt((sj_r * sj_s + jn * jn - 2 * quad) / 100.0::DOUBLE) / jn AS error FROM ({_m})")
_SMALL = "SELECT key & 31 AS key, count(*)::BIGINT AS w FROM ({}) GROUP BY 1"
_small = lambda spark, d, k: sketch.frequencies(POINTS[k][0](spark, d).select(F.col("key").bitwiseAND(F.lit(31)).alias("key")), "key")


def three_wise_extra(spark, d, signed):
    """BIGINT, as in the SQL, as long as the total fits; a greater one is given in 38 digits, where the SQL fails."""
    total = int(variance.variance_three_wise_extra(_small(spark, d, "suppkey"), _small(spark, d, "custkey"), signed, 6, wide=True).first()["extra"])
    return spark.createDataFrame([(total,)], "extra long") if -(1 << 63) <= total < 1 << 63 else spark.createDataFrame([(Decimal(total),)], f"extra {sketch.WIDE}")


for _label, _signed in (("linear3", False), ("pairor3", True)):
    _h = lambda c: f"bit_count(({c} | ({c} >> 1)) & 21)"
    _sign = f"(1 - 2 * (({_h('i.key')} + {_h('j.key')} + {_h('k.key')} + {_h('l.key')}) & 1))" if _signed else "1"
    add(f"var_{_label}_small", partial(three_wise_extra, signed=_signed), f"""WITH r AS ({_SMALL.format(POINTS['suppkey'][1])}), s AS ({_SMALL.format(POINTS['custkey'][1])})
      SELECT coalesce(sum(i.w::HUGEINT * j.w * k.w * l.w * {_sign}), 0)::BIGINT AS extra FROM r i, r j, s k, s l WHERE i.key <> j.key AND k.key <> i.key AND k.key <> j.key AND l.key = xor(xor(i.key, j.key), k.key)""")


_met = " UNION ALL ".join(f"SELECT DISTINCT {m}::BIGINT AS pairs, (l_orderkey >> {2 * (m - 1)}) & 3 AS g FROM lineitem" for m in range(1, 9))
_or = lambda c: f"({c} <> 0)::BIGINT"


@query("pair_parity_counts", f"""WITH g AS MATERIALIZED ({_met}), c AS (SELECT i.pairs, count(*)::DOUBLE AS n, sum(1 - 2 * (({_or('i.g')} + {_or('j.g')} + {_or('k.g')} + {_or('xor(xor(i.g, j.g), k.g)')}) % 2))::DOUBLE AS more
  FROM g i JOIN g j USING (pairs) JOIN g k USING (pairs) GROUP BY i.pairs), p AS (SELECT pairs, product(n) OVER w AS n, product(more) OVER w AS more FROM c WINDOW w AS (ORDER BY pairs))
  SELECT pairs, ((n + more) / 2)::BIGINT AS z, ((n - more) / 2)::BIGINT AS y FROM p""")
def pair_parity(spark, d):
    """Choices of three indexes by the parity of the four ORs, of indexes whose pairs of bits are those that the lines'
    order keys have in each place; a further pair keeps or turns the parity."""
    place = lambda m: F.call_function("shiftright", F.col("key"), F.lit(2 * (m - 1))).bitwiseAND(F.lit(3)).cast("int")
    met = W.line_orders(spark, d).where("key is not null").agg(*(F.bit_or(F.call_function("shiftleft", F.lit(1), place(m))).alias(str(m)) for m in range(1, 9))).first()
    n, more, out = 1, 1, []
    for m in range(1, 9):
        g = [x for x in range(4) if met[str(m)] >> x & 1]
        signs = [1 - 2 * (sum(x != 0 for x in (i, j, k, i ^ j ^ k)) % 2) for i in g for j in g for k in g]
        n, more = n * len(signs), more * sum(signs)
        out.append((m, (n + more) // 2, (n - more) // 2))
    return spark.createDataFrame(out, "pairs long, z long, y long")


_m = _MOM.format(r=freq_sql(POINTS["suppkey"][1]), s=freq_sql(POINTS["suppliers"][1]))


@query("copies_plan", f"SELECT eps, delta, greatest(1, ceil(8.0::DOUBLE * variance / (eps * eps * mean * mean)))::BIGINT AS s1, ceil(2.0::DOUBLE * ln(1.0::DOUBLE / delta))::BIGINT AS s2 FROM (SELECT sj_r * sj_s + jn * jn - 2 * quad AS variance, jn AS mean FROM ({_m})), (VALUES (0.5::DOUBLE, 0.1::DOUBLE), (0.2, 0.05), (0.1, 0.01)) t(eps, delta)")
def copies_plan(spark, d):
    """Copies for the join of lines and suppliers, by its four-wise variance and its size."""
    r, s = _vec(spark, d, "suppkey"), _vec(spark, d, "suppliers")
    m = variance.moments(r, s).select(*(F.col(c).cast("double").alias(c) for c in ("sj_r", "sj_s", "join", "quad"))).first()
    v = m["sj_r"] * m["sj_s"] + m["join"] * m["join"] - 2 * m["quad"]
    return spark.createDataFrame([(e, x, *sketch.plan_copies(e, x, v, m["join"])) for e, x in ((0.5, 0.1), (0.2, 0.05), (0.1, 0.01))], "eps double, delta double, s1 long, s2 long")


# ---- applications ----

for _a, _b in PAIRS:
    _n = INTERVALS[_a][2] + 2
    for _sname in ("pairor3", "linear3", "dyadic_map"):
        _map = _sname == "dyadic_map"
        _sch = scheme_of("cubic5", 16) if _map else scheme_of(_sname, _n)
        _sd = make_seeds(_sch, S1, S2)
        _wide = {_a: f"SELECT 4 * lo AS lo, 4 * hi + 3 AS hi FROM ({INTERVALS[_a][1]})", _b: f"SELECT 4 * lo + 1 AS lo, 4 * hi + 2 AS hi FROM ({INTERVALS[_b][1]})"}
        _ends = {k: f"SELECT unnest([lo, hi]) AS key FROM ({v})" for k, v in _wide.items()}
        _pt = {k: sketch_sql(mapped_points_sql(v, _n) if _map else freq_sql(v), _sch, _sd) for k, v in _ends.items()}
        _iv = {k: sketch_sql(mapped_intervals_sql(v, _n) if _map else visited_sql(v), _sch, _sd) for k, v in _wide.items()}
        _sql = f"""WITH p AS (SELECT grp, copy, a.x::HUGEINT * b.x AS p FROM ({_pt[_a]}) a JOIN ({_iv[_b]}) b USING (grp, copy) UNION ALL SELECT grp, copy, a.x::HUGEINT * b.x FROM ({_iv[_a]}) a JOIN ({_pt[_b]}) b USING (grp, copy)),
          g AS (SELECT grp, sum(p)::HUGEINT::DOUBLE / {float(S1)}::DOUBLE AS average FROM p GROUP BY grp), v AS (SELECT list_sort(list(average)) AS v FROM g)
          SELECT (v[(len(v) + 1) // 2] + v[(len(v) + 2) // 2]) / 2.0::DOUBLE / 2.0::DOUBLE AS estimate FROM v"""
        add(f"spatial_{_sname}_{_a}_{_b}", lambda spark, d, a=_a, b=_b, c=_sch, k=_sd, n=_n, m="dyadic_map" if _map else "direct": spatial.estimate_spatial(INTERVALS[a][0](spark, d), INTERVALS[b][0](spark, d), c, k, n, S1, m), _sql)

_day_sketch = lambda spark, d: sketch.sketch_points(W.order_days(spark, d), "key", _P12, PS12)
_bucket = lambda lo, hi: sketch_sql(f"SELECT unnest(generate_series({lo}::BIGINT, {hi}::BIGINT)) AS key, 1::BIGINT AS w", _P12, PS12)
_days = sketch_sql(freq_sql(POINTS["orderday"][1]), _P12, PS12)
for _lo, _hi in ((0, 1023), (500, 1499), (1200, 1231)):
    add(f"select1d_{_lo}_{_hi}", lambda spark, d, lo=_lo, hi=_hi: sketch.estimate_selectivity(_day_sketch(spark, d), _P12, PS12, lo, hi, S1), f"SELECT estimate / {float(_hi - _lo + 1)}::DOUBLE AS average_frequency FROM ({estimate_sql(_days, _bucket(_lo, _hi), S1)})")


def _histogram_sql() -> str:
    union = " UNION ALL ".join(f"SELECT {k}::BIGINT AS bucket, {k * 512}::BIGINT AS lo, {k * 512 + 511}::BIGINT AS hi, estimate FROM ({estimate_sql(_days, _bucket(k * 512, k * 512 + 511), S1)})" for k in range(8))
    return union


add("histogram_orderday", lambda spark, d: sketch.sketch_histogram(_day_sketch(spark, d), _P12, PS12, selectivity.equi_width(spark, 0, 4095, 8), S1), _histogram_sql())


_G = scheme_of("pairor3", 10)
GX, GY = make_seeds(_G, S1, S2, seed=21), make_seeds(_G, S1, S2, seed=22)
BOXES = {"quarter": (0, 511, 0, 511), "middle": (400, 700, 300, 800), "strip": (500, 531, 0, 1023)}
_GRID = "SELECT least(greatest(floor((embedding[1]::DOUBLE + 0.5::DOUBLE) / (1.0::DOUBLE / 1024.0::DOUBLE))::BIGINT, 0), 1023) AS gx, least(greatest(floor((embedding[2]::DOUBLE + 0.5::DOUBLE) / (1.0::DOUBLE / 1024.0::DOUBLE))::BIGINT, 0), 1023) AS gy, label FROM embeddings"


def _sketch2d_sql(cells: str) -> str:
    sign = lambda key, p: f"(1 - 2 * ((bit_count({key} & {p}a) + {p}s0 + bit_count(({key} | ({key} >> 1)) & 341)) & 1))"
    seeds = f"SELECT x.grp, x.copy, x.a AS x_a, x.s0 AS x_s0, y.a AS y_a, y.s0 AS y_s0 FROM ({seeds_sql(GX)}) AS x(grp, copy, s0, a, b, q, low, zmask) JOIN ({seeds_sql(GY)}) AS y(grp, copy, s0, a, b, q, low, zmask) ON x.grp = y.grp AND x.copy = y.copy"
    return f"SELECT grp, copy, sum(w * {sign('gx', 'x_')} * {sign('gy', 'y_')})::BIGINT AS x FROM ({cells}), ({seeds}) GROUP BY grp, copy"


_cells = f"SELECT gx, gy, count(*)::BIGINT AS w FROM ({_GRID}) GROUP BY gx, gy"
_rect = lambda b: f"SELECT gx, gy, 1::BIGINT AS w FROM range({b[0]}, {b[1] + 1}) a(gx), range({b[2]}, {b[3] + 1}) c(gy)"
for _k, _box in BOXES.items():
    add(f"select2d_exact_{_k}", lambda spark, d, b=_box: W.embedding_grid(spark, d).where(F.col("gx").between(b[0], b[1]) & F.col("gy").between(b[2], b[3])).agg(F.count("*").alias("rows")), f"SELECT count(*) AS rows FROM ({_GRID}) WHERE gx BETWEEN {_box[0]} AND {_box[1]} AND gy BETWEEN {_box[2]} AND {_box[3]}")
    add(f"select2d_pairor3_{_k}", lambda spark, d, b=_box: selectivity.estimate_rectangle(selectivity.sketch_points_2d(W.embedding_grid(spark, d), "gx", "gy", _G, GX, GY), _G, GX, GY, b, S1), estimate_sql(_sketch2d_sql(_cells), _sketch2d_sql(_rect(_box)), S1))


def select2d_mapped(spark, d, box):
    """The mapping in two dimensions: pairs of ancestors against pairs of cover blocks."""
    m = scheme_of("cubic5", 22)
    seeds = make_seeds(m, S1, S2)
    a = sketch.sketch_points(selectivity.map_points_2d(W.embedding_grid(spark, d), "gx", "gy", 10), "key", m, seeds, "w")
    return sketch.estimate(a, sketch.sketch_points(selectivity.map_rectangle(spark, box, 10), "key", m, seeds, "w"), S1)


def mapped_cells_sql(cells: str, n: int) -> str:
    """Cells (gx, gy, w) as pairs of ancestors."""
    heap = lambda c, j: f"((1::BIGINT << ({n} - {j})) + ({c} >> {j}))"
    return f"SELECT {heap('gx', 'i')} * {1 << (n + 1)} + {heap('gy', 'j')} AS key, sum(w)::BIGINT AS w FROM ({cells}), range(0, {n} + 1) t(i), range(0, {n} + 1) u(j) GROUP BY 1"


def mapped_box_sql(box: tuple[int, int, int, int], n: int) -> str:
    """A rectangle as pairs of blocks of its sides' covers."""
    side = lambda lo, hi: mapped_intervals_sql(f"SELECT {lo}::BIGINT AS lo, {hi}::BIGINT AS hi", n)
    return f"SELECT x.key * {1 << (n + 1)} + y.key AS key, 1::BIGINT AS w FROM ({side(box[0], box[1])}) x, ({side(box[2], box[3])}) y"


_M22 = scheme_of("cubic5", 22)
for _k, _box in BOXES.items():
    _sql = estimate_sql(sketch_sql(mapped_cells_sql(_cells, 10), _M22, make_seeds(_M22, S1, S2)), sketch_sql(mapped_box_sql(_box, 10), _M22, make_seeds(_M22, S1, S2)), S1)
    add(f"select2d_dyadic_map_{_k}", partial(select2d_mapped, box=_box), _sql)
add("select2d_regions", lambda spark, d: W.embedding_grid(spark, d).groupBy("label").agg(F.count("*").alias("rows"), F.min("gx").alias("x0"), F.max("gx").alias("x1"), F.min("gy").alias("y0"), F.max("gy").alias("y1")), f"SELECT label, count(*) AS rows, min(gx) AS x0, max(gx) AS x1, min(gy) AS y0, max(gy) AS y1 FROM ({_GRID}) GROUP BY label")

# ---- relational operators ----

# every span; the order days are summed first, so that pairs are spans by days
_all_sql = f"SELECT lo, hi, sum(w)::BIGINT AS rows FROM (SELECT DISTINCT lo, hi FROM ({INTERVALS['span'][1]})) i JOIN ({freq_sql(POINTS['orderday'][1])}) p ON p.key BETWEEN i.lo AND i.hi GROUP BY lo, hi"


def _interval_join(spark, d, strategy):
    days, spans = sketch.frequencies(W.order_days(spark, d), "key"), W.customer_spans(spark, d).distinct()
    return relops.interval_join(days, spans, "key", "lo", "hi", strategy, n=W.DAY).groupBy("lo", "hi").agg(F.sum("w").cast("bigint").alias("rows"))


for _strategy in ("dyadic", "bins", "loop"):
    add(f"interval_join_{_strategy}", partial(_interval_join, strategy=_strategy), _all_sql)
    add(f"interval_join_all_{_strategy}", partial(_interval_join, strategy=_strategy), _all_sql)
add("semi_anti_keys", lambda spark, d: relops.semi_join(W.read(spark, d, "orders", "o_orderkey"), W.read(spark, d, "lineitem", "l_orderkey"), F.expr("o_orderkey = l_orderkey")).agg(F.count("*").alias("n")).select(F.lit("with lines").alias("what"), "n").union(relops.anti_join(W.read(spark, d, "orders", "o_orderkey"), W.read(spark, d, "lineitem", "l_orderkey"), F.expr("o_orderkey = l_orderkey")).agg(F.count("*").alias("n")).select(F.lit("without").alias("what"), "n")), "SELECT 'with lines' AS what, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) UNION ALL SELECT 'without', count(*) FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
for _how in ("left", "full"):
    add(f"outer_join_{_how}", lambda spark, d, h=_how: relops.join(W.read(spark, d, "customer", "c_custkey"), W.read(spark, d, "orders", "o_custkey"), F.expr("c_custkey = o_custkey"), h, "merge").agg(F.count("*").alias("rows"), F.count("o_custkey").alias("met")), f"SELECT count(*) AS rows, count(o_custkey) AS met FROM customer {_how.upper()} JOIN orders ON c_custkey = o_custkey")


def asof(spark, d, slices=None):
    """For each purchase-like event, the user's latest event of another kind at or before it."""
    e = W.read(spark, d, "events", "event_id", "user_id", "ts", "event_type")
    left = e.where("event_id % 2 = 0").select("event_id", "user_id", "ts")
    right = e.where("event_id % 2 = 1").select(F.col("event_id").alias("other"), "user_id", "ts")
    return relops.asof_join(left, right, "ts", ["user_id"], ["other"], slices).select("event_id", "asof_other")


_asof = "SELECT l.event_id, r.event_id AS asof_other FROM (SELECT * FROM events WHERE event_id % 2 = 0) l ASOF LEFT JOIN (SELECT * FROM events WHERE event_id % 2 = 1) r ON l.user_id = r.user_id AND l.ts >= r.ts"
add("asof_events", asof, _asof)
add("asof_events_sliced", partial(asof, slices=86400), _asof)

_PANE = f"SELECT {ODAY} // 7 AS week, o_custkey AS key FROM orders"
_panes = lambda spark, d: sketch.sketch_points(W.read(spark, d, "orders").select(F.floor(W.days("o_orderdate") / 7).alias("week"), F.col("o_custkey").alias("key")), "key", _P, PS[:4], by=["week"])
_pane_sql = f"SELECT week, grp, copy, sum(w * {_P.sign_sql('key', '', DUCK)})::BIGINT AS x FROM (SELECT *, {_P.terms('key', DUCK)[0]['h']} AS h FROM (SELECT week, key, count(*)::BIGINT AS w FROM ({_PANE}) GROUP BY week, key)), ({seeds_sql(PS[:4])}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY week, grp, copy"
add("window_running_sketch", lambda spark, d: relops.running_sketch(_panes(spark, d), "week"), f"SELECT week, grp, copy, sum(x) OVER (PARTITION BY grp, copy ORDER BY week ROWS UNBOUNDED PRECEDING)::BIGINT AS x FROM ({_pane_sql})")
add("window_moving_sketch", lambda spark, d: relops.moving_sketch(_panes(spark, d), "week", 4), f"SELECT week, grp, copy, sum(x) OVER (PARTITION BY grp, copy ORDER BY week RANGE BETWEEN 3 PRECEDING AND CURRENT ROW)::BIGINT AS x FROM ({_pane_sql})")
add("window_pane_delta", lambda spark, d: relops.pane_delta(_panes(spark, d), "week"), f"SELECT week, grp, copy, (x - coalesce(lag(x) OVER (PARTITION BY grp, copy ORDER BY week), 0))::BIGINT AS change FROM ({_pane_sql})")
add("topk_heavy_keys", lambda spark, d: relops.topk(W.part_keys(spark, d), "key", 20), "SELECT l_partkey AS key, count(*) AS rows FROM lineitem GROUP BY 1 ORDER BY rows DESC, key LIMIT 20")
add("setops_keys", lambda spark, d: relops.key_setops(W.read(spark, d, "orders"), W.read(spark, d, "lineitem"), "o_orderkey", "l_orderkey"), "SELECT 'both' AS what, count(*) AS keys FROM (SELECT o_orderkey FROM orders INTERSECT SELECT l_orderkey FROM lineitem) UNION ALL SELECT 'first only', count(*) FROM (SELECT o_orderkey FROM orders EXCEPT SELECT l_orderkey FROM lineitem) UNION ALL SELECT 'second only', count(*) FROM (SELECT l_orderkey FROM lineitem EXCEPT SELECT o_orderkey FROM orders)")
add("frequency_moments", lambda spark, d: relops.moments_of(W.part_keys(spark, d), "key"), f"SELECT count(*) AS f0, sum(w)::BIGINT AS f1, sum(w * w)::BIGINT AS f2, sum((w * w)::DOUBLE * (w * w)::DOUBLE) AS f4 FROM ({freq_sql(POINTS['partkey'][1])})")


def string_bits(spark, d):
    """Seeds' masks as strings of bits, and those of their bits that a line's part key has."""
    keys = W.part_keys(spark, d).distinct().crossJoin(F.broadcast(seeds_frame(spark, PS)))
    met = keys.groupBy("grp", "copy", "a").agg(F.bit_or(F.col("key").bitwiseAND(F.col("a"))).alias("met"))
    return met.select("grp", "copy", *(F.lpad(F.bin(c), 30, "0").alias(k) for c, k in (("a", "bits"), ("met", "met"))))


add("string_bits", string_bits, f"SELECT grp, copy, lpad(bin(a), 30, '0') AS bits, lpad(bin(bit_or(key & a)), 30, '0') AS met FROM (SELECT DISTINCT key FROM ({POINTS['partkey'][1]})), ({seeds_sql(PS)}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY grp, copy, a")
add("date_domain", lambda spark, d: W.order_days(spark, d).agg(F.min("key").alias("low"), F.max("key").alias("high"), F.count_distinct("key").alias("days")), f"SELECT min(key) AS low, max(key) AS high, count(DISTINCT key) AS days FROM ({POINTS['orderday'][1]})")


@query("encoder_rejects", f"SELECT count(*) AS rows, 0::BIGINT AS nulls, count(*) FILTER (WHERE key < 0) AS below, count(*) FILTER (WHERE key >= 1024) AS above FROM ({POINTS['shipday'][1]})")
def encoder_rejects(spark, d):
    from ..functions.encode import rejected_points

    return rejected_points(W.ship_days(spark, d), "key", 10)


@query("pivot_estimates", f"SELECT (SELECT count(*) FROM ({POINTS['orderkey'][1]}) JOIN ({POINTS['orders'][1]}) USING (key))::DOUBLE AS lineitem_orders, (SELECT count(*) FROM ({POINTS['custkey'][1]}) JOIN ({POINTS['customers'][1]}) USING (key))::DOUBLE AS orders_customer")
def pivot_estimates(spark, d):
    """Exact sizes pivoted to columns."""
    rows = None
    for name, (r, s) in {"lineitem_orders": ("orderkey", "orders"), "orders_customer": ("custkey", "customers")}.items():
        one = sketch.exact_join_size(POINTS[r][0](spark, d), POINTS[s][0](spark, d), "key", "key").select(F.lit(name).alias("name"), F.col("size").cast("double").alias("size"))
        rows = one if rows is None else rows.union(one)
    return rows.groupBy().pivot("name", ["lineitem_orders", "orders_customer"]).agg(F.first("size"))


@query("estimates_map", "SELECT 'exact' AS name, count(*)::DOUBLE AS size FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def estimates_map(spark, d):
    one = sketch.exact_join_size(W.line_orders(spark, d), W.order_keys(spark, d), "key", "key")
    return one.select(F.map_from_arrays(F.array(F.lit("exact")), F.array(F.col("size").cast("double"))).alias("m")).select(F.explode("m").alias("name", "size"))


def flagship(spark, d):
    """The overlap of two sets of segments: exact beside the estimate of pairor3 and of the mapping."""
    s, m = scheme_of("pairor3", 14), scheme_of("cubic5", 16)
    a, b = W.ship_windows(spark, d), W.customer_spans(spark, d)
    x = spatial.exact_overlap(a, b).withColumnRenamed("size", "exact")
    y = spatial.estimate_spatial(a, b, s, make_seeds(s, S1, S2), 14, S1).withColumnRenamed("estimate", "pairor3")
    z = spatial.estimate_spatial(a, b, m, make_seeds(m, S1, S2), 14, S1, "dyadic_map").withColumnRenamed("estimate", "dyadic_map")
    return x.crossJoin(F.broadcast(y)).crossJoin(F.broadcast(z))


add("flagship_overlap", flagship)

# ---- SQL functions, table functions, sources, streams ----


def sql_functions(spark, d, what):
    from ..functions.sqlfuncs import register_all

    if what == "xi":
        register_all(spark, W.KEY)
        sketch.frequencies(W.part_keys(spark, d), "key").createOrReplaceTempView("signfold_points")
        seeds_frame(spark, PS).createOrReplaceTempView("signfold_seeds")
        return spark.sql("SELECT /*+ BROADCAST(s) */ grp, copy, CAST(sum(w * xi_pairor3(key, a, s0)) AS BIGINT) AS x FROM signfold_points CROSS JOIN signfold_seeds s GROUP BY grp, copy")
    register_all(spark, W.DAY)
    W.ship_windows(spark, d).groupBy("lo", "hi").agg(F.count("*").alias("w")).createOrReplaceTempView("signfold_spans")
    if what == "cover":
        return spark.sql(f"SELECT lo, hi, level, q FROM signfold_spans, LATERAL dyadic_cover(lo, hi, {W.DAY})")
    seeds_frame(spark, LS12).createOrReplaceTempView("signfold_seeds12")
    return spark.sql("SELECT /*+ BROADCAST(s) */ grp, copy, CAST(sum(w * rangesum_linear3(lo, hi, a, s0, low)) AS BIGINT) AS x FROM signfold_spans CROSS JOIN signfold_seeds12 s GROUP BY grp, copy")


add("sql_xi_udf", partial(sql_functions, what="xi"), _part)
add("sql_rangesum_udf", partial(sql_functions, what="rangesum"), sketch_sql(visited_sql(INTERVALS["shipq"][1]), _L12, LS12))
add("udtf_cover_lateral", partial(sql_functions, what="cover"), f"SELECT lo, hi, level::INT AS level, q FROM ({cover_rows_sql(_distinct, W.DAY)})")


@query("zipf_datasource")
def zipf_datasource(spark, d):
    from ..sources.zipf import register

    register(spark)
    return spark.read.format("zipf").option("rows", 20000).option("z", 1.0).option("bits", 10).load().groupBy("key").agg(F.count("*").alias("rows"))


def _stream(spark, d, late="60 days"):
    from ..streaming import stream

    events = W.read(spark, d, "events", "user_id", "ts", "event_type")
    return stream.with_time(stream.replay(spark, stream.replay_files(events, "ts"), events.schema), late=late)


def stream_running(spark, d):
    from ..streaming import stream

    return stream.run_to_memory(stream.stream_sketch(_stream(spark, d), "user_id", _P, PS[:8]), "signfold_running")


add("stream_running", stream_running, sketch_sql(freq_sql(POINTS["user"][1]), _P, PS[:8]))


def stream_tumbling(spark, d):
    from ..streaming import stream

    panes = stream.tumbling_sketch(_stream(spark, d), "user_id", "ts", "1 day", _P, PS[:4])
    rows = stream.run_to_memory(panes, "signfold_tumbling")
    return rows.select(F.floor((F.unix_seconds(F.col("pane.start")) - 1704067200) / 86400).alias("day"), "grp", "copy", "x")


def _daily_sql(seeds) -> str:
    f = f"SELECT {SECONDS} // 86400 AS day, user_id AS key, count(*)::BIGINT AS w FROM events GROUP BY day, key"
    return f"SELECT day, grp, copy, sum(w * {_P.sign_sql('key', '', DUCK)})::BIGINT AS x FROM (SELECT *, {_P.terms('key', DUCK)[0]['h']} AS h FROM ({f})), ({seeds_sql(seeds)}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY day, grp, copy"


add("stream_tumbling", stream_tumbling, _daily_sql(PS[:4]))
add("stream_sliding_from_panes", lambda spark, d: relops.moving_sketch(stream_tumbling(spark, d), "day", 7), f"SELECT day, grp, copy, sum(x) OVER (PARTITION BY grp, copy ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW)::BIGINT AS x FROM ({_daily_sql(PS[:4])})")


def stream_sessions(spark, d):
    """Sessions that a watermark has closed, as range sums. Gaps are between whole seconds, as in the batch. Each chunk of time is one micro-batch, however many
    files it has, so no row is late; a row two days after the last event closes the last sessions."""
    from ..sources.shared import fresh_path
    from ..streaming import stream

    s = scheme_of("pairor3", W.SECOND)
    path, known = fresh_path(spark, "sessions"), fresh_path(spark, "known")
    events = W.read(spark, d, "events", "user_id", "ts", "event_type")
    for files in stream.replay_chunks(events, "ts", flush=2 * 86400):
        rows = stream.with_time(stream.replay(spark, files, events.schema, None), late="1 hour", whole=True)
        stream.session_sketch(rows, "user_id", "ts", "3 hours", s, make_seeds(s, 4, 1), path, known)
    return stream.merged(spark, path)


add("stream_sessions_intervals", stream_sessions)


def stream_array_state(spark, d):
    """Custom state: an array of counters for each event type, exploded to rows."""
    from ..streaming import stream

    rows = _stream(spark, d).select("event_type", F.col("user_id").alias("key"), F.lit(1).cast("bigint").alias("w"))
    got = stream.run_to_memory(stream.array_state_sketch(rows, "event_type", "key", "w", _P, PS[:4]), "signfold_arrays", "update")
    latest = got.groupBy("event_type").agg(F.max(F.struct("updates", "counters")).alias("s"))
    return latest.select("event_type", F.posexplode("s.counters").alias("place", "x"))


_types = f"SELECT event_type, grp, copy, sum(w * {_P.sign_sql('key', '', DUCK)})::BIGINT AS x FROM (SELECT *, {_P.terms('key', DUCK)[0]['h']} AS h FROM (SELECT event_type, user_id AS key, count(*)::BIGINT AS w FROM events GROUP BY event_type, key)), ({seeds_sql(PS[:4])}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY event_type, grp, copy"
add("stream_array_state", stream_array_state, f"SELECT event_type, (row_number() OVER (PARTITION BY event_type ORDER BY grp, copy) - 1)::INT AS place, x FROM ({_types})")

# ---- further uses ----


def _lines_of(spark, d, even):
    rows = W.read(spark, d, "lineitem", "l_partkey", "l_linenumber").where(f"l_linenumber % 2 = {0 if even else 1}")
    return sketch.frequencies(rows, "l_partkey")


def _even_odd(d, spark, exact):
    from ..operators import extras

    a, b = _lines_of(spark, d, True), _lines_of(spark, d, False)
    return extras.exact_l1(a, b) if exact else extras.l1_difference(a, b, _P, PS, 10, S1)


_half = lambda k: f"SELECT l_partkey AS key, count(*)::BIGINT AS w FROM lineitem WHERE l_linenumber % 2 = {k} GROUP BY key"
_blocks = lambda k: f"SELECT key * 1024 AS lo, key * 1024 + w - 1 AS hi FROM ({_half(k)})"
_diff = f"SELECT a.grp, a.copy, a.x - b.x AS x FROM ({sketch_sql(visited_sql(_blocks(0)), _P, PS)}) a JOIN ({sketch_sql(visited_sql(_blocks(1)), _P, PS)}) b ON a.grp = b.grp AND a.copy = b.copy"
add("l1_exact", lambda spark, d: _even_odd(d, spark, True), f"SELECT sum(abs(coalesce(a.w, 0) - coalesce(b.w, 0)))::BIGINT AS size FROM ({_half(0)}) a FULL JOIN ({_half(1)}) b USING (key)")
add("l1_estimate", lambda spark, d: _even_odd(d, spark, False), estimate_sql(_diff, _diff, S1))


def count_sketch(spark, d):
    from ..operators import extras

    return extras.count_sketch(W.part_keys(spark, d), "key", _P, 5, 6)


def _count_sketch_sql() -> str:
    from ..functions.schemes import Toeplitz2

    t = Toeplitz2(_P.n, 6)
    signs, hashes = seeds_sql(make_seeds(_P, 5, 1)), seeds_sql(make_seeds(t, 5, 1, seed=31))
    seeds = f"SELECT s.copy, s.s0, s.a, t.q AS t_q FROM ({signs}) AS s(grp, copy, s0, a, b, q, low, zmask) JOIN ({hashes}) AS t(grp, copy, s0, a, b, q, low, zmask) ON s.copy = t.copy"
    return f"SELECT copy, ({t.value_sql('key', 't_', DUCK)})::BIGINT AS bucket, sum(w * {_P.sign_sql('key', '', DUCK)})::BIGINT AS x FROM (SELECT *, {_P.terms('key', DUCK)[0]['h']} AS h FROM ({freq_sql(POINTS['partkey'][1])})), ({seeds}) GROUP BY copy, bucket"


add("count_sketch", count_sketch, _count_sketch_sql())


def count_sketch_selfjoin(spark, d):
    from ..operators import extras

    x = count_sketch(spark, d)
    return extras.count_sketch_join(x, x)


add("count_sketch_selfjoin", count_sketch_selfjoin, f"SELECT median(p) AS estimate FROM (SELECT copy, sum(x::HUGEINT * x)::HUGEINT::DOUBLE AS p FROM ({_count_sketch_sql()}) GROUP BY copy)")


def change_detection(spark, d):
    from ..operators import extras

    return extras.window_changes(relops.pane_delta(_panes(spark, d), "week"), "week")


add("change_detection", change_detection, f"SELECT week, sum(c::HUGEINT * c)::HUGEINT::DOUBLE / count(*) AS change FROM (SELECT week, x - coalesce(lag(x) OVER (PARTITION BY grp, copy ORDER BY week), 0) AS c FROM ({_pane_sql})) GROUP BY week")

from . import experiments  # noqa: E402, F401  (registers the experiments' queries; needs what stands above)
