"""The experiments: errors by skew, by memory and by method, each as a query with SQL.

Errors are quotients of whole numbers, so that both engines give the same doubles. SQL makes its own
seeds, by the splitmix steps in 128-bit integers, and visits every point of an interval.
"""

from __future__ import annotations

import zlib
from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dialect import DUCK
from ..functions.rangesum import prefix_sum_sql
from ..functions.schemes import Scheme
from ..functions.seeds import make_seeds, mixed, seeds_frame, seeds_sql
from ..operators import extras, mapped, relops, selectivity, sketch, spatial, variance
from . import workloads as W
from .queries import (
    INTERVALS, JOINS, ORACLES, PAIRS, POINTS, PS, PS12, S1, S2, _MOM, _P, _P12, _estimate, add, estimate_sql, freq_sql, mapped_box_sql, mapped_cells_sql,
    mapped_intervals_sql, mapped_points_sql, overlap_sql, scheme_of, sketch_sql, visited_sql,
)

WIDE = sketch.WIDE

# ---- seeds in SQL ----

#: The constants of the public splitmix generator.
_STEP, _FIRST, _SECOND = 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
_ROOM = f"{1 << 64}::UHUGEINT"


def _mixed_sql(source: str, columns: dict[str, str]) -> str:
    """source with the mixer's value of each expression as a column."""
    each = lambda f: ", ".join(f(n) for n in columns)
    out = f"SELECT *, {', '.join(f'(({e}) + {_STEP}::UHUGEINT) % {_ROOM} AS {n}_0' for n, e in columns.items())} FROM ({source})"
    out = f"SELECT *, {each(lambda n: f'(xor({n}_0, {n}_0 >> 30) * {_FIRST}::UHUGEINT) % {_ROOM} AS {n}_1')} FROM ({out})"
    out = f"SELECT *, {each(lambda n: f'(xor({n}_1, {n}_1 >> 27) * {_SECOND}::UHUGEINT) % {_ROOM} AS {n}_2')} FROM ({out})"
    return f"SELECT *, {each(lambda n: f'xor({n}_2, {n}_2 >> 31) AS {n}')} FROM ({out})"


def seed_rows_sql(scheme: Scheme, s1: int, s2: int, seed: int = 1) -> str:
    """(grp, copy, s0, a, b) of make_seeds(), for schemes without further words."""
    start = mixed(seed) ^ (zlib.crc32(scheme.name.encode()) << 32)
    places = f"SELECT g::INT AS grp, c::INT AS copy FROM range({s2}) t(g), range({s1}) u(c)"
    drawn = _mixed_sql(_mixed_sql(places, {"start": f"xor({start}::UHUGEINT, ((grp << 20) | copy)::UHUGEINT)"}), {f"d{k}": f"xor(start, {mixed(k + 1)}::UHUGEINT)" for k in range(3)})
    masked = lambda k: f"(d{k} & {scheme.mask}::UHUGEINT)::BIGINT"
    return f"SELECT grp, copy, (d0 & 1::UHUGEINT)::INT AS s0, {masked(1)} AS a, {masked(2)} AS b FROM ({drawn})"


def many_sketch_sql(vector: str, scheme: Scheme, s1: int, s2: int, by: str = "") -> str:
    """sketch_sql() with seeds that SQL makes, by further columns ('x, y, ') if wanted."""
    layers = f"SELECT {by}key, w FROM ({vector})"
    for layer in scheme.terms("key", DUCK):
        layers = f"SELECT *, {', '.join(f'{v} AS {k}' for k, v in layer.items())} FROM ({layers})"
    return f"SELECT {by}grp, copy, sum(w * {scheme.sign_sql('key', '', DUCK)})::BIGINT AS x FROM ({layers}) AS v, ({seed_rows_sql(scheme, s1, s2)}) AS s GROUP BY {by}grp, copy"


# ---- Zipf keys: exact sizes, models and average errors for each skew ----

SKEWS = tuple(k / 2 for k in range(11))
ZSCHEMES = ("linear3", "pairor3", "cubic5")
#: Copies of a group; groups, each an experiment with one median; groups of an experiment with ten.
COPIES, GROUPS, MEDIANS = 100, 50, 10


def zipf_sql(z: float, permuted: bool = False) -> str:
    """The keys of all lines: the law's upper bounds as a list, met by each line's number."""
    table = {k: (low, high) for low, high, k in W.zipf_table(z)}
    bounds, last = [], 0
    for k in range(1 << 14):
        last = table[k][1] if k in table else last
        bounds.append(last)
    key = f"(r * 10007) % {1 << 14}" if permuted else "r"
    law = f"SELECT r::BIGINT AS r, high, lag(high, 1, 0) OVER (ORDER BY r) AS low FROM (SELECT unnest({bounds}::BIGINT[]) AS high, unnest(range({1 << 14})) AS r)"
    return f"SELECT {key} AS key FROM ({W.ZIPF_SQL}) l JOIN ({law}) t ON l.u >= t.low AND l.u < t.high"


def zipf_selfjoin(spark, d, z, permuted=False):
    """One row: the exact size, its model variances, and each scheme's estimate from one group of 100."""
    f = sketch.frequencies(W.zipf_points(spark, d, z, permuted), "key")
    out = f.agg(F.sum(F.col("w") * F.col("w")).cast("bigint").alias("exact"))
    out = out.crossJoin(variance.variance_fourwise(f, f).withColumnRenamed("variance", "variance_fourwise")).crossJoin(variance.pairor_model(f, f, 14).withColumnRenamed("variance", "variance_model"))
    for k in ZSCHEMES:
        s = scheme_of(k, 14)
        x = sketch.sketch_points(f, "key", s, make_seeds(s, COPIES, 1), "w")
        out = out.crossJoin(sketch.estimate_self_join(x, COPIES).withColumnRenamed("estimate", k))
    return out


def _moments_sql(f: str) -> str:
    return _MOM.format(r=f"SELECT * FROM {f}", s=f"SELECT * FROM {f}")


def _share() -> float:
    z, y = variance.pair_parity_counts(7)
    equal = variance.equal_index_counts(7)
    return float(z - equal - y) / float(z - equal + y)


def zipf_selfjoin_sql(z: float, permuted: bool = False) -> str:
    each = ", ".join(f"(SELECT estimate FROM ({estimate_sql(*[many_sketch_sql('SELECT * FROM f', scheme_of(k, 14), COPIES, 1)] * 2, COPIES)})) AS {k}" for k in ZSCHEMES)
    four = "sj_r * sj_s + jn * jn - 2 * quad"
    return f"""WITH f AS MATERIALIZED ({freq_sql(zipf_sql(z, permuted))}) SELECT (SELECT sum(w * w)::BIGINT FROM f) AS exact, {four} AS variance_fourwise,
      greatest(0.0::DOUBLE, {four} + sum_r * sum_r * sum_s * sum_s / {float(1 << 14)!r}::DOUBLE * {_share()!r}::DOUBLE) AS variance_model, {each} FROM ({_moments_sql('f')})"""


def _group_errors(sums: DataFrame, exact: DataFrame) -> DataFrame:
    """sums (grp, total of COPIES products): average relative errors of single groups and of medians of ten,
    as quotients of whole numbers."""
    one = sums.crossJoin(F.broadcast(exact)).withColumn("wanted", COPIES * F.col("exact").cast(WIDE))
    single = one.agg(F.sum(F.abs(F.col("total") - F.col("wanted"))).cast(WIDE).alias("off"), F.first("wanted").alias("wanted"), F.count("*").alias("n"))
    single = single.select((F.col("off").cast("double") / (F.col("n") * F.col("wanted")).cast("double")).alias("one_median"))
    v = F.array_sort(F.collect_list("total"))  # ten
    tens = one.groupBy(F.floor(F.col("grp") / MEDIANS).alias("family")).agg(v.alias("v"), F.first("wanted").alias("wanted"))
    middle = (F.get("v", F.lit(MEDIANS // 2 - 1)) + F.get("v", F.lit(MEDIANS // 2))).cast(WIDE)
    tens = tens.agg(F.sum(F.abs(middle - 2 * F.col("wanted"))).cast(WIDE).alias("off"), F.first("wanted").alias("wanted"), F.count("*").alias("n"))
    tens = tens.select((F.col("off").cast("double") / (2 * F.col("n") * F.col("wanted")).cast("double")).alias("ten_medians"))
    return single.crossJoin(tens)


def zipf_errors(spark, d, z):
    """For each scheme: the average relative error of estimates by one group (fifty of them) and by the median
    of ten (five), and the mean error that the model's variance predicts for one group."""
    f = sketch.frequencies(W.zipf_points(spark, d, z), "key")
    exact = f.agg(F.sum(F.col("w") * F.col("w")).cast("bigint").alias("exact"))
    out = None
    for k in ZSCHEMES:
        s = scheme_of(k, 14)
        x = sketch.sketch_points(f, "key", s, make_seeds(s, COPIES, GROUPS), "w")
        sums = x.groupBy("grp").agg(F.sum((F.col("x").cast("decimal(19,0)") * F.col("x")).cast(WIDE)).cast(WIDE).alias("total"))
        rows = _group_errors(sums, exact).select(F.lit(k).alias("scheme"), "one_median", "ten_medians")
        if k == "linear3":
            rows = rows.withColumn("predicted", F.lit(None).cast("double"))
        else:
            model = variance.variance_fourwise(f, f) if k == "cubic5" else variance.pairor_model(f, f, 14)
            deviation = model.crossJoin(exact).select((F.sqrt(F.col("variance") / F.lit(float(COPIES))) / F.col("exact").cast("double") * F.lit(MEAN_ERROR)).alias("predicted"))
            rows = rows.crossJoin(F.broadcast(deviation))
        out = rows if out is None else out.union(rows)
    return out


#: Fixed value: the mean absolute deviation of a normal law whose standard deviation is 1, the root of 2 by pi.
MEAN_ERROR = 0.7978845608028654


def zipf_errors_sql(z: float) -> str:
    four = "sj_r * sj_s + jn * jn - 2 * quad"
    model = f"greatest(0.0::DOUBLE, {four} + sum_r * sum_r * sum_s * sum_s / {float(1 << 14)!r}::DOUBLE * {_share()!r}::DOUBLE)"
    deviation = lambda v: f"(SELECT sqrt(({v}) / {float(COPIES)!r}::DOUBLE) / (SELECT exact FROM e)::DOUBLE * {MEAN_ERROR!r}::DOUBLE FROM ({_moments_sql('f')}))"
    out = []
    for k in ZSCHEMES:
        sums = f"SELECT grp, sum(x::HUGEINT * x)::HUGEINT AS total FROM ({many_sketch_sql('SELECT * FROM f', scheme_of(k, 14), COPIES, GROUPS)}) GROUP BY grp"
        wanted = f"{COPIES} * (SELECT exact FROM e)::HUGEINT"
        out.append(f"""SELECT '{k}' AS scheme, (SELECT sum(abs(total - {wanted}))::HUGEINT::DOUBLE / (count(*) * {wanted})::HUGEINT::DOUBLE FROM ({sums})) AS one_median,
          (SELECT sum(abs(v[{MEDIANS // 2}] + v[{MEDIANS // 2 + 1}] - 2 * {wanted}))::HUGEINT::DOUBLE / (2 * count(*) * {wanted})::HUGEINT::DOUBLE FROM (SELECT grp // {MEDIANS} AS family, list_sort(list(total)) AS v FROM ({sums}) GROUP BY family)) AS ten_medians,
          {'NULL::DOUBLE' if k == 'linear3' else deviation(four if k == 'cubic5' else model)} AS predicted""")
    return f"WITH f AS MATERIALIZED ({freq_sql(zipf_sql(z))}), e AS MATERIALIZED (SELECT sum(w * w)::BIGINT AS exact FROM f) {' UNION ALL '.join(out)}"


for _z in SKEWS:
    add(f"zipf_errors_{_z:g}", partial(zipf_errors, z=_z), zipf_errors_sql(_z))
for _z in (0.0, 0.5, 1.0, 2.0, 3.0, 5.0):
    add(f"zipf_selfjoin_{_z:g}", partial(zipf_selfjoin, z=_z), zipf_selfjoin_sql(_z))
    add(f"zipf_exact_{_z:g}", lambda spark, d, z=_z: sketch.exact_self_join(W.zipf_points(spark, d, z), "key"), f"SELECT sum(w * w)::BIGINT AS size FROM ({freq_sql(zipf_sql(_z))})")
add("zipf_selfjoin_permuted_1", partial(zipf_selfjoin, z=1.0, permuted=True), zipf_selfjoin_sql(1.0, True))


def scheme_compare(spark, d):
    """Relative errors of the three schemes with ten groups, by skew, ranked."""
    rows = None
    for z in (0.0, 1.0, 3.0):
        f = sketch.frequencies(W.zipf_points(spark, d, z), "key")
        exact = f.agg(F.sum(F.col("w") * F.col("w")).cast("double").alias("exact"))
        for k in ZSCHEMES:
            s = scheme_of(k, 14)
            e = sketch.estimate_self_join(sketch.sketch_points(f, "key", s, make_seeds(s, 20, 10), "w"), 20)
            one = e.crossJoin(exact).select(F.lit(z).alias("z"), F.lit(k).alias("scheme"), sketch.relative_error(F.col("estimate"), F.col("exact")).alias("error"))
            rows = one if rows is None else rows.union(one)
    return relops.rank_errors(rows, "z", "error", "scheme")


def scheme_compare_sql() -> str:
    rows, tables = [], []
    for z in (0.0, 1.0, 3.0):
        f = f"f{int(z)}"
        tables.append(f"{f} AS MATERIALIZED ({freq_sql(zipf_sql(z))})")
        exact = f"(SELECT sum(w * w)::DOUBLE FROM {f})"
        for k in ZSCHEMES:
            x = many_sketch_sql(f"SELECT * FROM {f}", scheme_of(k, 14), 20, 10)
            rows.append(f"SELECT {z!r}::DOUBLE AS z, '{k}' AS scheme, abs({exact} - estimate) / {exact} AS error FROM ({estimate_sql(x, x, 20)})")
    return f"""WITH {', '.join(tables)} SELECT z, scheme, error, row_number() OVER w AS place, dense_rank() OVER (PARTITION BY z ORDER BY error) AS dense_place, ntile(4) OVER w AS quartile
      FROM ({' UNION ALL '.join(rows)}) WINDOW w AS (PARTITION BY z ORDER BY error, scheme)"""


add("scheme_compare", scheme_compare, scheme_compare_sql())

# ---- spatial joins: errors by memory, direct and mapped ----

#: Words of memory of the sweep.
WORDS = (4096, 8192, 16384, 24576, 40960)
#: The same in small, for SQL.
FEW_WORDS = (64, 128, 256, 384, 640)


def spatial_errors(spark, d, a, b, words=WORDS):
    """For each memory size: the average relative errors of both methods over as many disjoint blocks of seeds
    as the greatest size has room for, their ratio, and by how much more memory the mapping needs."""
    n, total = INTERVALS[a][2] + 2, max(words)
    x, y = INTERVALS[a][0](spark, d), INTERVALS[b][0](spark, d)
    sizes = F.broadcast(spark.createDataFrame([(v, k) for v in words for k in range(total // v)], "words long, block long"))
    out = spatial.exact_overlap(x, y).withColumnRenamed("size", "exact")
    for name, scheme, method in (("pairor3", scheme_of("pairor3", n), "direct"), ("dyadic_map", scheme_of("cubic5", n + 2), "dyadic_map")):
        p = spatial.half_products(x, y, scheme, make_seeds(scheme, total, 1), n, method)
        sums = p.join(sizes, F.expr("copy >= block * words and copy < (block + 1) * words")).groupBy("words", "block").agg(F.sum("p").cast(WIDE).alias("p"))
        off = sums.crossJoin(F.broadcast(spatial.exact_overlap(x, y))).withColumn("off", F.abs(F.col("p") - 2 * F.col("words") * F.col("size").cast(WIDE)))
        off = off.groupBy("words").agg(F.sum("off").cast(WIDE).alias(f"off_{name}"), F.count("*").alias(f"n_{name}"))
        out = out.crossJoin(off) if name == "pairor3" else out.join(off, "words")
    error = lambda k: F.col(f"off_{k}").cast("double") / (2 * F.col(f"n_{k}") * F.col("words") * F.col("exact").cast(WIDE)).cast("double")
    ratio = F.col("off_dyadic_map").cast("double") / F.col("off_pairor3").cast("double")
    return out.select("words", F.col("n_pairor3").alias("families"), error("pairor3").alias("pairor3"), error("dyadic_map").alias("dyadic_map"), ratio.alias("ratio"), (ratio * ratio).alias("memory"))


def spatial_errors_sql(a: str, b: str, words=FEW_WORDS) -> str:
    n, total = INTERVALS[a][2] + 2, max(words)
    wide = {a: f"SELECT 4 * lo AS lo, 4 * hi + 3 AS hi FROM ({INTERVALS[a][1]})", b: f"SELECT 4 * lo + 1 AS lo, 4 * hi + 2 AS hi FROM ({INTERVALS[b][1]})"}
    ends = {k: f"SELECT unnest([lo, hi]) AS key FROM ({v})" for k, v in wide.items()}
    sizes = "SELECT unnest([%s])::BIGINT AS words" % ", ".join(map(str, words))
    tables, joined = [f"e AS MATERIALIZED (SELECT size::HUGEINT AS exact FROM ({overlap_sql(a, b)}))", f"z AS MATERIALIZED (SELECT words, unnest(range({total} // words)) AS block FROM ({sizes}))"], []
    for name, scheme in (("pairor3", scheme_of("pairor3", n)), ("dyadic_map", scheme_of("cubic5", n + 2))):
        moved = name == "dyadic_map"
        points = {k: many_sketch_sql(mapped_points_sql(v, n) if moved else freq_sql(v), scheme, total, 1) for k, v in ends.items()}
        spans = {k: many_sketch_sql(mapped_intervals_sql(v, n) if moved else visited_sql(v), scheme, total, 1) for k, v in wide.items()}
        product = lambda p, q: f"SELECT p.copy, p.x::HUGEINT * q.x AS p FROM ({p}) p JOIN ({q}) q USING (copy)"
        each = f"SELECT copy, sum(p)::HUGEINT AS p FROM ({product(points[a], spans[b])} UNION ALL {product(spans[a], points[b])}) GROUP BY copy"
        tables.append(f"p_{name} AS MATERIALIZED ({each})")
        joined.append(f"""SELECT words, sum(abs(p - 2 * words * (SELECT exact FROM e)))::HUGEINT AS off_{name}, count(*) AS n_{name} FROM
          (SELECT words, block, sum(p)::HUGEINT AS p FROM z JOIN p_{name} ON copy >= block * words AND copy < (block + 1) * words GROUP BY words, block) GROUP BY words""")
    error = lambda k: f"off_{k}::DOUBLE / (2 * n_{k} * words * (SELECT exact FROM e))::HUGEINT::DOUBLE AS {k}"
    ratio = "(off_dyadic_map::DOUBLE / off_pairor3::DOUBLE)"
    return f"WITH {', '.join(tables)} SELECT words, n_pairor3 AS families, {error('pairor3')}, {error('dyadic_map')}, {ratio} AS ratio, {ratio} * {ratio} AS memory FROM ({joined[0]}) JOIN ({joined[1]}) USING (words)"


for _a, _b in PAIRS:
    add(f"spatial_errors_{_a}_{_b}", partial(spatial_errors, a=_a, b=_b))
    add(f"spatial_errors_few_words_{_a}_{_b}", partial(spatial_errors, a=_a, b=_b, words=FEW_WORDS), spatial_errors_sql(_a, _b))

# ---- selectivity on regions: Zipf counts of regions and Zipf cells inside, by skew ----

_G = scheme_of("pairor3", 10)
REGION_COPIES, REGION_GROUPS = 160, 3
_RX, _RY = (make_seeds(_G, REGION_COPIES, REGION_GROUPS, seed=k) for k in (41, 42))


def region_errors(spark, d, z):
    """For each region and method: rows inside, the estimate and its relative error."""
    cells = W.region_points(spark, d, z).groupBy("gx", "gy").agg(F.count("*").alias("w"))
    boxes = spark.createDataFrame(W.REGIONS, "region long, x0 long, x1 long, y0 long, y1 long")
    inside = (F.col("gx").between(F.col("x0"), F.col("x1"))) & (F.col("gy").between(F.col("y0"), F.col("y1")))
    exact = cells.join(F.broadcast(boxes), inside).groupBy("region").agg(F.sum("w").cast("bigint").alias("exact"))
    direct = selectivity.sketch_cells(cells, _G, _RX, _RY)
    m = scheme_of("cubic5", 22)
    seeds = make_seeds(m, REGION_COPIES, REGION_GROUPS)
    moved = sketch.sketch_points(selectivity.map_cells(cells, 10), "key", m, seeds, "w")
    found = None
    for name, points, rectangles in (("pairor3", direct, selectivity.rectangles(boxes, "region", _G, _RX, _RY)), ("dyadic_map", moved, selectivity.mapped_rectangles(boxes, "region", 10, m, seeds))):
        p = points.join(rectangles.withColumnRenamed("x", "y"), ["grp", "copy"])
        sums = p.groupBy("region", "grp").agg(F.sum((F.col("x").cast("decimal(19,0)") * F.col("y")).cast(WIDE)).cast(WIDE).alias("total"))
        middle = sums.groupBy("region").agg(F.element_at(F.array_sort(F.collect_list("total")), REGION_GROUPS // 2 + 1).alias("total"))
        rows = middle.select(F.lit(name).alias("scheme"), "region", "total")
        found = rows if found is None else found.union(rows)
    off = F.abs(F.col("total") - (REGION_COPIES * F.col("exact")).cast(WIDE)).cast("double") / (REGION_COPIES * F.col("exact")).cast("double")
    return found.join(exact, "region").select("scheme", "region", "exact", (F.col("total").cast("double") / F.lit(float(REGION_COPIES))).alias("estimate"), off.alias("error"))


def region_errors_sql(z: float) -> str:
    seeds = lambda s: seeds_sql(s)
    columns = "(grp, copy, s0, a, b, q, low, zmask)"
    pair = f"SELECT x.grp, x.copy, x.a AS x_a, x.s0 AS x_s0, y.a AS y_a, y.s0 AS y_s0 FROM ({seeds(_RX)}) AS x{columns} JOIN ({seeds(_RY)}) AS y{columns} ON x.grp = y.grp AND x.copy = y.copy"
    sign = lambda key, p: f"(1 - 2 * ((bit_count({key} & {p}a) + {p}s0 + bit_count(({key} | ({key} >> 1)) & 341)) & 1))"
    direct = f"SELECT grp, copy, sum(w * {sign('gx', 'x_')} * {sign('gy', 'y_')})::BIGINT AS x FROM c, ({pair}) GROUP BY grp, copy"
    side = lambda lo, hi, key, p: f"SELECT region, grp, copy, sum({sign(key, p)})::BIGINT AS s FROM (SELECT region, unnest(generate_series({lo}, {hi})) AS {key} FROM r), ({pair}) GROUP BY region, grp, copy"
    box = f"SELECT u.region, u.grp, u.copy, u.s * v.s AS y FROM ({side('x0', 'x1', 'gx', 'x_')}) u JOIN ({side('y0', 'y1', 'gy', 'y_')}) v ON u.region = v.region AND u.grp = v.grp AND u.copy = v.copy"
    m = scheme_of("cubic5", 22)
    moved = many_sketch_sql(mapped_cells_sql("SELECT * FROM c", 10), m, REGION_COPIES, REGION_GROUPS)
    blocks = " UNION ALL ".join(f"SELECT {k}::BIGINT AS region, key, w FROM ({mapped_box_sql((x0, x1, y0, y1), 10)})" for k, x0, x1, y0, y1 in W.REGIONS)
    moved_box = f"SELECT region, grp, copy, x AS y FROM ({many_sketch_sql(blocks, m, REGION_COPIES, REGION_GROUPS, 'region, ')})"
    rows = []
    for name, points, rectangles in (("pairor3", direct, box), ("dyadic_map", moved, moved_box)):
        sums = f"SELECT region, p.grp, sum(x::HUGEINT * y)::HUGEINT AS total FROM ({points}) p JOIN ({rectangles}) q ON p.grp = q.grp AND p.copy = q.copy GROUP BY region, p.grp"
        rows.append(f"SELECT '{name}' AS scheme, region, list_sort(list(total))[{REGION_GROUPS // 2 + 1}] AS total FROM ({sums}) GROUP BY region")
    regions = ", ".join(f"({', '.join(map(str, r))})" for r in W.REGIONS)
    return f"""WITH r AS MATERIALIZED (SELECT region::BIGINT AS region, x0::BIGINT AS x0, x1::BIGINT AS x1, y0::BIGINT AS y0, y1::BIGINT AS y1 FROM (VALUES {regions}) t(region, x0, x1, y0, y1)),
      c AS MATERIALIZED (SELECT gx, gy, count(*)::BIGINT AS w FROM ({region_sql(z)}) GROUP BY gx, gy),
      e AS (SELECT region, sum(w)::BIGINT AS exact FROM c JOIN r ON gx BETWEEN x0 AND x1 AND gy BETWEEN y0 AND y1 GROUP BY region)
      SELECT scheme, region, exact, total::DOUBLE / {float(REGION_COPIES)!r}::DOUBLE AS estimate, abs(total - {REGION_COPIES} * exact)::HUGEINT::DOUBLE / ({REGION_COPIES} * exact)::DOUBLE AS error
      FROM ({' UNION ALL '.join(rows)}) JOIN e USING (region)"""


def region_sql(z: float) -> str:
    """Cells of all lines: a number for the region, another for the cell inside it."""
    inside = W.zipf_table(z, W.REGION_BITS)
    cells = f"SELECT unnest({[low for low, _, _ in inside]}::BIGINT[]) AS low, unnest({[high for _, high, _ in inside]}::BIGINT[]) AS high, unnest({[k for _, _, k in inside]}::BIGINT[]) AS k"
    shares = ", ".join(f"({low}, {high}, {k})" for low, high, k in W.region_shares())
    lines = "SELECT (((a % 2147483647) * 48271) % 2147483647) AS u, (((a % 2147483647) * 69621 + 12345) % 2147483647) AS v FROM (SELECT l_orderkey * 1000003 + l_partkey * 10007 + l_suppkey * 101 + l_linenumber AS a FROM lineitem)"
    side = 1 << W.REGION_BITS // 2
    return f"SELECT r.x0 + k % {side} AS gx, r.y0 + k // {side} AS gy FROM ({lines}) l JOIN ({cells}) t ON l.u >= t.low AND l.u < t.high JOIN (VALUES {shares}) s(low, high, region) ON l.v >= s.low AND l.v < s.high JOIN r ON r.region = s.region"


for _z in (0.0, 0.5, 1.0, 1.5, 2.0, 3.0):
    add(f"region_errors_{_z:g}", partial(region_errors, z=_z), region_errors_sql(_z))

# ---- the four corners of the comparison with the mapping, as plans ----

def table_extremes(spark, d):
    """Variance of the mapping by that of direct sketches, at four corners: intervals as wide as customers' spans or single
    shipping days, points that a fourth power bends to one end or days of orders."""
    n = W.DAY
    sj = lambda df, c, name: df.agg(F.sum((F.col(c) * F.col(c)).cast(WIDE)).cast("double").alias(name))
    points = {"skewed": W.folded_parts(spark, d), "uniform": W.order_days(spark, d)}
    spans = {"large": W.customer_spans(spark, d), "small": W.ship_days(spark, d).select(F.col("key").alias("lo"), F.col("key").alias("hi"))}
    held = {}
    for wide, s in spans.items():
        ends = sketch.signed_ends(s, "lo", "hi").select("key", (-F.col("w")).alias("w"))
        days = spark.range(1 << n).select(F.col("id").alias("key")).join(ends, "key", "left").fillna(0, ["w"])
        held[wide] = sj(sketch.prefix_over(days, "key", "w", "alive", inclusive=True), "alive", "v").crossJoin(F.broadcast(sj(mapped.interval_vector(s, "lo", "hi", n), "w", "mv"))).select(F.lit(wide).alias("intervals"), "v", "mv")
    met = {k: sj(sketch.frequencies(p, "key"), "w", "p").crossJoin(F.broadcast(sj(mapped.point_vector(p, "key", n), "w", "mp"))).select(F.lit(k).alias("points"), "p", "mp") for k, p in points.items()}
    rows = held["large"].union(held["small"]).crossJoin(F.broadcast(met["skewed"].union(met["uniform"])))
    return rows.select("intervals", "points", (F.col("mp") * F.col("mv") / (F.col("p") * F.col("v"))).alias("ratio"))


def table_extremes_sql() -> str:
    n = W.DAY
    sj = lambda v: f"(SELECT sum(w::HUGEINT * w)::HUGEINT::DOUBLE FROM ({v}))"
    points = {"skewed": POINTS["folded"][1], "uniform": POINTS["orderday"][1]}
    spans = {"large": INTERVALS["span"][1], "small": f"SELECT key AS lo, key AS hi FROM ({POINTS['shipday'][1]})"}
    one = lambda w, k: f"SELECT '{w}' AS intervals, '{k}' AS points, {sj(mapped_points_sql(points[k], n))} * {sj(mapped_intervals_sql(spans[w], n))} / ({sj(freq_sql(points[k]))} * {sj(visited_sql(spans[w]))}) AS ratio"
    return " UNION ALL ".join(one(w, k) for w in spans for k in points)


add("table_extremes", table_extremes, table_extremes_sql())

# ---- approximate range sums ----

_Q12 = scheme_of("quad7", W.DAY)
_QSEED = make_seeds(_Q12, 1, 1)
ENDS = ((0, 4095), (100, 200), (517, 3001))


def approx_rangesum(spark, d):
    """Range sums from random points beside the exact ones, a trial for each line, whose columns draw the point; draws
    are summed by point before signs are made."""
    ends, seed = F.broadcast(spark.createDataFrame(ENDS, "lo long, hi long")), F.broadcast(seeds_frame(spark, _QSEED))
    total = lambda points: _Q12.with_terms(points, "key").crossJoin(seed).groupBy("lo", "hi").agg(F.sum(F.col("w") * _Q12.sign("key")).cast("bigint").alias("x"), F.sum("w").alias("n"))
    exact = total(ends.select("lo", "hi", F.explode(F.sequence("lo", "hi")).alias("key"), F.lit(1).cast("bigint").alias("w"))).select("lo", "hi", F.col("x").alias("exact"))
    u = F.pmod(F.pmod(W.line_mix(), F.lit(2147483647)) * 48271, F.lit(2147483647))
    lines = W.read(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").select(u.alias("u"))
    points = lines.crossJoin(ends).select("lo", "hi", (F.col("lo") + F.col("u") % (F.col("hi") - F.col("lo") + 1)).alias("key"))
    drawn = total(points.groupBy("lo", "hi", "key").agg(F.count("*").alias("w")))
    return exact.join(drawn, ["lo", "hi"]).select("lo", "hi", F.col("exact").cast("double").alias("exact"), (F.col("x").cast("double") * (F.col("hi") - F.col("lo") + 1).cast("double") / F.col("n").cast("double")).alias("approximate"))


def approx_rangesum_sql() -> str:
    ends = f"(VALUES {', '.join(f'({a}::BIGINT, {b}::BIGINT)' for a, b in ENDS)}) e(lo, hi)"
    layer = ", ".join(f"{v} AS {k}" for k, v in _Q12.terms("key", DUCK)[0].items())
    total = lambda points: f"SELECT lo, hi, sum({_Q12.sign_sql('key', '', DUCK)})::BIGINT AS x, count(*) AS n FROM (SELECT *, {layer} FROM ({points})), ({seeds_sql(_QSEED)}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY lo, hi"
    drawn = f"SELECT lo, hi, lo + u % (hi - lo + 1) AS key FROM {ends}, ({W.ZIPF_SQL})"
    return f"""SELECT x.lo, x.hi, x.x::DOUBLE AS exact, y.x::DOUBLE * (x.hi - x.lo + 1)::DOUBLE / y.n::DOUBLE AS approximate
      FROM ({total(f'SELECT lo, hi, unnest(generate_series(lo, hi)) AS key FROM {ends}')}) x JOIN ({total(drawn)}) y ON x.lo = y.lo AND x.hi = y.hi"""


add("approx_rangesum", approx_rangesum, approx_rangesum_sql())

# ---- histograms from a sketch ----


def _bucket_counter(spark, d, points, scheme, seeds, cells, bits):
    """count(lo, hi) over `cells` cells of 2^bits values, from one sketch and the prefix sums at cell edges; a row
    for each seed and edge reaches the driver."""
    counters = {(r["grp"], r["copy"]): r["x"] for r in sketch.sketch_points(points(spark, d), "key", scheme, seeds).collect()}
    frame = seeds_frame(spark, seeds).crossJoin(spark.range(cells + 1).select(F.col("id").alias("cell"), F.call_function("shiftleft", F.col("id"), F.lit(bits)).alias("g")))
    sums = {(r["grp"], r["copy"], r["cell"]): r["s"] for r in frame.select("grp", "copy", "cell", F.expr(prefix_sum_sql(scheme, "g")).alias("s")).collect()}

    def count(lo: int, hi: int) -> float:
        means = [sum(counters.get((g, c), 0) * (sums[g, c, hi + 1] - sums[g, c, lo]) for c in range(S1)) / S1 for g in range(S2)]
        return sorted(means)[S2 // 2]

    return count


def histogram_built(spark, d, strategy="greedy"):
    """Buckets chosen on estimates; every count is a read of one small sketch."""
    count = _bucket_counter(spark, d, W.order_days, _P12, PS12, 64, 6)
    rows = [(lo * 64, hi * 64 + 63, float(n)) for lo, hi, n in selectivity.build_histogram(count, 0, 63, 8, strategy)]
    return spark.createDataFrame(rows, "lo long, hi long, estimate double")


add("histogram_built", histogram_built)
add("histogram_optimal", partial(histogram_built, strategy="optimal"))

#: Equi-width buckets over further keys: (points, bits of the domain, buckets).
BUCKETED = {"partkey": ("partkey", 16, 8), "n_chars": ("n_chars", 18, 8)}


def _bucket_rows(name: str) -> list[tuple[int, int, int]]:
    _, bits, many = BUCKETED[name]
    size = (1 << bits) // many
    return [(k, k * size, (k + 1) * size - 1) for k in range(many)]


def bucketed(spark, d, name):
    points, bits, many = BUCKETED[name]
    scheme = scheme_of("pairor3", W.KEY)
    x = sketch.sketch_points(POINTS[points][0](spark, d), "key", scheme, PS)
    return sketch.sketch_histogram(x, scheme, PS, selectivity.equi_width(spark, 0, (1 << bits) - 1, many), S1)


def bucketed_sql(name: str) -> str:
    """Range sums of aligned buckets of 2^j points, j even or odd, by visiting a bucket's points."""
    points = sketch_sql(freq_sql(POINTS[BUCKETED[name][0]][1]), _P, PS)
    one = lambda k, lo, hi: f"SELECT {k}::BIGINT AS bucket, {lo}::BIGINT AS lo, {hi}::BIGINT AS hi, estimate FROM ({estimate_sql('SELECT * FROM pts', sketch_sql(f'SELECT unnest(generate_series({lo}::BIGINT, {hi}::BIGINT)) AS key, 1::BIGINT AS w', _P, PS), S1)})"
    return f"WITH pts AS MATERIALIZED ({points}) {' UNION ALL '.join(one(*r) for r in _bucket_rows(name))}"


for _name in BUCKETED:
    add(f"histogram_{_name}", partial(bucketed, name=_name), bucketed_sql(_name))

# ---- count-min, estimates in columns and maps, the flagship ----


def count_min(spark, d):
    return extras.count_min(W.part_keys(spark, d), "key", W.KEY, 5, 6)


def _count_min_sql() -> str:
    from ..functions.schemes import Toeplitz2

    t = Toeplitz2(W.KEY, 6)
    hashes = seeds_sql(make_seeds(t, 5, 1, seed=31))
    return f"SELECT copy, ({t.value_sql('key', '', DUCK)})::BIGINT AS bucket, sum(w)::BIGINT AS x FROM ({freq_sql(POINTS['partkey'][1])}), ({hashes}) AS s(grp, copy, s0, a, b, q, low, zmask) GROUP BY copy, bucket"


add("count_min", count_min, _count_min_sql())
add("count_min_selfjoin", lambda spark, d: extras.count_min_join(count_min(spark, d), count_min(spark, d)), f"SELECT min(p) AS estimate FROM (SELECT copy, sum(x::HUGEINT * x)::HUGEINT::DOUBLE AS p FROM ({_count_min_sql()}) GROUP BY copy)")


def estimates_of_joins(spark, d):
    """Estimates of two joins as rows (name, size)."""
    rows = None
    for name in ("lineitem_orders", "orders_customer"):
        one = _estimate(spark, d, *JOINS[name], _P, PS, S1).select(F.lit(name).alias("name"), F.col("estimate").alias("size"))
        rows = one if rows is None else rows.union(one)
    return rows


def pivoted_estimates(spark, d):
    names = ["lineitem_orders", "orders_customer"]
    return estimates_of_joins(spark, d).groupBy().pivot("name", names).agg(F.first("size"))


def map_of_estimates(spark, d):
    """All estimates in one map column, and the map read again as rows."""
    m = estimates_of_joins(spark, d).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("name", "size")))).alias("m"))
    return m.select(F.explode("m").alias("name", "size"))


_joins = {k: f"SELECT estimate FROM ({ORACLES[f'joinsize_pairor3_{k}']})" for k in ("lineitem_orders", "orders_customer")}
add("pivot_of_estimates", pivoted_estimates, "SELECT " + ", ".join(f"({v}) AS {k}" for k, v in _joins.items()))
add("map_of_estimates", map_of_estimates, " UNION ALL ".join(f"SELECT '{k}' AS name, ({v}) AS size" for k, v in _joins.items()))
ORACLES["flagship_overlap"] = f"SELECT ({overlap_sql('shipq', 'span')}) AS exact, (SELECT estimate FROM ({ORACLES['spatial_pairor3_shipq_span']})) AS pairor3, (SELECT estimate FROM ({ORACLES['spatial_dyadic_map_shipq_span']})) AS dyadic_map"

# ---- the Zipf source and the stream of sessions ----


def _zipf_source_sql(rows: int = 20_000, bits: int = 10) -> str:
    from ..sources.zipf import _law

    drawn = _mixed_sql(f"SELECT i AS r FROM range({rows}) t(i)", {"x": f"((r + 1)::UHUGEINT * {_STEP}::UHUGEINT + {(1 << 64) - _STEP}::UHUGEINT) % {_ROOM}"})
    return f"SELECT key, count(*) AS rows FROM (SELECT least((SELECT count(*) FROM (SELECT unnest({_law(1.0, bits)!r}::DOUBLE[]) AS top) WHERE top <= u), {(1 << bits) - 1})::BIGINT AS key FROM (SELECT (x >> 11)::DOUBLE * {2.0**-53!r}::DOUBLE AS u FROM ({drawn}))) GROUP BY key"


ORACLES["zipf_datasource"] = _zipf_source_sql()
_SESSIONS = scheme_of("pairor3", W.SECOND)
ORACLES["stream_sessions_intervals"] = sketch_sql(visited_sql(INTERVALS["sess"][1]), _SESSIONS, make_seeds(_SESSIONS, 4, 1))
