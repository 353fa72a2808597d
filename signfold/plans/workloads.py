"""The point and interval relations of the experiments, on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.encode import days, grid, seconds
from ..functions.seeds import mixed

#: Bits of the domains: any key of the tables, days, seconds in a month, characters of a text.
KEY, DAY, SECOND, LENGTH = 30, 12, 22, 26


def read(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.select(*columns) if columns else df


def part_keys(spark, d):
    return read(spark, d, "lineitem", "l_partkey").withColumnRenamed("l_partkey", "key")


def supp_keys(spark, d):
    return read(spark, d, "lineitem", "l_suppkey").withColumnRenamed("l_suppkey", "key")


def line_orders(spark, d):
    return read(spark, d, "lineitem", "l_orderkey").withColumnRenamed("l_orderkey", "key")


def order_keys(spark, d):
    return read(spark, d, "orders", "o_orderkey").withColumnRenamed("o_orderkey", "key")


def order_customers(spark, d):
    return read(spark, d, "orders", "o_custkey").withColumnRenamed("o_custkey", "key")


def customers(spark, d):
    return read(spark, d, "customer", "c_custkey").withColumnRenamed("c_custkey", "key")


def parts(spark, d):
    return read(spark, d, "part", "p_partkey").withColumnRenamed("p_partkey", "key")


def suppliers(spark, d):
    return read(spark, d, "supplier", "s_suppkey").withColumnRenamed("s_suppkey", "key")


def text_words(spark, d):
    """Words of each document."""
    words = F.size(F.regexp_extract_all("text", F.lit(r"[^\x20\x09-\x0D]+"), F.lit(0)))
    return read(spark, d, "documents", "text").select(F.coalesce(words, F.lit(0)).cast("bigint").alias("key"))


def users(spark, d):
    return read(spark, d, "events", "user_id").withColumnRenamed("user_id", "key")


def order_days(spark, d):
    return read(spark, d, "orders", "o_orderdate").select(days("o_orderdate").alias("key"))


def ship_days(spark, d):
    return read(spark, d, "lineitem", "l_shipdate").select(days("l_shipdate").alias("key"))


def event_seconds(spark, d):
    return read(spark, d, "events", "ts").select(seconds("ts").alias("key"))


def text_lengths(spark, d):
    return read(spark, d, "documents", "n_chars").withColumnRenamed("n_chars", "key")


def json_keys(spark, d):
    return read(spark, d, "events", "props").select(F.get_json_object("props", "$.k").cast("bigint").alias("key"))


def folded_parts(spark, d):
    """Skewed points: keys bent by a fourth power onto the day domain."""
    x = (F.col("key") % 2000).cast("double") / 2000.0
    return part_keys(spark, d).select(F.floor(4095.0 * x * x * x * x).cast("bigint").alias("key"))


def ship_windows(spark, d):
    """Short intervals: from shipping, as many days as the quantity."""
    q = F.col("l_quantity").cast("bigint")
    return read(spark, d, "lineitem", "l_shipdate", "l_quantity").select(days("l_shipdate").alias("lo"), (days("l_shipdate") + q).alias("hi"))


def lead_windows(spark, d):
    """Long intervals: between ordering and shipping, whichever is first."""
    lines = read(spark, d, "lineitem", "l_orderkey", "l_shipdate")
    orders = read(spark, d, "orders", "o_orderkey", "o_orderdate")
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(days("o_orderdate").alias("x"), days("l_shipdate").alias("y"))
    return rows.select(F.least("x", "y").alias("lo"), F.greatest("x", "y").alias("hi"))


def customer_spans(spark, d):
    """Few, long: a customer's first to last order."""
    orders = read(spark, d, "orders", "o_custkey", "o_orderdate").select("o_custkey", days("o_orderdate").alias("t"))
    return orders.groupBy("o_custkey").agg(F.min("t").alias("lo"), F.max("t").alias("hi")).drop("o_custkey")


def sessions(spark, d, gap: int = 10800):
    """A user's events with no more than `gap` seconds between them."""
    events = read(spark, d, "events", "user_id", "ts").select("user_id", seconds("ts").alias("t"))
    w = Window.partitionBy("user_id").orderBy("t")
    new = (F.col("t") - F.lag("t").over(w) > gap).cast("int")
    numbered = events.withColumn("new", F.coalesce(new, F.lit(1))).withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("user_id", "session").agg(F.min("t").alias("lo"), F.max("t").alias("hi")).drop("user_id", "session")


def length_spans(spark, d):
    return read(spark, d, "documents", "n_chars").select(F.lit(0).cast("bigint").alias("lo"), F.col("n_chars").alias("hi"))


def embedding_grid(spark, d):
    """Two coordinates of each vector on a 1024 x 1024 grid, with its label."""
    e = read(spark, d, "embeddings", "embedding", "label")
    cell = lambda k: F.least(F.greatest(grid(F.col("embedding")[k].cast("double"), -0.5, 1.0 / 1024), F.lit(0)), F.lit(1023))
    return e.select("label", cell(0).alias("gx"), cell(1).alias("gy"))


def supplier_grid(spark, d):
    """Part and supplier keys of lines as a grid."""
    return read(spark, d, "lineitem", "l_partkey", "l_suppkey").select((F.col("l_partkey") % 1024).alias("gx"), (F.col("l_suppkey") % 1024).alias("gy"))


def zipf_table(z: float, bits: int = 14, permuted: bool = False) -> list[tuple[int, int, int]]:
    """(from, to, key): shares of 2^31 in proportion to rank^-z; a permuted assignment multiplies the rank
    by an odd constant."""
    n = 1 << bits
    weights = [(k + 1) ** -z for k in range(n)]
    total, at, run, out = sum(weights), 0, 0.0, []
    for k, w in enumerate(weights):
        run += w
        to = 1 << 31 if k == n - 1 else round(run / total * (1 << 31))
        if to > at:
            out.append((at, to, k * 10007 % n if permuted else k))
        at = to
    return out


#: Regions of the two-dimensional workload: (region, x0, x1, y0, y1), squares of 2^(REGION_BITS / 2) cells a
#: side, placed by the seeds' mixer on a grid of 1024 x 1024.
REGION_BITS = 12
REGIONS = [
    (k, x, x + (1 << REGION_BITS // 2) - 1, y, y + (1 << REGION_BITS // 2) - 1)
    for k, (x, y) in enumerate((mixed(500 + 2 * k) % (1025 - (1 << REGION_BITS // 2)), mixed(501 + 2 * k) % (1025 - (1 << REGION_BITS // 2))) for k in range(10))
]


def region_shares(regions: int = 10, z: float = 1.0) -> list[tuple[int, int, int]]:
    """(from, to, region): shares of 2^31 - 1 in proportion to rank^-z."""
    weights = [(k + 1) ** -z for k in range(regions)]
    edges = [0, *(round(sum(weights[: k + 1]) / sum(weights) * (2**31 - 1)) for k in range(regions))]
    return [(edges[k], edges[k + 1], k) for k in range(regions)]


def region_points(spark: SparkSession, d: str, z: float) -> DataFrame:
    """(gx, gy) of all lines: one number of a line draws its region, by a Zipf law over ten, another its cell inside
    the region, by a Zipf law of coefficient z over the region's cells in row order."""
    side = 1 << REGION_BITS // 2
    mix = lambda k, c: F.pmod(F.pmod(line_mix(), F.lit(2147483647)) * k + c, F.lit(2147483647))
    lines = read(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").select(mix(48271, 0).alias("u"), mix(69621, 12345).alias("v"))
    cells = drawn(spark, lines, zipf_table(z, REGION_BITS))
    shares = spark.createDataFrame([(low, high, *REGIONS[k]) for low, high, k in region_shares()], "from long, to long, region long, x0 long, x1 long, y0 long, y1 long")
    placed = cells.join(F.broadcast(shares), (F.col("v") >= F.col("from")) & (F.col("v") < F.col("to")))
    return placed.select((F.col("x0") + F.col("key") % side).alias("gx"), (F.col("y0") + F.floor(F.col("key") / side)).alias("gy"))


def line_mix():
    """A number of a line's columns."""
    return F.col("l_orderkey") * 1000003 + F.col("l_partkey") * 10007 + F.col("l_suppkey") * 101 + F.col("l_linenumber")


def drawn(spark: SparkSession, lines: DataFrame, table: list[tuple[int, int, int]]) -> DataFrame:
    """lines (u, ...) with the key whose share holds u; the table's size is that of the law."""
    law = spark.createDataFrame(table, "low long, high long, key long")
    # a bucket of the unit interval narrows the search to a few rows of the law
    part = lambda c: F.call_function("shiftright", c, F.lit(17))
    law = law.withColumn("part", F.explode(F.sequence(part(F.col("low")), part(F.col("high") - 1))))
    return lines.withColumn("part", part(F.col("u"))).join(F.broadcast(law), "part").where("low <= u and u < high").drop("part", "low", "high")


def zipf_points(spark: SparkSession, d: str, z: float, permuted: bool = False) -> DataFrame:
    """All lines, by a mix of their columns, drawn onto a Zipf law over 2^14 keys. The law's table has 2^14
    rows."""
    u = F.pmod(F.pmod(line_mix(), F.lit(2147483647)) * 48271, F.lit(2147483647))
    lines = read(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").select(u.alias("u"))
    return drawn(spark, lines, zipf_table(z, permuted=permuted)).select("key")


ZIPF_SQL = """
SELECT ((({a} % 2147483647) * 48271) % 2147483647) AS u FROM
  (SELECT l_orderkey * 1000003 + l_partkey * 10007 + l_suppkey * 101 + l_linenumber AS a FROM lineitem)
""".format(a="a")
