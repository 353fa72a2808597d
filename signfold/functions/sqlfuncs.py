"""Signs and range sums as SQL functions that Catalyst inlines, and covers as a table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .dyadic import python_cover
from .rangesum import prefix_sum_sql
from .schemes import Linear3, PairOr3


@udtf(returnType="level int, q bigint")
class DyadicCover:
    """LATERAL dyadic_cover(lo, hi, bits): the blocks of the least cover."""

    def eval(self, lo: int, hi: int, bits: int):
        if lo is not None and hi is not None and 0 <= lo <= hi < 1 << bits:
            yield from python_cover(lo, hi, bits)


def register_all(spark: SparkSession, bits: int = 30) -> None:
    """xi_linear3, xi_pairor3 (key, a, s0), rangesum_linear3 (lo, hi, a, s0, low), rangesum_pairor3 (lo, hi,
    a, s0, zmask), dyadic_id (level, q), over a domain of `bits` bits."""
    line, pair = Linear3(bits), PairOr3(bits)
    h = pair.terms("key")[0]["h"]
    made = {
        "xi_linear3(key BIGINT, a BIGINT, s0 INT) RETURNS INT": line.sign_sql("key"),
        "xi_pairor3(key BIGINT, a BIGINT, s0 INT) RETURNS INT": pair.sign_sql("key").replace(" h)", f" {h})"),
        "rangesum_linear3(lo BIGINT, hi BIGINT, a BIGINT, s0 INT, low INT) RETURNS BIGINT": f"{prefix_sum_sql(line, '(hi + 1)')} - {prefix_sum_sql(line, 'lo')}",
        "rangesum_pairor3(lo BIGINT, hi BIGINT, a BIGINT, s0 INT, zmask BIGINT) RETURNS BIGINT": f"{prefix_sum_sql(pair, '(hi + 1)')} - {prefix_sum_sql(pair, 'lo')}",
        "dyadic_id(level INT, q BIGINT) RETURNS BIGINT": f"shiftleft(1L, {bits} - level) + q",
    }
    for head, body in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("dyadic_cover", DyadicCover)
