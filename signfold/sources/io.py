"""Relations in and sketches out."""

from __future__ import annotations

import json
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.schemes import Scheme
from ..functions.seeds import fingerprint


class NotCombinable(ValueError):
    """Two sketches differ in scheme, domain or seeds."""


def read_relation(spark: SparkSession, path: str, columns: Sequence[str] | None = None, kind: str = "parquet", schema: str | None = None) -> DataFrame:
    """parquet and orc bring their schema; csv and json need one, since nothing is inferred."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind)
    if schema:
        reader = reader.schema(schema)
    if kind == "csv":
        reader = reader.option("header", True)
    df = reader.load(path)
    return df.select(*columns) if columns else df


def write_relation(df: DataFrame, path: str, kind: str = "parquet", by: Sequence[str] = ()) -> None:
    writer = df.write.format(kind).mode("overwrite")
    if kind == "csv":
        writer = writer.option("header", True)
    (writer.partitionBy(*by) if by else writer).save(path)


def save_sketch(sketch: DataFrame, path: str, relation: str, scheme: Scheme, seeds: Sequence[dict]) -> None:
    """Adds to a store partitioned by relation and scheme; each row carries what it may be combined with."""
    about = json.dumps({"scheme": scheme.name, "bits": scheme.n, "seeds": fingerprint(scheme, seeds)}, sort_keys=True)
    rows = sketch.withColumns({"relation": F.lit(relation), "scheme": F.lit(scheme.name), "about": F.lit(about)})
    rows.write.mode("append").partitionBy("relation", "scheme").parquet(path)


def load_sketch(spark: SparkSession, path: str, relation: str, scheme: Scheme, seeds: Sequence[dict]) -> DataFrame:
    """Refuses a sketch made with other seeds or another domain."""
    found = spark.read.parquet(path).where((F.col("relation") == relation) & (F.col("scheme") == scheme.name))
    about = [r["about"] for r in found.select("about").distinct().limit(2).collect()]
    if len(about) != 1 or json.loads(about[0]) != {"scheme": scheme.name, "bits": scheme.n, "seeds": fingerprint(scheme, seeds)}:
        raise NotCombinable(f"{relation}: {about or 'no such sketch'}")
    return found.drop("relation", "scheme", "about")


def noop(df: DataFrame) -> None:
    """Runs a plan to its end and drops the rows."""
    df.write.format("noop").mode("overwrite").save()
