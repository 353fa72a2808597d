"""What several of the operators share: the shared folder, written intermediates, file access."""

from __future__ import annotations

import atexit
import contextlib
import sys
import types
import uuid
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.shared import fresh_path

#: The word pattern of every operator here: runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


_written: set[str] = set()


def _clear() -> None:
    for path in _written:
        with contextlib.suppress(OSError, ValueError):  # deleted by hand, or the store is gone
            filesystem, place = open_shared(path)
            filesystem.delete_dir(place)


def stored(df: DataFrame, label: str) -> DataFrame:
    """df as a written table in the shared folder: lineage ends here, lost executors cost nothing
    that was written, and later readers see the sizes. It is deleted by forget(), or when this
    process ends."""
    spark = df.sparkSession
    path = fresh_path(spark, label)
    if not _written:
        atexit.register(_clear)
    _written.add(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def forget(*tables: DataFrame) -> None:
    """Deletes what stored() wrote; the caller no longer reads it."""
    for df in tables:
        sc = df.sparkSession.sparkContext
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            path = sc._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)
            _written.difference_update([w for w in _written if w.rsplit("/", 1)[-1] == folder.rsplit("/", 1)[-1]])


#: A key is hot if it has more than one in so many of all rows, so at most as many keys are; and more than so few.
HOT, FEW = 512, 256
#: Parts that a hot key's rows are dealt to.
SALTS = 64


def hot_keys(counted: DataFrame, total: int) -> DataFrame | None:
    """Of counted (a row for each key, with its rows n, which sum to `total` at most) those of hot keys, of
    which there are HOT at most, as a table that is kept by the driver; None if there are none."""
    found = counted.where(F.col("n") > max(FEW, total // HOT)).collect()  # HOT rows at most
    return counted.sparkSession.createDataFrame(found, counted.schema) if found else None


def salted_join(rows: DataFrame, side: DataFrame, key: str, by: str, hot: DataFrame | None, how: str = "inner") -> DataFrame:
    """rows.join(side, key, how), no task of which gets more of a hot key's rows than the share of one salt.

    hot is a table of hot_keys() whose first column has values of `key`, or None. `by` deals a hot key's
    rows to salts. side's rows of hot keys are repeated for each salt, those of other keys are not.
    """
    if hot is None:
        return rows.join(side, key, how)
    hot = F.broadcast(hot.select(F.col(hot.columns[0]).alias("_hot")))
    dealt = F.when(F.col("_hot").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int"))
    salted = rows.join(hot, F.col(key) == F.col("_hot"), "left").withColumn("_salt", dealt).drop("_hot")
    every = F.when(F.col("_hot").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.lit(SALTS - 1)))
    repeated = side.join(hot, F.col(key) == F.col("_hot"), "left").withColumn("_salt", F.explode(every)).drop("_hot")
    return salted.join(repeated, [key, "_salt"], how).drop("_salt")


def pointed_at(rows: DataFrame, own: Column, keys: DataFrame, bits: int) -> DataFrame:
    """rows with _hit: whether `own` may be among keys (their only column): true for all that are, and few
    others. Keys set bits of a map of 2**bits, which is broadcast, so the rows aren't shuffled. A
    null is never hit."""
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(1 << bits)) + 1
    key = F.col(keys.columns[0])
    maps = keys.groupBy(F.bitmap_bucket_number(place(key)).alias("_map")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(place(key))).alias("_bits"))
    at = F.when(own.isNotNull(), place(own))
    rows = rows.withColumns({"_at": F.bitmap_bit_position(at), "_map": F.bitmap_bucket_number(at)}).join(F.broadcast(maps), "_map", "left")
    byte = F.conv(F.hex(F.substring("_bits", (F.col("_at") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    hit = F.call_function("getbit", byte, F.pmod("_at", F.lit(8)).cast("int")) == 1
    return rows.withColumn("_hit", F.coalesce(hit, F.lit(False))).drop("_map", "_at", "_bits")


def long_id(name: str) -> Column:
    """The id column as a long; an id that is no whole number is null, and treated as a null id."""
    return F.col(f"`{name}`").try_cast("long")


def code_point_order(col: Column) -> Column:
    """A sort key in code point order: UTF-8 bytes sort as code points do."""
    return F.encode(col, "utf-8")


def only(df: DataFrame, names: Iterable[str]) -> DataFrame:
    return df.select(*[F.col(f"`{n}`") for n in names])


#: Most that an Arrow batch of texts may hold: rows, and bytes beyond which no further row is added.
BATCH_ROWS, BATCH_BYTES = 1000, 16 << 20


def in_small_batches(df: DataFrame) -> DataFrame:
    """df itself, after the session's Arrow batches were lowered to BATCH_ROWS and BATCH_BYTES where they held
    more: rows of texts are long, and a batch lies in the executor's and in the worker's memory at
    once. Plans are made when they are run, so the session keeps the lower settings."""
    conf = df.sparkSession.conf
    for name, most in (("maxRecordsPerBatch", BATCH_ROWS), ("maxBytesPerBatch", BATCH_BYTES)):
        key = f"spark.sql.execution.arrow.{name}"
        now = conf.get(key).lower().removesuffix("b")
        if not (now.isdigit() and 0 < int(now) <= most):
            conf.set(key, str(most))
    return df


_KEPT = "signfold_worker_cache"


def per_process(key, make):
    """make()'s value, kept by the worker process, which serves one task after the other, until another key is
    asked for or drop_kept() is called: a stage's caches don't lie beside those of the next. For
    caches that change no result.

    Functions travel to workers by value, their module's globals with them, so that a global would be new
    in each task; a module of its own name stays.
    """
    kept = sys.modules.setdefault(_KEPT, types.ModuleType(_KEPT)).__dict__
    if key not in kept:
        drop_kept()
        kept[key] = make()
    return kept[key]


def drop_kept() -> None:
    """Frees what per_process() keeps; for tasks that need the room themselves."""
    if _KEPT in sys.modules:
        sys.modules[_KEPT].__dict__.clear()


def open_shared(uri: str):
    """(pyarrow file system, path) for a URI in the shared folder; works for any store that
    pyarrow knows (local, HDFS, S3, GCS)."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri)


def commit_file(uri: str, write) -> int:
    """Calls write(stream) on a file beside uri and moves it there when complete, so that a task
    that runs twice leaves one whole file. Returns its bytes."""
    filesystem, path = open_shared(uri)
    filesystem.create_dir(path.rsplit("/", 1)[0], recursive=True)
    part = f"{path}.{uuid.uuid4().hex}.tmp"
    with filesystem.open_output_stream(part, compression=None) as out:
        write(out)
    filesystem.move(part, path)
    return filesystem.get_file_info(path).size
