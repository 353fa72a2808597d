"""Sketches kept over streams. Counters are sums, so state is a row for each seed (and window), however
long the stream is, and micro-batches, late rows and windows add up to what a batch would give.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.encode import ORIGIN_SECOND, valid_points
from ..functions.schemes import Scheme
from ..functions.seeds import seeds_frame
from ..operators.sketch import merge, sketch_intervals
from ..sources.shared import fresh_path


def replay(spark: SparkSession, path: str, schema, files_each: int | None = 1) -> DataFrame:
    """Parquet files as a stream, in the order in which they were written; without files_each, all that are
    there are one micro-batch."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_each) if files_each else reader).parquet(path)


def replay_chunks(events: DataFrame, ts: str, batches: int = 4, flush: int | None = None) -> Iterator[str]:
    """Writes a table in chunks of time, one after the other, and yields their folder after each. A chunk may
    have many files, in no order. flush: a last chunk has one row of nulls, so many seconds after the
    table's last, to move watermarks beyond it."""
    spark = events.sparkSession
    path = fresh_path(spark, "replay")
    t = F.col(ts).cast("timestamp")
    low, high = events.agg(F.min(F.unix_seconds(t)), F.max(F.unix_seconds(t))).first()
    if low is None:
        events.limit(0).write.parquet(path)
        yield path
        return
    part = F.least(F.floor((F.unix_seconds(t) - low) * batches / (high - low + 1)), F.lit(batches - 1))
    for k in range(batches):
        events.where(part == k).write.mode("append").parquet(path)
        yield path
    if flush is not None:
        end = F.timestamp_seconds(F.lit(high + flush))
        spark.range(1).select(*[(end if f.name == ts else F.lit(None)).cast(f.dataType).alias(f.name) for f in events.schema]).write.mode("append").parquet(path)
        yield path


def replay_files(events: DataFrame, ts: str, batches: int = 4) -> str:
    """Writes a table as files in time order, one after the other, and returns their folder: the file
    source takes files in the order in which they were written."""
    return list(replay_chunks(events, ts, batches))[-1]


def with_time(events: DataFrame, ts: str = "ts", late: str = "2 hours", whole: bool = False) -> DataFrame:
    """ts as a TIMESTAMP with a watermark; tables may store it without a time zone. whole: cut to seconds."""
    t = F.col(ts).cast("timestamp")
    return events.withColumn(ts, F.date_trunc("second", t) if whole else t).withWatermark(ts, late)


def stream_sketch(stream: DataFrame, key: str, scheme: Scheme, seeds: Sequence[dict], by: Sequence = ()) -> DataFrame:
    """Running counters, by windows or groups if these are given."""
    rows = valid_points(stream, key, scheme.n).withColumn("key", F.col(key).cast("bigint"))
    rows = scheme.with_terms(rows, "key")
    known = seeds_frame(stream.sparkSession, seeds)
    return rows.crossJoin(F.broadcast(known)).groupBy(*by, "grp", "copy").agg(F.sum(scheme.sign("key")).cast("bigint").alias("x"))


def tumbling_sketch(stream: DataFrame, key: str, ts: str, width: str, scheme: Scheme, seeds: Sequence[dict], slide: str | None = None) -> DataFrame:
    """Counters of each pane (window start and end); stream needs a watermark on ts."""
    window = F.window(ts, width, slide) if slide else F.window(ts, width)
    return stream_sketch(stream, key, scheme, seeds, [window.alias("pane")])


def sliding_from_panes(panes: DataFrame, order: str, size: int) -> DataFrame:
    """Sliding windows as sums of panes that were kept."""
    from ..operators.relops import moving_sketch

    return moving_sketch(panes, order, size)


def session_intervals(stream: DataFrame, user: str, ts: str, gap: str) -> DataFrame:
    """A user's sessions as intervals of seconds: first to last event, less than gap apart."""
    found = stream.groupBy(F.col(user), F.session_window(ts, gap).alias("session")).agg(F.min(F.unix_seconds(ts)).alias("first"), F.max(F.unix_seconds(ts)).alias("last"))
    return found.select(user, (F.col("first") - ORIGIN_SECOND).alias("lo"), (F.col("last") - ORIGIN_SECOND).alias("hi"))


def run_to_memory(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Runs a streaming plan over what there is and returns its rows; for results of bounded size."""
    spark = df.sparkSession
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", fresh_path(spark, name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def run_each_batch(df: DataFrame, each: Callable[[DataFrame, int], None], mode: str = "update", checkpoint: str | None = None) -> None:
    spark = df.sparkSession
    q = df.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", checkpoint or fresh_path(spark, "each")).trigger(availableNow=True).start()
    q.awaitTermination()


def session_sketch(stream: DataFrame, user: str, ts: str, gap: str, scheme: Scheme, seeds: Sequence[dict], path: str, checkpoint: str | None = None) -> None:
    """Closed sessions' range sums, a sketch written for each micro-batch; merging them gives the whole. With a
    checkpoint, a later call goes on where the last one has ended."""
    def each(batch: DataFrame, number: int) -> None:
        sketch_intervals(batch, "lo", "hi", scheme, seeds).withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/batch={number}")

    run_each_batch(session_intervals(stream, user, ts, gap), each, "append", checkpoint)


def merged(spark: SparkSession, path: str) -> DataFrame:
    return merge(spark.read.parquet(path).select("grp", "copy", "x"))


def array_state_sketch(stream: DataFrame, group: str, key: str, weight: str, scheme: Scheme, seeds: Sequence[dict]) -> DataFrame:
    """One array of counters for each group as custom state; a negative weight takes a row back. For linear3
    and pairor3, whose signs numpy computes. Emits (group, updates, counters) for groups that changed."""
    import numpy as np
    import pandas as pd

    a, s0 = np.array([s["a"] for s in seeds], np.int64), np.array([s["s0"] for s in seeds], np.int64)
    odd = int("01" * (scheme.n // 2), 2) if scheme.name == "pairor3" else 0

    def update(name: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total, updates = (np.array(state.get[0], np.int64), state.get[1]) if state.exists else (np.zeros(len(a), np.int64), 0)
        for frame in frames:
            k = frame[key].to_numpy(np.int64)
            bits = np.bitwise_count(k[:, None] & a[None, :]).astype(np.int64) + s0 + np.bitwise_count((k | k >> 1) & odd).astype(np.int64)[:, None]
            total = total + ((1 - 2 * (bits & 1)) * frame[weight].to_numpy(np.int64)[:, None]).sum(axis=0)
            updates += len(frame)
        state.update((total.tolist(), updates))
        yield pd.DataFrame({group: [name[0]], "updates": [updates], "counters": [total.tolist()]})

    out = f"{group} {dict(stream.dtypes)[group]}, updates bigint, counters array<bigint>"
    return stream.groupBy(group).applyInPandasWithState(update, out, "counters array<bigint>, updates bigint", "update", "NoTimeout")
