"""Quality by compression: which dictionary, of good or of bad texts, makes a text smaller?

Two Zstandard dictionaries are built from labelled texts, one of each label. A text is cut into
pieces, and each is compressed with either dictionary. The difference of the sizes by the size is
the raw score; a logistic curve over it, and over how well the text compresses at all, fitted on
labelled texts that neither dictionary has seen, makes it a probability.

A fit uses a bounded number of labelled rows, of each the whole text: pieces from all over the
texts build the dictionaries, and the other rows' texts are compressed where they lie, so that only
their three numbers reach the driver.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import drop_kept, forget, in_small_batches, long_id, stored


@dataclass(frozen=True)
class Fit:
    """sample: labelled rows of each label that a fit uses at most, the first by a hash of the id; half
    of them build dictionaries, half calibrate. cut: bytes of a piece that a dictionary is built from.
    cuts: pieces of each label at most, the first by a hash of id and place, of whole texts. piece: bytes that
    are compressed at a time when a text is scored, whole texts always. ridge: weight of the penalty
    of the curve."""

    sample: int = 3000
    cut: int = 2048
    cuts: int = 16_384
    dictionary: int = 112_640
    piece: int = 4096
    level: int = 3
    ridge: float = 1e-3
    threshold: float = 0.7


@dataclass
class Model:
    good: bytes
    bad: bytes
    weights: list[float]
    center: list[float]
    scale: list[float]
    prior: float
    fit: Fit = field(default_factory=Fit)


class Compressors:
    def __init__(self, model: Model):
        self.piece = model.fit.piece
        make = lambda d: zstandard.ZstdCompressor(dict_data=d, level=model.fit.level, write_content_size=False, write_checksum=False, write_dict_id=False)
        dicts = [zstandard.ZstdCompressionDict(d) for d in (model.good, model.bad)]
        for d in dicts:
            d.precompute_compress(level=model.fit.level)
        self.good, self.bad = make(dicts[0]), make(dicts[1])
        self.plain = zstandard.ZstdCompressor(level=model.fit.level, write_content_size=False)

    def features(self, text: str | None) -> tuple[float, float, float]:
        """(difference, ratio, gain) over the whole text: the sizes' normalised difference, the size
        without a dictionary by the text's, and how much the better dictionary takes off."""
        raw = (text or "").encode("utf-8", "surrogatepass")
        if not raw:
            return 0.0, 1.0, 0.0
        good = bad = plain = 0
        for k in range(0, len(raw), self.piece):
            part = raw[k : k + self.piece]
            good += len(self.good.compress(part))
            bad += len(self.bad.compress(part))
            plain += len(self.plain.compress(part))
        return (bad - good) / max(good, bad), plain / len(raw), (plain - min(good, bad)) / plain


def _expand(f: np.ndarray) -> np.ndarray:
    d, r, g = f.T
    return np.stack([d, np.log(r), g, d * g, np.log(r) ** 2], axis=1)


def _probability(f: np.ndarray, m: Model) -> np.ndarray:
    x = (_expand(f) - m.center) / m.scale
    z = m.weights[0] + x @ np.array(m.weights[1:])
    return 1 / (1 + np.exp(-np.clip(z, -50, 50)))


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float) -> np.ndarray:
    """Newton's method with a penalty on all weights but the first."""
    x = np.column_stack([np.ones(len(x)), x])
    w, penalty = np.zeros(x.shape[1]), ridge * len(x) * np.eye(x.shape[1])
    penalty[0, 0] = 1e-9
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -50, 50)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + penalty + 1e-9 * np.eye(len(w)), x.T @ (y - p) - penalty @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def _dictionary(cuts: list[bytes], size: int) -> bytes:
    try:
        return zstandard.train_dictionary(size, cuts).as_bytes()
    except zstandard.ZstdError:
        return b"".join(cuts)[-size:]


def _calibrated(model: Model, features: np.ndarray, y: np.ndarray) -> Model:
    x = _expand(features)
    model.center, model.scale = x.mean(axis=0).tolist(), np.maximum(x.std(axis=0), 1e-9).tolist()
    model.weights = _logistic((x - model.center) / model.scale, y, model.fit.ridge).tolist()
    return model


def _plain_model(counts: dict[int, int], fit: Fit) -> Model:
    total = sum(counts.values())
    return Model(b"", b"", [0.0] * 6, [0.0] * 5, [1.0] * 5, counts.get(1, 0) / total if total else 0.5, fit)


def fit_texts(rows: list[tuple[str | None, int]], fit: Fit = Fit()) -> Model:
    """A model of (text, label 0 or 1) rows in a fixed order, in this process. With fewer than four rows of a
    label, every score is the share of label 1, or one half."""
    by = {y: [(t or "").encode("utf-8", "surrogatepass") for t, label in rows if label == y] for y in (0, 1)}
    model = _plain_model({y: len(of) for y, of in by.items()}, fit)
    if min(map(len, by.values())) < 4:
        return model
    cuts = {y: [t[k : k + fit.cut] for t in of[::2] for k in range(0, len(t), fit.cut)][: fit.cuts] for y, of in by.items()}
    model.good, model.bad = _dictionary(cuts[1], fit.dictionary), _dictionary(cuts[0], fit.dictionary)
    if not model.good or not model.bad:
        return _plain_model({y: len(of) for y, of in by.items()}, fit)
    c = Compressors(model)
    features = np.array([c.features(t.decode("utf-8", "surrogatepass")) for y in (1, 0) for t in by[y][1::2]])
    return _calibrated(model, features, np.array([1.0] * len(by[1][1::2]) + [0.0] * len(by[0][1::2])))


def held_out(id_col: Column) -> Column:
    """Rows whose labels no fit may see: the CRC of the id as text leaves 2 by 4."""
    return F.coalesce(F.pmod(F.crc32(F.encode(id_col.cast("string"), "utf-8")), F.lit(4)) == 2, F.lit(False))


def _usable(labels: DataFrame, id_col: str, label_col: str) -> DataFrame:
    """(_id, _y): labels that a fit may use, one for each id; an id with both labels has none."""
    key, label = F.col(f"`{id_col}`"), F.col(f"`{label_col}`").try_cast("int")
    seen = labels.where(label.isin(0, 1) & key.isNotNull() & ~held_out(key)).groupBy(long_id(id_col).alias("_id"))
    return seen.agg(F.min(label).alias("_y"), F.max(label).alias("_top")).where("_id is not null and _y = _top").select("_id", "_y")


def fit_quality(docs: DataFrame, labels: DataFrame, fit: Fit = Fit(), id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Model:
    """Fits on at most fit.sample rows of each label, whole texts.

    Rows whose label is null or not 0 or 1, whose id is null or no number, or whose id has both labels
    don't count; repeated labels count once. Of documents with the same id, the least text counts; a
    null text counts as empty. Without documents or with fewer than four of a label, every score is
    the share of label 1, or one half. Reruns agree.
    """
    spark, usable = docs.sparkSession, _usable(labels, id_col, label_col)
    order = F.xxhash64(F.lit(11), "_id")
    chosen = []
    for y in (0, 1):
        part = usable.where(F.col("_y") == y).orderBy(order, "_id").limit(fit.sample).collect()  # ids alone
        chosen += [(r["_id"], y, k % 2 == 0) for k, r in enumerate(part)]
    known = F.broadcast(spark.createDataFrame(chosen, "_id long, _y int, _build boolean"))
    text = F.encode(F.coalesce(F.col(f"`{text_col}`"), F.lit("")), "utf-8")
    rows = docs.select(long_id(id_col).alias("_id"), text.alias("_t")).join(known, "_id")
    rows = stored(rows.groupBy("_id", "_y", "_build").agg(F.min("_t").alias("_t")), "labelled")
    counts = {r["_y"]: r["n"] for r in rows.groupBy("_y").agg(F.count("*").alias("n")).collect()}
    model = _plain_model(counts, fit)
    if min(counts.get(0, 0), counts.get(1, 0)) < 4:
        forget(rows)
        return model
    places = F.explode(F.sequence(F.lit(0), F.floor((F.length("_t") - 1) / fit.cut).cast("int")))
    cuts = rows.where("_build and length(_t) > 0").select("_id", "_y", "_t", places.alias("_k"))
    cuts = cuts.select("_id", "_y", "_k", F.xxhash64(F.lit(13), "_id", "_k").alias("_h"), F.col("_t").substr(F.col("_k") * fit.cut + 1, F.lit(fit.cut)).alias("_cut"))
    words = [[bytes(r["_cut"]) for r in cuts.where(F.col("_y") == y).orderBy("_h", "_id", "_k").limit(fit.cuts).collect()] for y in (0, 1)]  # fit.cuts * fit.cut bytes each
    model.bad, model.good = (_dictionary(w, fit.dictionary) if w else b"" for w in words)
    if not model.good or not model.bad:
        forget(rows)
        return _plain_model(counts, fit)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = Compressors(model)
        for batch in batches:
            found = np.array([c.features(t.as_py().decode("utf-8", "replace")) for t in batch.column(2)]).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *map(pa.array, found.T)], ["_id", "_y", "d", "r", "g"])

    others = in_small_batches(rows.where("not _build").select("_id", "_y", "_t")).mapInArrow(run, "_id long, _y int, d double, r double, g double")
    numbers = sorted(tuple(r) for r in others.collect())  # five numbers of fit.sample rows
    forget(rows)
    if len({n[1] for n in numbers}) < 2:
        return _plain_model(counts, fit)
    return _calibrated(model, np.array([n[2:] for n in numbers]), np.array([float(n[1]) for n in numbers]))


def quality_scores(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, held_out, score and predicted of each row, over its whole text.

    Null texts count as empty and have a score like others. Repeated rows each give a row; an id that is
    no number is null, and a null id is not held out. An empty table gives an empty one."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_kept()
        m = model  # travels with the function: two dictionaries and a few weights
        compressors = Compressors(m) if m.good and m.bad else None
        for batch in batches:
            if compressors and batch.num_rows:
                scores = _probability(np.array([compressors.features(t.as_py()) for t in batch.column(1)]), m)
            else:
                scores = np.full(batch.num_rows, m.prior)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], [id_col, "score"])

    rows = docs.select(long_id(id_col).alias(id_col), F.col(f"`{text_col}`"))
    out = in_small_batches(rows).mapInArrow(run, f"`{id_col}` long, score double")
    return out.select(F.col(f"`{id_col}`"), held_out(F.col(f"`{id_col}`")).alias("held_out"), "score", (F.col("score") >= model.fit.threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows of docs whose score reaches the threshold, columns as they are, whatever their names. Null texts
    count as empty; repeated rows stay or go together; an empty table gives an empty one."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_kept()
        m = model  # travels with the function: two dictionaries and a few weights
        compressors = Compressors(m) if m.good and m.bad else None
        for batch in batches:
            if not batch.num_rows:
                continue
            at = batch.schema.get_field_index(text_col)
            scores = _probability(np.array([compressors.features(t.as_py()) for t in batch.column(at)]), m) if compressors else np.full(batch.num_rows, m.prior)
            yield batch.filter(pa.array(scores >= m.fit.threshold))

    return in_small_batches(docs).mapInArrow(run, docs.schema)
