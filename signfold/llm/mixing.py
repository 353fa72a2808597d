"""Sources mixed to target weights along a time-varying curriculum, with DataFrame functions only.

A source's schedule is a piecewise linear weight over training time 0..1. Its integral, scaled to
the source's target, is the source's cumulative demand of words. Documents of a source stand in a
seeded order; a document whose words begin at offset c is trained at the time at which the demand
reaches c. The mix is the documents in range order of these times.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, code_point_order, stored

#: Fixed values: (time, weight) knots of the default schedules, given to sources in turn.
EARLY = ((0.0, 2.0), (1.0, 0.5))
LEVEL = ((0.0, 1.0), (1.0, 1.0))
LATE = ((0.0, 0.25), (0.5, 0.75), (1.0, 3.0))


@dataclass(frozen=True)
class Mix:
    """weights and schedules are given to the sources in code point order, null last, repeating.
    budget: words of the mix as a share of all words. most: times that a source is taken at most.
    buckets: parts of each source whose sums are known before documents are placed."""

    weights: Sequence[float] = (3.0, 1.0, 2.0)
    schedules: Sequence[Sequence[tuple[float, float]]] = (EARLY, LEVEL, LATE)
    budget: float = 1.5
    most: int = 2
    buckets: int = 1024
    seed: str = "mix"


def words_in(text: Column) -> Column:
    return F.coalesce(F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0))), F.lit(0)).cast("long")


def pieces(knots: Sequence[tuple[float, float]]) -> list[dict[str, float]]:
    """The schedule's pieces with the share of demand before and after each, the area being 1."""
    parts = [(t0, t1, w0, w1) for (t0, w0), (t1, w1) in zip(knots, knots[1:], strict=False) if t1 > t0]
    area = sum((w0 + w1) * (t1 - t0) / 2 for t0, t1, w0, w1 in parts)
    out, before = [], 0.0
    for t0, t1, w0, w1 in parts:
        after = before + (w0 + w1) * (t1 - t0) / 2 / area
        out.append({"t0": t0, "w0": w0 / area, "slope": (w1 - w0) / (t1 - t0) / area, "before": before, "after": after})
        before = after
    return out


def _segments(knots: Sequence[tuple[float, float]]) -> Column:
    return F.array(*[F.struct(*[F.lit(float(v)).alias(k) for k, v in piece.items()]) for piece in pieces(knots)])


def demand_time(share: Column, segments: Column) -> Column:
    """The time at which the demand of a schedule reaches a share of its whole."""
    piece = F.coalesce(F.get(F.filter(segments, lambda s: s["after"] >= share), F.lit(0)), F.element_at(segments, -1))

    def inside(s: Column) -> Column:
        y = share - s["before"]
        return s["t0"] + F.when(y <= 0, 0.0).otherwise(2 * y / (s["w0"] + F.sqrt(F.greatest(s["w0"] * s["w0"] + 2 * s["slope"] * y, F.lit(0.0)))))

    return F.transform(F.array(piece), inside)[0]


def source_targets(sizes: DataFrame, mix: Mix = Mix()) -> DataFrame:
    """sizes (source, source_size) with rank, weight, target and segments.

    Targets are the smaller of weight times a level and `most` times the source's size, at the level
    at which they sum to the budget; this is what resharing excess by weight comes to. The level
    is the first at which, with sources sorted by size over weight, the next isn't full.
    """
    n = len(mix.weights)
    by_name = Window.orderBy(F.col("source").isNull(), code_point_order(F.col("source")))
    ranked = sizes.withColumn("rank", F.row_number().over(by_name) - 1)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in mix.weights]), F.pmod("rank", F.lit(n)) + 1)
    ranked = ranked.withColumns({"weight": weight, "cap": (mix.most * F.col("source_size")).cast("double")}).withColumn("full_at", F.col("cap") / F.col("weight"))
    everything = Window.partitionBy(F.lit(1))
    earlier = everything.orderBy("full_at", "rank").rowsBetween(Window.unboundedPreceding, -1)
    later = everything.orderBy("full_at", "rank").rowsBetween(Window.currentRow, Window.unboundedFollowing)
    ranked = ranked.withColumns({"total": F.lit(mix.budget) * F.sum("source_size").over(everything), "full": F.coalesce(F.sum("cap").over(earlier), F.lit(0.0)), "open": F.sum("weight").over(later)})
    level = (F.col("total") - F.col("full")) / F.col("open")
    ranked = ranked.withColumn("level", F.min(F.when(level <= F.col("full_at"), F.struct("full_at", level.alias("level")))).over(everything)["level"])
    target = F.coalesce(F.least(F.col("weight") * F.col("level"), "cap"), "cap")
    shape = F.element_at(F.array(*[F.array(F.lit(k)) for k in range(len(mix.schedules))]), F.pmod("rank", F.lit(len(mix.schedules))) + 1)[0]
    segments = F.lit(None)
    for k, knots in reversed(list(enumerate(mix.schedules))):
        segments = F.when(shape == k, _segments(knots)).otherwise(segments)
    return ranked.select("source", "rank", "source_size", "weight", target.alias("target"), segments.alias("segments"))


def mix_plan(docs: DataFrame, mix: Mix = Mix(), id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", carry: Sequence[str] = ()) -> DataFrame:
    """For each row of docs: id, source, size, source_size, target, taken and the words and training
    time of each pass (passes array<struct<words, position>>, only passes with words).

    A source's order is that of a keyed digest of the id. Pass k takes the words of the source's order
    that lie below the target less k sizes, so that all words taken are the target's whole part and
    the last document of a pass may be cut. Null or wordless texts have size 0 and are never
    taken; null sources are one source; rows with a null id are placed by their text; rows with equal
    ids are told apart by size. An empty table gives an empty one. Sums come from (source, bucket) first, so no
    task gathers a source.
    """
    # rows without an id are told apart by their texts, so that they don't all fall into one bucket
    named = F.coalesce(F.col(f"`{id_col}`").cast("string"), F.concat(F.lit("null "), F.md5(F.coalesce(F.col(f"`{text_col}`"), F.lit("")).cast("binary"))))
    digest = F.md5(F.concat(F.lit(mix.seed + ":"), named))
    first = docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{source_col}`").alias("source"), words_in(F.col(f"`{text_col}`")).alias("size"), digest.alias("digest"), *[F.col(f"`{c}`") for c in carry])
    bucket = F.floor(F.conv(F.substring("digest", 1, 8), 16, 10).cast("long") * mix.buckets / 2.0**32).cast("int")
    sized = stored(first.withColumn("bucket", bucket), "sized")
    sums = sized.groupBy("source", "bucket").agg(F.sum("size").alias("words"))
    inside = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    placed = sums.withColumns({"base": F.coalesce(F.sum("words").over(inside), F.lit(0))})
    targets = source_targets(sums.groupBy("source").agg(F.sum("words").alias("source_size")), mix)
    known = placed.alias("p").join(targets.alias("t"), F.col("p.source").eqNullSafe(F.col("t.source"))).select(F.col("p.source").alias("s"), F.col("bucket").alias("b"), "base", "source_size", "target", "segments", "rank")
    before = Window.partitionBy("source", "bucket").orderBy("digest", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
    local = sized.withColumn("local", F.coalesce(F.sum("size").over(before), F.lit(0)))
    df = local.join(known, F.col("source").eqNullSafe(F.col("s")) & (F.col("bucket") == F.col("b")))
    start, quota = F.col("base") + F.col("local"), F.floor("target")

    def one(k: int) -> Column:
        limit = quota - k * F.col("source_size")
        words = F.greatest(F.least(start + F.col("size"), limit) - start, F.lit(0)).cast("long")
        share = F.least((k * F.col("source_size") + start).cast("double") / quota, F.lit(1.0))
        return F.struct(words.alias("words"), F.when(words > 0, demand_time(share, F.col("segments"))).alias("position"))

    df = df.withColumn("passes", F.filter(F.array(*[one(k) for k in range(mix.most)]), lambda x: x["words"] > 0))
    taken = F.aggregate("passes", F.lit(0).cast("long"), lambda a, x: a + x["words"])
    return df.select("id", "source", "size", "source_size", "target", taken.alias("taken"), "passes", *carry)


def mixed(docs: DataFrame, mix: Mix = Mix(), id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", length_col: str | None = "n_chars") -> DataFrame:
    """The training sequence: rows of docs, each as often as the mix takes it, in range order of
    their training times; the text of a document that is cut ends with its last taken word.

    The plan is made without the texts. It finds them again by two hashes of the whole row; equal rows
    stand for each other, so one of them is kept for all their places. Texts are shuffled to meet the
    plan, and once more into range order.

    Null texts and wordless ones are never taken; null sources are one source; repeated rows are each taken
    as the plan says; an empty table gives an empty one; other columns stay, whatever their names.
    """
    names = docs.columns
    key = [F.xxhash64(F.lit(k), *[F.struct(F.col(f"`{c}`").isNull(), F.col(f"`{c}`")) for c in names]).alias(f"_mix_key{k}") for k in (1, 2)]
    keyed = docs.select(*key, F.col(f"`{id_col}`").alias("_mix_id"), F.col(f"`{text_col}`").alias("_mix_text"), F.col(f"`{source_col}`").alias("_mix_source"))
    keys = ["_mix_key1", "_mix_key2"]
    plan = mix_plan(keyed, mix, "_mix_id", "_mix_text", "_mix_source", carry=keys)
    places = stored(plan.select("id", "size", *keys, F.inline("passes")), "places")
    rows = docs.select(*key, F.struct(*[F.col(f"`{c}`") for c in names]).alias("_mix_row")).groupBy(*keys).agg(F.first("_mix_row").alias("_mix_row"))
    placed = places.join(rows, keys).select("id", "words", "size", "position", "_mix_row").orderBy("position", "id")
    text = F.col("_mix_row")[text_col]
    cut = F.array_join(F.slice(F.regexp_extract_all(text, F.lit(r"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+"), F.lit(0)), F.lit(1), F.col("words").cast("int")), "")
    new = placed.select("_mix_row", F.when(F.col("words") < F.col("size"), cut).otherwise(text).alias("_mix_new"))
    out = {text_col: F.col("_mix_new")}
    if length_col in names:
        out[length_col] = F.length("_mix_new").cast(docs.schema[length_col].dataType)
    return new.select(*[(out.get(c, F.col("_mix_row")[c])).alias(c) for c in names])
