"""Near-duplicate documents by SetSketch registers, a joint likelihood, and exact confirmation.

1. One pass over the texts gives each document its set of word shingles (as 64-bit hashes), a
   128-bit fingerprint of that set and `m` registers. Register i is the truncated exponent of the
   least of exponential variables, one for each shingle, so registers of a union are the maxima.
2. Documents with the same fingerprint are one class; its least id stands for it.
3. Registers are banded; classes that agree in all registers of a band meet in a bucket.
4. In a bucket, all members are tested against one pivot, not against each other. Buckets whose
   members are then still in several components are tested again with their most linked member,
   and at last all pairs across components in a bucket are tested: pairs within a component change
   nothing. In a crowded bucket this is done in blocks of bounded size, where one product of matrices
   counts what the sets share, and only pairs that may link leave the block.
5. A test first asks the registers: the likelihood of the counts of lower, equal and higher registers
   is maximised over the similarity, and a pair goes on unless the threshold is far less likely
   than the maximum. What goes on is confirmed on the full shingle sets.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import drop_kept, forget, hot_keys, in_small_batches, long_id, pointed_at, salted_join, stored
from .components import components

_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
_U64 = np.uint64


@dataclass(frozen=True)
class SketchParams:
    """shingle: words of one. bands * rows registers. base, rate: spacing and scale of registers.
    percent: least similarity in percent. log_odds: a pair is dropped by its registers only if the
    threshold is less likely than the best similarity by that many nats. marks: most registers, as
    marks of four bits, in which the members of a bucket may differ to be paired; a pair at the least
    similarity differs in 24 of 128 on average, with a deviation of 4.4. crowd: a bucket with more
    members is searched in blocks. block: members of a block, about. block_shingles: shingles of all of
    them, about. filter_bits: texts whose sets are wanted are told by a map of 2**filter_bits bits (8 MB)."""

    shingle: int = 5
    percent: int = 80
    bands: int = 32
    rows: int = 4
    base: float = 1.001
    rate: float = 20.0
    limit: int = 65534
    log_odds: float = 16.0
    marks: int = 54
    crowd: int = 48
    block: int = 1024
    block_shingles: int = 2_000_000
    filter_bits: int = 26
    seed: int = 20240501

    @property
    def m(self) -> int:
        return self.bands * self.rows


class _WordHash(dict):
    """Hashes of words, bounded by being emptied."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 200_000:
            self.clear()
        value = self[word] = xxhash.xxh64_intdigest(word)
        return value


def _mixed(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> _U64(33))
    x = x * _U64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U64(33))
    x = x * _U64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U64(33))


def shingle_set(text: str | None, size: int, hashes: dict) -> np.ndarray:
    """Sorted distinct hashes of a text's word shingles; with fewer words the whole sequence is one."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return np.empty(0, _U64)
    h = np.fromiter(map(hashes.__getitem__, words), _U64, len(words))
    width = min(size, len(h))
    total = np.full(len(h) - width + 1, width, _U64)
    for k in range(width):
        total = _mixed(total + h[k : k + len(total)])
    return np.unique(total)


class Registers:
    """SetSketch registers of sets of hashes."""

    def __init__(self, p: SketchParams):
        rng = np.random.Generator(np.random.PCG64(p.seed))
        self.factor = rng.integers(0, 2**64, p.m, _U64) | _U64(1)
        self.shift = rng.integers(0, 2**64, p.m, _U64)
        self.p, self.buffer = p, np.empty((1024, p.m), _U64)

    def of(self, hashes: np.ndarray) -> np.ndarray:
        top = np.zeros(self.p.m, _U64)
        for k in range(0, len(hashes), len(self.buffer)):
            part = hashes[k : k + len(self.buffer), None]
            out = self.buffer[: len(part)]
            np.multiply(part, self.factor, out=out)
            np.add(out, self.shift, out=out)
            np.maximum(top, out.max(axis=0), out=top)
        gap = ((~top).astype(np.float64) + 0.5) * 2.0**-64
        least = -np.log1p(-gap) / self.p.rate
        return np.clip(np.floor(1 - np.log(least) / math.log(self.p.base)), 0, self.p.limit + 1).astype("<u2")


def _marks(regs: np.ndarray) -> np.ndarray:
    nibbles = _mixed(regs.astype(_U64)) & _U64(15)
    nibbles = np.concatenate([nibbles, np.zeros(-len(nibbles) % 16, _U64)]).reshape(-1, 16)
    return np.bitwise_or.reduce(nibbles << (_U64(4) * np.arange(16, dtype=_U64)), axis=1).view(np.int64)


def _marks_differ(a: Column, b: Column, p: SketchParams) -> Column:
    def one(k: int) -> Column:
        x = F.get(a, F.lit(k)).bitwiseXOR(F.get(b, F.lit(k)))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2))
        return F.bit_count(x.bitwiseAND(F.lit(0x1111111111111111)))

    return reduce(lambda x, y: x + y, [one(k) for k in range(-(-p.m // 16))])


def similarity_likelihood(regs_a: np.ndarray, regs_b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, base: float):
    """(best similarity, log likelihood at it, function of a similarity) for pairs of register rows.

    With set sizes known, a register of a is above b's with probability p(u - v J), below with
    p(v - u J), equal otherwise; u and v are the shares of the sizes, p(x) = -log_base(1 - x (base-1)/base).
    """
    up = (regs_a > regs_b).sum(axis=1)
    down = (regs_a < regs_b).sum(axis=1)
    same = regs_a.shape[1] - up - down
    u = n_a / (n_a + n_b)
    v = 1 - u
    most = np.minimum(u / v, v / u)

    def log_likelihood(j):
        p = lambda x: -np.log1p(-np.maximum(x, 0) * (base - 1) / base) / math.log(base)
        above, below = p(u - v * j), p(v - u * j)
        tiny = 1e-300
        return up * np.log(above + tiny) + down * np.log(below + tiny) + same * np.log(np.maximum(1 - above - below, 0) + tiny)

    low, high = np.zeros(len(u)), most.copy()
    for _ in range(40):  # concave: narrowed by thirds
        x, y = low + (high - low) / 3, high - (high - low) / 3
        left = log_likelihood(x) > log_likelihood(y)
        low, high = np.where(left, low, x), np.where(left, y, high)
    best = (low + high) / 2
    return best, log_likelihood(best), log_likelihood


def sketched(docs: DataFrame, p: SketchParams, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, set_key binary, regs binary, marks array<long>) of each row; a mark is four
    bits of a register, sixteen to a long.

    Null and wordless texts have 0 shingles and null columns else. Repeated rows each give a row; an id
    that is no number is null; an empty table gives an empty one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_kept()
        hashes, registers = _WordHash(), Registers(p)
        for batch in batches:
            sizes, keys, regs, marks = [], [], [], []
            for text in batch.column(1):
                s = shingle_set(text.as_py(), p.shingle, hashes)
                sizes.append(len(s))
                keys.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None)
                r = registers.of(s) if len(s) else None
                regs.append(None if r is None else r.tobytes())
                marks.append(None if r is None else _marks(r))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(keys, pa.binary()), pa.array(regs, pa.binary()), pa.array(marks, pa.list_(pa.int64()))], ["id", "n_shingles", "set_key", "regs", "marks"])

    rows = docs.select(long_id(id_col).alias("id"), F.col(f"`{text_col}`").alias("text"))
    return in_small_batches(rows).mapInArrow(run, "id long, n_shingles long, set_key binary, regs binary, marks array<long>")


def shingle_sets(docs: DataFrame, p: SketchParams, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, shingles array<long>) of each row; none for null and wordless texts. Repeated rows each give a row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_kept()
        hashes = _WordHash()
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                sets = [shingle_set(t.as_py(), p.shingle, hashes).view(np.int64) for t in part.column(1)]
                offsets = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int32)
                values = pa.array(np.concatenate(sets))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(pa.array(offsets), values)], ["id", "shingles"])

    rows = docs.select(long_id(id_col).alias("id"), F.col(f"`{text_col}`").alias("text"))
    return in_small_batches(rows).mapInArrow(run, "id long, shingles array<long>")


def _plausible(p: SketchParams):
    @F.pandas_udf("boolean")
    def plausible(regs_a, regs_b, n_a, n_b):
        import pandas as pd

        if not len(regs_a):
            return pd.Series([], dtype=bool)
        rows = lambda x: np.frombuffer(b"".join(x), "<u2").reshape(len(x), p.m)
        na, nb = n_a.to_numpy(float), n_b.to_numpy(float)
        best, top, at = similarity_likelihood(rows(regs_a), rows(regs_b), na, nb, p.base)
        goal = p.percent / 100
        return pd.Series((best >= goal) | (top - at(np.minimum(goal, np.minimum(na / nb, nb / na))) <= p.log_odds))

    return plausible


class _Search:
    """Finds the links between classes; every test that was made is remembered."""

    def __init__(self, docs: DataFrame, classes: DataFrame, p: SketchParams, id_col: str, text_col: str):
        self.p = p
        width = 2 * p.rows
        keys = F.transform(F.sequence(F.lit(0), F.lit(p.bands - 1)), lambda k: F.xxhash64(k, F.substring(F.col("regs"), k * width + 1, F.lit(width))))
        bands = classes.select("rep", F.explode(keys).alias("bucket"))
        shared = bands.groupBy("bucket").agg(F.min("rep").alias("low"), F.max("rep").alias("high"), F.count("*").alias("n")).where("low < high")
        shared = stored(shared.select("bucket", "low", "n"), "shared")
        self.hot = hot_keys(shared.select("bucket", "n"), classes.count() * p.bands)
        self.members = stored(salted_join(bands, shared.select("bucket", "low"), "bucket", "rep", self.hot), "buckets")
        met = self.members.select("rep").distinct()
        self.classes = stored(classes.join(met, "rep", "left_semi"), "met")
        texts = docs.select(long_id(id_col).alias("id"), F.col(f"`{text_col}`").alias("text"))
        wanted = pointed_at(texts, F.col("id"), self.classes.select("rep"), p.filter_bits).where("_hit")
        # an id that stands for several texts has a row for each: a pair links if any two of them do
        self.sets = stored(shingle_sets(wanted, p, "id", "text").withColumnRenamed("id", "rep"), "sets")
        self.scratch = [shared, self.members, self.classes, self.sets]
        self.tested: DataFrame | None = None
        self.links: DataFrame | None = None

    def test(self, pairs: DataFrame) -> None:
        """pairs (a, b) with a < b. A pivot is in the pairs of a whole bucket, so its pairs are salted."""
        p, side = self.p, self.classes.select("rep", "n", "regs")
        pairs = pairs.distinct()
        if self.tested is not None:
            pairs = pairs.join(self.tested, ["a", "b"], "left_anti")
        pairs = stored(pairs, "pairs")
        ends = pairs.select(F.explode(F.array("a", "b")).alias("rep")).groupBy("rep").agg(F.count("*").alias("n"))
        hot = hot_keys(ends, 2 * pairs.count())
        b = side.select(F.col("rep").alias("b"), F.col("n").alias("n_b"), F.col("regs").alias("regs_b"))
        a = side.select(F.col("rep").alias("a"), F.col("n").alias("n_a"), F.col("regs").alias("regs_a"))
        met = salted_join(salted_join(pairs, a, "a", "b", hot), b, "b", "a", hot)
        sized = met.where(100 * F.least("n_a", "n_b") >= p.percent * F.greatest("n_a", "n_b"))
        likely = stored(sized.where(_plausible(p)("regs_a", "regs_b", "n_a", "n_b")).select("a", "b").distinct(), "likely")
        in_a = self.sets.select(F.col("rep").alias("a"), F.col("shingles").alias("in_a"))
        in_b = self.sets.select(F.col("rep").alias("b"), F.col("shingles").alias("in_b"))
        both = F.size(F.array_intersect("in_a", "in_b")).cast("long")
        met = salted_join(salted_join(likely, in_b, "b", "a", hot), in_a, "a", "b", hot)
        met = met.select("a", "b", (F.size("in_a") + F.size("in_b")).cast("long").alias("n"), both.alias("both"))
        links = stored(met.where(100 * F.col("both") >= p.percent * (F.col("n") - F.col("both"))).select("a", "b"), "links")
        self.scratch += [pairs, likely, links]
        self.tested = likely if self.tested is None else self.tested.union(likely)
        self.links = links if self.links is None else self.links.union(links)

    def split_buckets(self) -> DataFrame:
        """Members of buckets that hold several components: (bucket, rep, component, degree)."""
        found = components(self.links)
        ends = self.links.select("a").union(self.links.select("b")).groupBy(F.col("a").alias("rep")).agg(F.count("*").alias("degree"))
        sizes = self.classes.select("rep", F.col("n").alias("size"))
        named = self.members.select("bucket", "rep").join(found.withColumnRenamed("node", "rep"), "rep", "left").join(ends, "rep", "left").join(sizes, "rep")
        named = named.select("bucket", "rep", "size", F.coalesce("component", "rep").alias("component"), F.coalesce("degree", F.lit(0)).alias("degree"))
        mixed = named.groupBy("bucket").agg(
            F.min("component").alias("least"), F.max("component").alias("most"), F.count("*").alias("members"), F.sum("size").alias("shingles"), F.max(F.struct("degree", "rep", "component")).alias("top")
        ).where("least < most")
        both = salted_join(named, mixed.select("bucket", "top", "members", "shingles"), "bucket", "rep", self.hot)
        self.scratch.append(stored(both, "mixed"))
        return self.scratch[-1]

    def crowded_pairs(self, crowds: DataFrame) -> DataFrame:
        """Pairs across components in crowded buckets that may link, one for two components and block.

        The members outside the component with the bucket's most linked member, in blocks, meet all
        members, in blocks. What they share is counted on 31 bits of each hash. Hashes of a set that
        fall together lower the count by no more than the set has lost by them, which is added; hashes of
        two sets that fall together raise it. The pair is confirmed later on the full sets.
        """
        p = self.p
        sets = self.sets.select("rep", F.transform("shingles", lambda x: x.bitwiseAND(F.lit(2**31 - 1)).cast("int")).alias("shingles"))
        # as many blocks as bound both the members of one and their shingles
        part = F.greatest(F.floor(F.col("members") / p.block), F.floor(F.col("shingles") / p.block_shingles)).cast("int") + 1
        dealt = crowds.withColumns({"parts": part, "part": F.pmod(F.xxhash64("rep"), part).cast("int"), "odd": F.col("component") != F.col("top.component")})
        every = F.sequence(F.lit(0), F.col("parts") - 1)
        left = dealt.where("odd").select("bucket", F.col("part").alias("i"), F.explode(every).alias("j"), F.lit(True).alias("is_left"), "rep", "component")
        blocks = left.select("bucket", "i").distinct()
        right = dealt.select("bucket", "part", "rep", "component").join(blocks, "bucket").select("bucket", "i", F.col("part").alias("j"), F.lit(False).alias("is_left"), "rep", "component")
        rows = left.union(right).join(sets, "rep")
        percent = p.percent

        def meet(key: tuple, table: pa.Table) -> pa.Table:
            is_left = table.column("is_left").to_numpy()
            rep, component = table.column("rep").to_numpy(), table.column("component").to_numpy()
            lists = table.column("shingles").combine_chunks()
            sizes = lists.value_lengths().to_numpy().astype(np.int64)
            words, inverse, counts = np.unique(lists.flatten().to_numpy(), return_inverse=True, return_counts=True)
            row = np.repeat(np.arange(len(sizes)), sizes)
            common = counts[inverse] > 1
            number = np.cumsum(counts > 1) - 1
            row, column = row[common], number[inverse[common]]
            order = np.argsort(column, kind="stable")
            row, column = row[order], column[order]
            lost = np.bincount(row[1:][(row[1:] == row[:-1]) & (column[1:] == column[:-1])], minlength=len(sizes))
            place = np.where(is_left, np.cumsum(is_left), np.cumsum(~is_left)) - 1
            lefts, rights = np.flatnonzero(is_left), np.flatnonzero(~is_left)
            both = np.zeros((len(lefts), len(rights)), np.float32)
            width = 2048
            for low in range(0, int(column[-1]) + 1 if len(column) else 0, width):
                s, e = np.searchsorted(column, [low, low + width])
                r, c = row[s:e], column[s:e] - low
                a, b = np.zeros((len(lefts), width), np.float32), np.zeros((len(rights), width), np.float32)
                a[place[r[is_left[r]]], c[is_left[r]]] = 1
                b[place[r[~is_left[r]]], c[~is_left[r]]] = 1
                both += a @ b.T
            sure = both.astype(np.float64)
            both = sure + 3 + np.minimum(lost[lefts][:, None], lost[rights][None, :])
            total = sizes[lefts][:, None] + sizes[rights][None, :]
            x, y = np.nonzero((100 * both >= percent * (total - both)) & (component[lefts][:, None] != component[rights][None, :]))
            x, y = lefts[x], rights[y]
            pairs = np.stack([np.minimum(component[x], component[y]), np.maximum(component[x], component[y])], axis=1)
            sure = sure[place[x], place[y]]
            over = 3 + 4 * (sizes[x] * sizes[y] / 2**31)
            order = np.argsort(-sure / (sizes[x] + sizes[y] - sure), kind="stable")  # the likeliest stands for its components
            _, first = np.unique(pairs[order], axis=0, return_index=True)
            certain = 100 * (sure - over) >= percent * (sizes[x] + sizes[y] - sure + over)
            keep = np.union1d(order[first], np.flatnonzero(~certain))
            x, y = rep[x[keep]], rep[y[keep]]
            return pa.table({"a": np.minimum(x, y), "b": np.maximum(x, y)})

        return rows.groupBy("bucket", "i", "j").applyInArrow(meet, "a long, b long")

    def run(self) -> DataFrame:
        pair = lambda x, y: [F.least(x, y).alias("a"), F.greatest(x, y).alias("b")]
        self.test(self.members.where("rep <> low").select(*pair("low", "rep")))
        mixed = self.split_buckets()
        self.test(mixed.where("component <> top.component").select(*pair(F.col("rep"), F.col("top.rep"))))
        mixed = self.split_buckets()
        marked = mixed.where(F.col("members") <= self.p.crowd).join(self.classes.select("rep", "marks"), "rep").select("bucket", "rep", "component", "marks")
        other = marked.select("bucket", *[F.col(c).alias(f"other_{c}") for c in ("rep", "component", "marks")])
        meets = F.expr("rep < other_rep and component <> other_component") & (_marks_differ(F.col("marks"), F.col("other_marks"), self.p) <= self.p.marks)
        self.test(marked.join(other, "bucket").where(meets).select(F.col("rep").alias("a"), F.col("other_rep").alias("b")))
        self.test(self.crowded_pairs(mixed.where(F.col("members") > self.p.crowd)))
        return self.links


def near_duplicates(docs: DataFrame, params: SketchParams = SketchParams(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row of docs: id, n_shingles, component_id, kept (id = component_id).

    Null or wordless texts have no shingles and link with nothing. Rows with the same id are one
    document and share its component. A null id links with nothing, has a null component and is
    kept. An empty table gives an empty one; other columns don't matter.
    """
    sk = stored(sketched(docs, params, id_col, text_col), "sketches")
    named = sk.where("n_shingles > 0 and id is not null")
    classes = stored(
        named.groupBy("set_key").agg(F.min("id").alias("rep"), F.count("*").alias("copies"), F.first("n_shingles").alias("n"), F.first("regs").alias("regs"), F.first("marks").alias("marks")), "classes"
    )
    search = _Search(docs, classes, params, id_col, text_col)
    links = search.run()
    hot = hot_keys(classes.select("set_key", F.col("copies").alias("n")), sk.count())
    copies = salted_join(named.select("set_key", "id"), classes.select("set_key", "rep"), "set_key", "id", hot).where("id <> rep").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    found = components(reduce(DataFrame.union, [links, copies])).withColumnRenamed("node", "id")
    forget(classes, *search.scratch)
    # rows without an id meet nothing; a join would bring all of them to one task
    met = sk.where("id is not null").join(found, "id", "left")
    met = met.select("id", "n_shingles", "component").union(sk.where("id is null").select("id", "n_shingles", F.lit(None).cast("long")))
    component = F.coalesce("component", "id")
    return met.select("id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))


def without_near_duplicates(docs: DataFrame, params: SketchParams = SketchParams(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that near_duplicates() keeps, all columns as they are: the least id of each group.
    Rows with the same id are one document and stay or go together. Rows with a null id stay.

    Ids that go set bits of a broadcast map of fixed size; only rows that it points at are joined, so
    the other texts aren't shuffled.
    """
    found = near_duplicates(docs, params, id_col, text_col)
    gone = stored(found.where("not kept").groupBy(F.col("id").alias("rep")).agg(F.count("*").alias("n")), "gone")
    hot = hot_keys(gone, gone.agg(F.sum("n")).first()[0] or 0)
    names = docs.columns
    rows = docs.select(long_id(id_col).alias("_nd_id"), F.struct(*[F.col(f"`{c}`") for c in names]).alias("_nd_row"))
    pointed = pointed_at(rows, F.col("_nd_id"), gone.select("rep"), params.filter_bits)
    suspects = pointed.where("_hit").select(F.col("_nd_id").alias("rep"), "_nd_row")
    stay = salted_join(suspects, gone.select("rep"), "rep", "_nd_row", hot, "left_anti")
    kept = pointed.where("not _hit").select("_nd_row").union(stay.select("_nd_row"))
    return kept.select(*[F.col("_nd_row")[c].alias(c) for c in names])
