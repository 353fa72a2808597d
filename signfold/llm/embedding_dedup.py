"""Near-duplicate embeddings by an exact metric range join.

Angles between vectors are a metric. Pivots (a bounded sample) split the vectors of a label into
cells: a vector's home is the cell of its nearest pivot. If x and y lie within an angle t of each other, then
by the triangle inequality x is no further than 2 t from being at home with y's pivot, and no
further from that pivot than the cell's radius and t; x is copied to the cells for which both hold.
A pair across cells is looked for in the lower cell alone, so each pair meets once. Cells join
independently, in blocks of bounded size; a block gives each vector's count of links and a forest
of its components, not the pairs.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, hot_keys, long_id, salted_join, stored
from .components import components


@dataclass(frozen=True)
class RangeJoin:
    """cosine: least similarity of a link. sample: vectors that pivots are drawn from at most. cell: vectors
    of a label for each of its pivots at least. pivots: of a label; None for as many as make the work
    least, by an estimate on the sample. block: vectors of a side of a block. copy_cost: what a copy of
    a vector in a further cell costs, in compared pairs. copies: of a vector in further cells, on average by
    the estimate, at most."""

    cosine: float = 0.93
    sample: int = 4096
    cell: int = 2048
    pivots: int | None = None
    block: int = 1024
    copy_cost: float = 250.0
    copies: float = 2.0
    slack: float = 1e-7


def _matrix(column: pa.ListArray) -> np.ndarray:
    """Unit rows, in double precision."""
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    x = flat.reshape(len(column), -1)
    return x / np.sqrt((x * x).sum(axis=1))[:, None]


def _forest(linked: np.ndarray) -> np.ndarray:
    """For a symmetric table of links, the least row of each row's component."""
    n = len(linked)
    label = np.arange(n)
    while True:
        least = np.minimum(label, np.where(linked, label[None, :], n).min(axis=1, initial=n))
        least = least[least]
        if (least == label).all():
            return label
        label = least


def best_pivots(unit: np.ndarray, n: float, reach: float, join: RangeJoin) -> int:
    """How many of a label's sampled vectors to take as pivots, for n vectors in all.

    The first half of the sample are pivots in trial, the others stand for all vectors: their shares at home
    and as guests give the pairs that cells compare and the copies that are made, for one, two, four...
    pivots. Where vectors stand in clusters, many pivots win; where nearly all stand at right angles,
    copies would fill the disks for little. Any number is exact.
    """
    half, most = len(unit) // 2, max(1, math.ceil(n / join.cell))
    if half < 1:
        return 1
    every = np.arccos(np.clip(unit[half:] @ unit[:half].T, -1, 1))
    best, least = 1, math.inf
    p = 1
    while p <= min(half, most):
        angle = every[:, :p]
        home, far = angle.argmin(axis=1), angle.min(axis=1)
        share = np.bincount(home, minlength=p) / len(angle)
        radius = np.full(p, -math.inf)
        np.maximum.at(radius, home, far)
        near = (np.arange(p)[None, :] < home[:, None]) & (angle - far[:, None] <= 2 * reach) & (angle <= radius[None, :] + reach)
        guests = near.mean(axis=0)
        cost = n * n * float((share * (share / 2 + guests)).sum()) + n * (p + join.copy_cost * float(guests.sum()))
        if cost < least and float(guests.sum()) <= join.copies:
            best, least = p, cost
        p *= 2
    return best


def _join_block(key: tuple, table: pa.Table, cosine: float) -> pa.Table:
    """Rows of a block: is_left, class, rep, copies, vector. On the diagonal the right is the left."""
    column = table.column("vector").combine_chunks()
    unit, is_left = _matrix(column), table.column("is_left").to_numpy()
    name, copies = table.column("class").to_numpy(), table.column("copies").to_numpy()
    named = table.column("rep").is_valid().to_numpy()
    rep = table.column("rep").fill_null(0).to_numpy()
    diagonal = key[-2].as_py() == key[-1].as_py()
    left = np.flatnonzero(is_left)
    right = left if diagonal else np.flatnonzero(~is_left)
    linked = unit[left] @ unit[right].T >= cosine
    if diagonal:
        np.fill_diagonal(linked, False)
    counts = np.zeros(len(unit), np.int64)
    counts[left] += linked @ copies[right]
    if not diagonal:
        counts[right] += linked.T @ copies[left]
    met = np.flatnonzero(counts)
    nodes = met[named[met]]  # a class without an id counts but connects nothing
    root = np.arange(len(unit))
    if len(nodes):
        place = np.full(len(unit), -1)
        place[nodes] = np.arange(len(nodes))
        a, b = np.nonzero(linked)
        a, b = place[left[a]], place[right[b]]
        both = (a >= 0) & (b >= 0)
        square = np.zeros((len(nodes), len(nodes)), bool)
        square[a[both], b[both]] = square[b[both], a[both]] = True
        root[nodes] = nodes[_forest(square)]
    return pa.table({"class": pa.array(name[met], pa.string()), "links": counts[met], "a": rep[met], "b": rep[root[met]]})


def near_embeddings(vectors: DataFrame, join: RangeJoin = RangeJoin(), id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """One row for each row of vectors: id, n_links, component_id, kept (id = component_id).

    Only vectors with the same label that isn't null and as many components are compared. A vector that is
    null, empty, zero or has a null or non-finite component links with nothing. Copies of a vector are
    one class, compared once, and each other copy counts as a link. Rows with the same id share a
    component. A null id counts as a link to others, but connects
    nothing, has a null component and is kept; an id that is no number is a null one. An empty table
    gives an empty one.
    """
    spark = vectors.sparkSession
    v = F.col("vector")
    rows = vectors.select(long_id(id_col).alias("id"), F.col(f"`{label_col}`").cast("string").alias("label"), F.col(f"`{vector_col}`").cast("array<double>").alias("vector"))
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    usable = F.coalesce(F.col("label").isNotNull() & (F.size(v) > 0) & finite & F.exists(v, lambda x: x != 0), F.lit(False))
    rows = rows.withColumn("usable", usable).withColumn("group", F.concat_ws("/", F.size(v).cast("string"), "label"))
    rows = rows.withColumn("class", F.when(F.col("usable"), F.xxhash64("group", "vector"))).withColumn("class2", F.when(F.col("usable"), F.xxhash64(F.lit(7), "vector", "group")))
    by_class = rows.where("usable").groupBy("group", "class", "class2").agg(F.count("*").alias("copies"), F.min("id").alias("rep"), F.first("vector").alias("vector"))
    classes = stored(by_class.withColumn("class", F.concat_ws("/", "class", "class2")).drop("class2"), "classes")

    # pivots: of a bounded sample, for each label in proportion to its vectors in the sample
    reach = math.acos(join.cosine) + join.slack
    total = classes.count()
    drawn = defaultdict(list)
    for r in classes.orderBy(F.xxhash64(F.lit(3), "class"), "class").limit(join.sample).select("group", "vector").collect():
        drawn[r["group"]].append(r["vector"])
    share = total / max(1, min(total, join.sample))
    pivots: dict[str, np.ndarray] = {}
    for group, of in drawn.items():
        x = np.array(of, float)
        x /= np.linalg.norm(x, axis=1)[:, None]
        n = best_pivots(x, len(of) * share, reach, join) if join.pivots is None else min(join.pivots, max(1, math.ceil(len(of) * share / join.cell)))
        pivots[group] = x[:n]
    known = spark.sparkContext.broadcast(pivots)  # join.sample vectors at most

    def angles(groups: np.ndarray, unit: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for g in np.unique(groups):
            at = np.flatnonzero(groups == g)
            p = known.value.get(g)
            yield at, np.zeros((len(at), 1)) if p is None else np.arccos(np.clip(unit[at] @ p.T, -1, 1))

    def by_width(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        width = batch.column("vector").value_lengths().to_numpy()
        for w in np.unique(width):
            yield batch.filter(pa.array(width == w))

    def homes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches if whole.num_rows for part in by_width(whole)):
            cell, far = np.zeros(batch.num_rows, np.int32), np.zeros(batch.num_rows)
            for at, angle in angles(np.array(batch.column("group").to_pylist(), object), _matrix(batch.column("vector"))):
                cell[at] = angle.argmin(axis=1)
                far[at] = angle.min(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell), pa.array(far)], [*batch.schema.names, "cell", "far"])

    housed = stored(classes.mapInArrow(homes, "group string, class string, copies long, rep long, vector array<double>, cell int, far double"), "homes")
    cells = housed.groupBy("group", "cell").agg(F.count("*").alias("members"), F.max("far").alias("radius"))
    # only cells of sampled labels have radii to prune by: as many as there are pivots at most
    few = spark.createDataFrame([(g, k) for g, p in pivots.items() for k in range(len(p))] or [("", 0)], "group string, cell int")
    radius = {(r["group"], r["cell"]): r["radius"] for r in cells.join(F.broadcast(few), ["group", "cell"]).collect()}
    radii = spark.sparkContext.broadcast({g: np.array([radius.get((g, k), -math.inf) for k in range(len(p))]) for g, p in pivots.items()})

    def visits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches if whole.num_rows for part in by_width(whole)):
            groups, home, far = np.array(batch.column("group").to_pylist(), object), batch.column("cell").to_numpy(), batch.column("far").to_numpy()
            to: list = [[] for _ in range(batch.num_rows)]
            for at, angle in angles(groups, _matrix(batch.column("vector"))):
                r = radii.value.get(groups[at[0]], np.zeros(1))
                near = (np.arange(angle.shape[1])[None, :] < home[at][:, None]) & (angle - far[at][:, None] <= 2 * reach) & (angle <= r[None, :] + reach)
                for i, k in zip(*np.nonzero(near), strict=True):
                    to[at[i]].append(k)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(to, pa.list_(pa.int32()))], [*batch.schema.names, "visits"])

    placed = housed.mapInArrow(visits, "group string, class string, copies long, rep long, vector array<double>, cell int, far double, visits array<int>")
    keep = ["group", "class", "copies", "rep", "vector"]
    at_home = placed.select(*keep, "cell", F.lit(True).alias("home"))
    guests = placed.select(*keep, F.explode("visits").alias("cell"), F.lit(False).alias("home"))
    everyone = stored(at_home.union(guests), "visits")
    part = lambda c: F.floor((F.col(c) - 1) / join.block).cast("int") + 1
    sizes = everyone.groupBy("group", "cell").agg(F.count_if("home").alias("h"), F.count_if(~F.col("home")).alias("g")).withColumns({"home_parts": part("h"), "guest_parts": F.when(F.col("g") > 0, part("g")).otherwise(0)})
    parts = F.when(F.col("home"), F.col("home_parts")).otherwise(F.col("guest_parts"))
    dealt = everyone.join(sizes, ["group", "cell"]).withColumn("p", F.pmod(F.xxhash64("class"), parts).cast("int"))
    dealt = dealt.withColumn("p", F.when(F.col("home"), F.col("p")).otherwise(F.col("p") + F.col("home_parts")))
    columns = ["group", "cell", "i", "j", "is_left", "class", "rep", "copies", "vector"]
    left = dealt.where("home").withColumn("j", F.explode(F.sequence("p", F.col("home_parts") + F.col("guest_parts") - 1))).withColumns({"i": F.col("p"), "is_left": F.lit(True)}).select(*columns)
    above = F.when(F.col("home"), F.col("p")).otherwise(F.col("home_parts"))
    right = dealt.where(above > 0).withColumn("i", F.explode(F.sequence(F.lit(0), above - 1))).withColumns({"j": F.col("p"), "is_left": F.lit(False)}).select(*columns)
    cosine = join.cosine
    found = stored(left.union(right).groupBy("group", "cell", "i", "j").applyInArrow(lambda key, table: _join_block(key, table, cosine), "class string, links long, a long, b long"), "found")

    links = found.groupBy("class").agg(F.sum("links").alias("links"))
    named = rows.select("id", F.concat_ws("/", F.col("class"), F.col("class2")).alias("class"), "usable")
    known_classes = classes.select("class", "copies", "rep").join(links, "class", "left")
    # labels may hold a third of all rows as copies of one vector
    hot = hot_keys(classes.select("class", F.col("copies").alias("n")), rows.count())
    met = salted_join(named.where("usable").select("id", "class"), known_classes, "class", "id", hot)
    counted = stored(met.select("id", "rep", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links")), "counted")
    copies = counted.where("id <> rep").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    group = components(found.select("a", "b").union(copies)).withColumnRenamed("node", "id")
    every = counted.select("id", "n_links").union(named.where("not usable").select("id", F.lit(0).cast("long")))
    forget(classes, housed, everyone, found)
    component = F.coalesce("component", "id")
    return every.join(group, "id", "left").select(F.col("id").alias(id_col), "n_links", component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))
