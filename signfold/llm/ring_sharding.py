"""Shards by a consistent-hash ring with virtual nodes and bounded loads.

The ring has a fixed number of places. Each shard owns the arcs that end in its virtual nodes; a
key belongs to the next virtual node clockwise. Loads are bounded: what a full shard can't take
goes on clockwise to the next shard with room. Loads are summed by ring place (a bounded table),
the overflow is settled on that table, and each place is told at which loads it is cut.
"""

from __future__ import annotations

import bisect
from dataclasses import dataclass

import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import FEW, HOT


#: A hot place is cut by so many bits of the order inside it.
CHUNK_BITS = 10


@dataclass(frozen=True)
class Ring:
    """shards; nodes: virtual nodes of a shard; place_bits: the ring has 2**place_bits places."""

    shards: int = 24
    nodes: int = 160
    place_bits: int = 16
    seed: int = 77

    def owners(self) -> list[int]:
        """The shard of each place. Nodes of a shard don't depend on how many shards there are."""
        size = 1 << self.place_bits
        at: dict[int, tuple[int, int]] = {}
        for shard in range(self.shards):
            for k in range(self.nodes):
                h = xxhash.xxh64_intdigest(f"{shard}/{k}", self.seed)
                place = h >> (64 - self.place_bits)
                at[place] = min(at.get(place, (h, shard)), (h, shard))
        places = sorted(at)
        return [at[places[bisect.bisect_left(places, p) % len(places)]][1] for p in range(size)]


def place_of(key: Column, ring: Ring) -> Column:
    """The ring place of a key; a null key has a place too."""
    h = F.xxhash64(F.lit(ring.seed), F.coalesce(key.cast("string"), F.lit("")))
    return F.shiftrightunsigned(h, 64 - ring.place_bits).cast("int")


def settle(loads: list[int], owners: list[int], room: list[int]) -> list[list[tuple[int, int, int]]]:
    """For each place its cuts (from, to, shard) in units of its load.

    First every place gives its own shard what it still has room for, in ring order; then what is
    left walks clockwise, past full shards, to the next one with room. room must hold all loads.
    """
    room, cuts, left = list(room), [[] for _ in loads], []
    for place, load in enumerate(loads):
        take = min(load, room[owners[place]])
        if take:
            cuts[place].append((0, take, owners[place]))
            room[owners[place]] -= take
        if take < load:
            left.append((place, take))
    size = len(owners)
    following = [0] * size  # the place where the next arc of another shard begins
    for k in range(2 * size - 1, -1, -1):
        p = k % size
        n = (p + 1) % size
        following[p] = n if owners[n] != owners[p] else following[n]
    for place, done in left:
        at, load = place, loads[place]
        while done < load:
            at = following[at]
            take = min(load - done, room[owners[at]])
            if take:
                cuts[place].append((done, done + take, owners[at]))
                room[owners[at]] -= take
                done += take
    return cuts


def sharded(docs: DataFrame, ring: Ring = Ring(), law: str = "rows", key_col: str = "doc_id", size: Column | None = None, slack: float = 0.001) -> DataFrame:
    """docs with columns shard, slot (place in the shard, gapless from 0) and grown_shard.

    law 'rows': the load is rows and rooms differ by one at most, so counts do too.
    law 'bytes': the load is `size` and each room is (1 + slack) times the mean; a row belongs to the
    shard where its bytes begin; a row without bytes counts as one, as it would meet no cut. law 'key':
    loads aren't bounded, so the key and the ring decide alone, and grown_shard is the shard when there
    is one more.

    Rows of a place stand in the order of a hash of the key and of all plain columns, which doesn't
    depend on the shards. A place with a large share of all rows, such as that of a key that a third of
    them have, is cut into 2**CHUNK_BITS parts of that order, so that no task gets all of its rows; rows
    that are equal in all columns stay together. A null key is a key like others. An empty table
    gives an empty one. Columns of docs named like the new ones or starting with _ring_ are replaced.
    """
    if law not in ("rows", "bytes", "key"):
        raise ValueError(law)
    spark, own = docs.sparkSession, [c for c in docs.columns if c not in ("shard", "slot", "grown_shard") and not c.startswith("_ring_")]
    plain = [F.col(f"`{c}`") for c in own if dict(docs.dtypes)[c] in ("bigint", "int", "string", "double")]
    place, order = place_of(F.col(f"`{key_col}`"), ring), F.xxhash64(F.lit(ring.seed + 1), F.col(f"`{key_col}`").cast("string"), *plain)
    load = F.lit(1).cast("long") if law == "rows" or size is None else F.greatest(F.coalesce(size, F.lit(0)), F.lit(1))
    df = docs.select(*[F.col(f"`{c}`") for c in own], place.alias("_ring_place"), order.alias("_ring_order"), load.alias("_ring_load"))
    owners = ring.owners()
    ties = [F.col("_ring_order"), *plain]
    totals = {r["_ring_place"]: r for r in df.groupBy("_ring_place").agg(F.sum("_ring_load").alias("load"), F.count("*").alias("n")).collect()}  # one row for each place of the ring at most
    most = max(FEW, sum(r["n"] for r in totals.values()) // HOT)
    hot = [p for p, r in totals.items() if r["n"] > most]  # HOT places at most
    # the order of a signed hash: its first bits, from the least hash on
    chunk = F.shiftright("_ring_order", 64 - CHUNK_BITS).cast("int") if hot else F.lit(0)
    df = df.withColumn("_ring_chunk", F.when(F.col("_ring_place").isin(hot), chunk).otherwise(F.lit(0)) if hot else chunk)
    if law == "key":
        more = Ring(ring.shards + 1, ring.nodes, ring.place_bits, ring.seed).owners()
        cuts = [(p, 0, 1, owners[p], more[p]) for p in range(len(owners))]
        inside = F.lit(True)
    else:
        loads = [totals[p]["load"] if p in totals else 0 for p in range(len(owners))]
        total = sum(loads)
        if law == "rows":
            room = [total // ring.shards + (s < total % ring.shards) for s in range(ring.shards)]
        else:
            room = [int(total * (1 + slack) / ring.shards) + 1] * ring.shards
        cuts = [(p, low, high, shard, None) for p, of in enumerate(settle(loads, owners, room)) for low, high, shard in of]
        before = Window.partitionBy("_ring_place", "_ring_chunk").orderBy(*ties).rowsBetween(Window.unboundedPreceding, -1)
        df = df.withColumn("_ring_before", F.coalesce(F.sum("_ring_load").over(before), F.lit(0)))
        if hot:
            parts = df.where(F.col("_ring_place").isin(hot)).groupBy("_ring_place", "_ring_chunk").agg(F.sum("_ring_load").alias("_ring_sum"))
            upto = Window.partitionBy("_ring_place").orderBy("_ring_chunk").rowsBetween(Window.unboundedPreceding, -1)
            parts = parts.select("_ring_place", "_ring_chunk", F.coalesce(F.sum("_ring_sum").over(upto), F.lit(0)).alias("_ring_upto"))
            df = df.join(F.broadcast(parts), ["_ring_place", "_ring_chunk"], "left")  # HOT * 2**CHUNK_BITS rows at most
            df = df.withColumn("_ring_before", F.col("_ring_before") + F.coalesce("_ring_upto", F.lit(0))).drop("_ring_upto")
        inside = F.col("_ring_before").between(F.col("_ring_from"), F.col("_ring_to") - 1)
    known = spark.createDataFrame(cuts or [(0, 0, 1, 0, None)], "_ring_place int, _ring_from long, _ring_to long, shard int, grown_shard int")
    df = df.join(F.broadcast(known.withColumnRenamed("_ring_place", "_ring_at")), (F.col("_ring_place") == F.col("_ring_at")) & inside)
    # slots: rows of a shard in ring order; counted by (shard, place, chunk) first, then inside each of these
    where = ["_ring_place", "_ring_chunk", "shard"]
    counts = df.groupBy(*where).agg(F.count("*").alias("n"))
    earlier = Window.partitionBy("shard").orderBy("_ring_place", "_ring_chunk").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select(*where, F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("_ring_base"))
    inner = Window.partitionBy(*where).orderBy(*ties)
    df = df.withColumn("_ring_row", F.row_number().over(inner) - 1)
    df = df.join(base, where)
    return df.select(*[F.col(f"`{c}`") for c in own], "shard", (F.col("_ring_base") + F.col("_ring_row")).alias("slot"), "grown_shard")
