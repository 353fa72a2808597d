"""Connected components of a link table by alternating stars, without collecting any of it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, hot_keys, stored


def _state(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def _beside_least(pairs: DataFrame, total: int) -> DataFrame:
    """pairs (u, v), `total` at most, with m, the least v of each u.

    Minima and counts come from partial sums, a row for each node and task. Hubs have so large a share
    of all pairs that there are few of them; their minima are broadcast and their pairs stay where they
    are. The pairs of all other nodes meet their minimum in a shuffle.
    """
    least = pairs.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
    hubs = hot_keys(least, total)
    least = least.select("u", "m")
    if hubs is None:
        return pairs.join(least, "u")
    hubs = F.broadcast(hubs.select("u", "m"))
    others = pairs.join(hubs, "u", "left_anti").join(least, "u")
    return pairs.join(hubs, "u").select("u", "v", "m").union(others.select("u", "v", "m"))


def _large_star(edges: DataFrame, n: int) -> DataFrame:
    """Each node's greater neighbours move below the least of the node and all its neighbours."""
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    met = _beside_least(both, 2 * n).withColumn("m", F.least("m", "u"))
    return met.where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame, n: int) -> DataFrame:
    """Edges point down (u > v); each node's lower neighbours move below the least of them."""
    met = _beside_least(edges, n)
    moved = met.select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
    return moved.distinct()


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for every node with a link; component is the least id reachable.

    Links are undirected pairs of long ids in any order, repeats and loops allowed; rows with a
    null end are ignored. An empty table gives an empty one. Pairs of a hub with a third of all links
    are never gathered (see _beside_least); rounds grow with the logarithm of the longest path.
    Each star is a written table.
    """
    u, v = F.greatest(a, b).alias("u"), F.least(a, b).alias("v")
    valid = F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))
    edges = stored(links.where(valid).select(u, v).distinct(), "edges")
    before = _state(edges)
    while before[0]:
        large = stored(_large_star(edges, before[0]), "edges")
        turned = stored(_small_star(large, before[0]), "edges")
        now = _state(turned)
        forget(edges, large)
        edges = turned
        if now == before:
            break
        before = now
    roots = edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
