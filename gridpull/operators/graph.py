"""Connected components of an edge list, and small exact versions for bounded graphs."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.sources.workspace import materialise

#: Most edges that are joined up on the driver; beyond it the distributed components run.
DRIVER_EDGES = 200_000

def union_find(edges: Iterable[tuple], nodes: Iterable = ()) -> dict:
    """Smallest node of each node's component, for a graph that fits in memory."""
    parent: dict = {n: n for n in nodes}

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in edges:
        parent.setdefault(a, a)
        parent.setdefault(b, b)
        a, b = root(a), root(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {n: root(n) for n in parent}


def _lowest(pairs: DataFrame) -> DataFrame:
    """Each u of (u, v) with the smallest v, in a table of its own so that a join can split a hot u."""
    return materialise(pairs.groupBy("u").agg(F.min("v").alias("m")), "lowest")


def components(edges: DataFrame, src: str = "src", dst: str = "dst", rounds: int = 64) -> DataFrame:
    """node, component (its smallest node) of every node that has an edge.

    Alternates two steps until the edge set no longer changes: every node's larger neighbours are linked
    to its smallest neighbour, then every node and its smaller neighbours are linked to the smallest of
    them. The number of rounds grows with the logarithm of the graph. Minima are pre-aggregated and
    joined back, so a node with very many neighbours is never gathered in one task.
    """
    a, b = F.col(src), F.col(dst)
    now = edges.where(a != b).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    now = materialise(now, "edges")
    before = None
    for _ in range(rounds):
        both = materialise(now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v"))), "both")
        low = _lowest(both)
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v")).where("u <> v").distinct()
        large = materialise(large, "large")
        low = _lowest(large)
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = materialise(small.union(low.select("u", F.col("m").alias("v"))).distinct(), "small")
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == before:
            break
        before = mark
    else:
        raise RuntimeError("components did not settle")
    found = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return found.union(found.select("component", "component").distinct())


def joined(edges: DataFrame, method: str = "auto") -> DataFrame:
    """node, component of long src, dst: on the driver (``driver``) up to ``DRIVER_EDGES`` edges (counted), else by ``components`` (``star``)."""
    edges = materialise(edges.select("src", "dst"), "links")
    if method == "auto":
        method = "driver" if edges.count() <= DRIVER_EDGES else "star"
    if method == "star":
        return components(edges)
    found = union_find((r[0], r[1]) for r in edges.collect())
    return edges.sparkSession.createDataFrame([(int(a), int(b)) for a, b in found.items()], "node long, component long")
