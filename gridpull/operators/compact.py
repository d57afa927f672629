"""Compactness: the shortest edge that leaves a cluster over the longest edge of its spanning tree."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.baselines import walking
from gridpull.operators import graph, grid
from gridpull.operators.grid import Rule, keys
from gridpull.operators.points import PointSet
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise

#: Largest point sets of the exact graphs on points.
DELAUNAY_POINTS, COMPLETE_POINTS = 20_000, 20_000
#: Nodes that are compared by a nested loop.
LOOP_NODES = 20_000
#: Nodes of a block: a task spans two blocks at a time (Prim, quadratic time and linear memory).
BLOCK_NODES = 10_000
#: Partitions over which pairs of blocks are dealt.
PAIR_PARTITIONS = 200


def tree_edges(x: np.ndarray, floor: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Minimum spanning tree of points under the complete graph (Prim): both ends as positions, and lengths.

    With ``floor`` an edge is at least as long as the larger floor of its ends.
    """
    n = len(x)
    low = np.zeros(n) if floor is None else floor
    best, source = np.full(n, np.inf), np.zeros(n, int)
    left = np.ones(n, bool)
    a, b, w = np.zeros(max(n - 1, 0), int), np.zeros(max(n - 1, 0), int), np.zeros(max(n - 1, 0))
    i = 0
    for k in range(n - 1):
        left[i] = False
        best[i] = np.inf
        length = np.maximum(np.maximum(np.sqrt(((x - x[i]) ** 2).sum(axis=1)), low), low[i])
        nearer = left & (length < best)
        best[nearer], source[nearer] = length[nearer], i
        i = int(best.argmin())
        a[k], b[k], w[k] = source[i], i, best[i]
    return a, b, w


def longest_tree_edge(x: np.ndarray) -> float:
    """Longest edge of the minimum spanning tree of points; NaN for a single one."""
    return float(tree_edges(x)[2].max()) if len(x) > 1 else float("nan")


def spanning_edges(nodes: DataFrame, cs: list[str], floor: str | None = None, block: int = BLOCK_NODES) -> DataFrame:
    """cluster, a, b, w (a < b): a minimum spanning tree of every cluster's nodes (cluster, node, ``cs``; no node twice), of any size.

    Nodes are dealt into blocks of about ``block``; a task spans the nodes of two blocks. An edge that the tree
    of two blocks leaves out is the longest of some cycle, so the tree of the kept edges is a tree of the whole
    cluster. Kept edges are thinned by rounds of shortest edges of components, all of them on tables.
    """
    ship(nodes.sparkSession)
    size = nodes.groupBy("cluster").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    dealt = nodes.join(size, "cluster").withColumn("own", F.pmod(F.xxhash64("node"), "blocks").cast("int"))
    partner = F.when(F.col("blocks") == 1, F.array(F.lit(0))).otherwise(F.array_remove(F.sequence(F.lit(0), F.col("blocks") - 1), F.col("own")))
    sent = dealt.withColumn("other", F.explode(partner)).withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other")})
    floors = [floor] if floor else []

    def tree(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("node")
        a, b, w = walking.tree(f[cs].to_numpy(float), f[floor].to_numpy(float)) if floor else tree_edges(f[cs].to_numpy(float))
        node = f["node"].to_numpy()
        return pd.DataFrame({"cluster": f["cluster"].iloc[0], "a": np.minimum(node[a], node[b]), "b": np.maximum(node[a], node[b]), "w": w, "blocks": f["blocks"].iloc[0]})

    sent = sent.select("cluster", "node", *cs, *floors, "blocks", "i", "j")
    if floor:  # pairs of blocks take long for their few bytes
        sent = sent.repartition(PAIR_PARTITIONS, "cluster", "i", "j")
    kept = sent.groupBy("cluster", "i", "j").applyInPandas(tree, "cluster long, a long, b long, w double, blocks int")
    kept = materialise(kept, "block_trees")
    out = kept.where("blocks = 1").select("cluster", "a", "b", "w")
    left = kept.where("blocks > 1").groupBy("cluster", "a", "b").agg(F.min("w").alias("w"))
    if left.isEmpty():
        return out
    return out.unionByName(_thinned(left))


def _thinned(edges: DataFrame) -> DataFrame:
    """Minimum spanning forest of cluster, a, b, w: components take their shortest edge (ties: by a, b) and join up until none leaves one."""
    left, out = materialise(edges.select("cluster", "a", "b", "w", F.col("a").alias("u"), F.col("b").alias("v")), "tree_edges"), None
    edge = F.struct("w", "a", "b", "cluster", "u", "v")
    while not left.isEmpty():
        ends = left.select(F.col("u").alias("at"), edge.alias("e")).union(left.select(F.col("v").alias("at"), edge.alias("e")))
        taken = materialise(ends.groupBy("at").agg(F.min("e").alias("e")).select("e.*").distinct(), "taken")
        out = taken.select("cluster", "a", "b", "w") if out is None else out.unionByName(taken.select("cluster", "a", "b", "w"))
        comp = graph.joined(taken.select(F.col("u").alias("src"), F.col("v").alias("dst")))
        for end in ("u", "v"):
            left = left.join(comp.withColumnRenamed("node", end), end).drop(end).withColumnRenamed("component", end)
        left = materialise(left.where("u <> v").groupBy("cluster", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).agg(F.min(F.struct("w", "a", "b")).alias("e")).select("cluster", "e.*", "u", "v"), "tree_edges")
    return out


def icd_of_edges(nodes: list, edges: list[tuple]) -> float:
    """Longest edge of a minimum spanning tree (Kruskal); NaN for one node, infinity if the nodes do not hang together."""
    if len(nodes) < 2:
        return float("nan")
    parent = {n: n for n in nodes}

    def root(n):
        while parent[n] != n:
            n = parent[n]
        return n

    left = len(nodes) - 1
    for w, a, b in sorted((w, a, b) for a, b, w in edges):
        a, b = root(a), root(b)
        if a != b:
            parent[a] = b
            left -= 1
            if not left:
                return float(w)
    return float("inf")


def graph_scores(edges: DataFrame, sets: DataFrame) -> DataFrame:
    """set_id, icd, ecd, compactness, compact of node sets (set_id, node) on a weighted graph (src, dst, w).

    ICD is null for a single node or a set that does not hang together, ECD for a set that nothing
    leaves; a set is compact if ECD / ICD is above 1.
    """
    ship(edges.sparkSession)
    ids = sets.groupBy("set_id").agg(F.collect_list("node").alias("nodes"))
    src = sets.select("set_id", F.col("node").alias("src"))
    dst = sets.select(F.col("set_id").alias("set_b"), F.col("node").alias("dst"))
    both = edges.join(src, "src").join(dst, (edges["dst"] == dst["dst"]) & (F.col("set_id") == F.col("set_b"))).select("set_id", "src", edges["dst"], "w")
    inner = both.groupBy("set_id").agg(F.collect_list(F.struct("src", "dst", "w")).alias("edges"))

    def tree(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            icd = [icd_of_edges(list(n), [(e["src"], e["dst"], e["w"]) for e in (es if es is not None else [])]) for n, es in zip(f["nodes"], f["edges"], strict=True)]
            yield pd.DataFrame({"set_id": f["set_id"], "icd": [None if not np.isfinite(x) else x for x in icd]})

    icd = ids.join(inner, "set_id", "left").mapInPandas(tree, "set_id long, icd double")
    doubled = edges.select("src", "dst", "w").union(edges.select("dst", "src", "w"))
    out = doubled.join(src, "src").alias("e").join(dst.alias("m"), (F.col("e.dst") == F.col("m.dst")) & (F.col("set_id") == F.col("set_b")), "left_anti")
    ecd = out.groupBy("set_id").agg(F.min("w").alias("ecd"))
    return scored(icd.join(ecd, "set_id", "left"))


def scored(f: DataFrame) -> DataFrame:
    value = F.when(F.col("icd") > 0, F.col("ecd") / F.col("icd"))
    return f.withColumn("compactness", value).withColumn("compact", F.coalesce(value > 1, F.lit(False)))


def complete_edges(p: PointSet) -> DataFrame:
    """All pairs of points with their distance, for a moderate number of points (checked)."""
    if p.df.limit(COMPLETE_POINTS + 1).count() > COMPLETE_POINTS:
        raise ValueError(f"a complete graph is for {COMPLETE_POINTS} points at most")
    a = p.df.select(F.col("pid").alias("src"), *(F.col(x).alias(f"a_{x}") for x in p.xs))
    b = p.df.select(F.col("pid").alias("dst"), *(F.col(x).alias(f"b_{x}") for x in p.xs))
    square = sum((F.pow((F.col(f"a_{x}") - F.col(f"b_{x}")).cast("double"), 2) for x in p.xs), F.lit(0.0))
    return a.join(b, F.col("src") < F.col("dst")).select("src", "dst", F.sqrt(square).alias("w"))


def triangulate(x: np.ndarray) -> set[tuple[int, int]]:
    """Edges of the Delaunay triangulation of distinct points in the plane (points inserted one at a time)."""
    n = len(x)
    if n < 3:
        return {(0, 1)} if n == 2 else set()
    span = max(float(np.ptp(x, axis=0).max()), 1e-9)
    mid = x.mean(axis=0)
    pts = np.vstack([x, mid + [-30 * span, -15 * span], mid + [30 * span, -15 * span], mid + [0, 40 * span]])
    triangles = np.array([[n, n + 1, n + 2]])

    def circles(t: np.ndarray) -> np.ndarray:
        a, b, c = pts[t[:, 0]], pts[t[:, 1]], pts[t[:, 2]]
        b, c = b - a, c - a
        det = 2 * (b[:, 0] * c[:, 1] - b[:, 1] * c[:, 0])
        det = np.where(np.abs(det) < 1e-300, 1e-300, det)
        bb, cc = (b**2).sum(axis=1), (c**2).sum(axis=1)
        u = np.stack([(c[:, 1] * bb - b[:, 1] * cc) / det, (b[:, 0] * cc - c[:, 0] * bb) / det], 1)
        return np.column_stack([a + u, (u**2).sum(axis=1)])

    circle = circles(triangles)
    for i in range(n):
        hit = ((circle[:, :2] - pts[i]) ** 2).sum(axis=1) <= circle[:, 2] * (1 + 1e-12)
        rim: dict[tuple[int, int], int] = {}
        for t in triangles[hit]:
            for a, b in ((t[0], t[1]), (t[1], t[2]), (t[2], t[0])):
                e = (min(a, b), max(a, b))
                rim[e] = rim.get(e, 0) + 1
        new = np.array([[a, b, i] for (a, b), k in rim.items() if k == 1])
        triangles = np.vstack([triangles[~hit], new])
        circle = np.vstack([circle[~hit], circles(new)])
    out = set()
    for t in triangles:
        for a, b in ((t[0], t[1]), (t[1], t[2]), (t[2], t[0])):
            if a < n and b < n:
                out.add((int(min(a, b)), int(max(a, b))))
    return out


def delaunay_edges(p: PointSet) -> DataFrame:
    """Edges of the Delaunay graph of points in the plane with their length; one task, for a bounded number of points (checked)."""
    if p.d != 2:
        raise ValueError("the Delaunay graph is built in two dimensions")
    if p.df.limit(DELAUNAY_POINTS + 1).count() > DELAUNAY_POINTS:
        raise ValueError(f"a Delaunay graph is for {DELAUNAY_POINTS} points at most")

    ship(p.df.sparkSession)

    def build(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("pid").drop_duplicates(["x0", "x1"])
        x = f[["x0", "x1"]].to_numpy(float)
        pid = f["pid"].to_numpy()
        rows = [(int(pid[a]), int(pid[b]), float(((x[a] - x[b]) ** 2).sum() ** 0.5)) for a, b in sorted(triangulate(x))]
        return pd.DataFrame(rows, columns=["src", "dst", "w"])

    return p.df.groupBy().applyInPandas(build, "src long, dst long, w double")


def nodes_after(comps: DataFrame, d: int, merge_twins: bool = False) -> DataFrame:
    """Graph nodes where the cells ended: cluster, cell_key, n, c0... ``merge_twins`` makes one node of cells of one cluster with equal sums."""
    c = grid.with_centroids(comps, d).select(F.col("component").alias("cluster"), "cell_key", "n", *(f"c{i}" for i in range(d)))
    if merge_twins:
        c = c.groupBy("cluster", "n", *(f"c{i}" for i in range(d))).agg(F.min("cell_key").alias("cell_key")).select("cluster", "cell_key", "n", *(f"c{i}" for i in range(d)))
    return c


def nodes_before(p: PointSet, labels: DataFrame, side: float, rule: Rule | None = None, offset: float = 0.5) -> DataFrame:
    """Graph nodes where the points came from (``regrid``): original positions on both grids, cells that pass the rule, a node for each cluster in a cell."""
    at = PointSet(labels.drop(*p.xs).withColumnsRenamed(dict(zip(p.os, p.xs, strict=True))), p.d, p.units)
    places = [F.struct(F.lit(g).alias("grid"), *grid.index(at, side, g, offset)) for g in (0, 1)]
    rows = at.df.select("w", "cluster", *p.xs, F.explode(F.array(*places)).alias("at")).select("w", "cluster", *p.xs, "at.*")
    parts = rows.groupBy("grid", *keys(p.d), "cluster").agg(F.sum("w").alias("n"), *(F.sum(F.col("w") * F.col(x)).alias(f"s{i}") for i, x in enumerate(p.xs)))
    whole = parts.groupBy("grid", *keys(p.d)).agg(F.sum("n").alias("n"))
    kept = grid.dense(whole, rule).select("grid", *keys(p.d))
    c = parts.where("cluster IS NOT NULL").join(kept, ["grid", *keys(p.d)], "left_semi")
    return grid.with_centroids(c, p.d).select("cluster", F.monotonically_increasing_id().alias("cell_key"), "n", *(f"c{i}" for i in range(p.d)))


def nodes_before_centroid(p: PointSet, labels: DataFrame, comps: DataFrame, side: float, offset: float = 0.5) -> DataFrame:
    """Graph nodes at the mean original position of the points of each final cell (``original_centroid``)."""
    at = PointSet(labels, p.d, p.units)
    out = None
    for g in (0, 1):
        own = comps.where(F.col("grid") == g).select(*keys(p.d), "cell_key", "component")
        rows = labels.select("w", *p.os, *grid.index(at, side, g, offset)).join(own, keys(p.d))
        one = rows.groupBy(F.col("component").alias("cluster"), "cell_key").agg(F.sum("w").alias("n"), *((F.sum(F.col("w") * F.col(o)) / F.sum("w")).alias(f"c{i}") for i, o in enumerate(p.os)))
        out = one if out is None else out.union(one)
    return out


def nearest_other(nodes: DataFrame, cs: list[str]) -> DataFrame:
    """cluster, ecd: the distance to the nearest node of another cluster, exact, by equi-joins on cells.

    Space is cut into cells of one side along the first dimensions. A node looks for nodes of other
    clusters in its own and the surrounding cells; what is found within a side is the nearest there is.
    Clusters that found nothing so near go on with a side four times as long. A round costs the pairs of
    nodes in surrounding cells, which the first side keeps few.
    """
    q = min(len(cs), 3)
    span = nodes.agg(*(F.min(c).alias(f"lo{i}") for i, c in enumerate(cs)), *(F.max(c).alias(f"hi{i}") for i, c in enumerate(cs)), F.count("*").alias("n"), F.count_distinct("cluster").alias("k")).first()
    if span["k"] < 2:
        return nodes.select("cluster", F.lit(None).cast("double").alias("ecd")).limit(0)
    widths = [span[f"hi{i}"] - span[f"lo{i}"] for i in range(len(cs))]
    reach = sum(w * w for w in widths) ** 0.5 or 1.0
    side = max(max(widths[:q]) / max(span["n"] ** (1 / q), 1.0), reach * 1e-9)
    open_, out = nodes.select("cluster").distinct(), None
    square = sum((F.pow(F.col(c) - F.col(f"b_{c}"), 2) for c in cs), F.lit(0.0))
    while True:
        cell = [F.floor(F.col(c) / side).cast("long").alias(f"g{i}") for i, c in enumerate(cs[:q])]
        a = nodes.join(open_, "cluster", "left_semi").select("cluster", *cs, *cell)
        a = grid._exploded(a, q, q, (-1, 0, 1))
        b = nodes.select(F.col("cluster").alias("b_cluster"), *(F.col(c).alias(f"b_{c}") for c in cs), *(c.alias(f"t{i}") for i, c in enumerate(cell)))
        pairs = a.drop(*(f"g{i}" for i in range(q))).join(b, [f"t{i}" for i in range(q)]).where("cluster <> b_cluster")
        found = pairs.groupBy("cluster").agg(F.sqrt(F.min(square)).alias("ecd"))
        found = materialise(found if side > reach else found.where(F.col("ecd") <= side), "nearest")
        out = found if out is None else out.unionByName(found)
        open_ = materialise(open_.join(found, "cluster", "left_anti"), "open_clusters")
        if side > reach or open_.isEmpty():
            return out
        side *= 4


def grid_score(nodes: DataFrame, d: int, singleton_icd: float | None = None, loop: int = LOOP_NODES) -> DataFrame:
    """cluster, cells, points, icd, ecd, compactness, compact, flag, on the complete graph of the nodes.

    Up to ``loop`` nodes (counted) ICD is found by Prim in a task for each cluster, and for ECD the nodes are
    sent to all tasks, each of which returns its nearest other cluster's distance for a cluster, not pairs.
    Beyond it trees are built in blocks (``spanning_edges``) and nearest nodes found by growing cells (``nearest_other``).
    """
    ship(nodes.sparkSession)
    cs = [f"c{i}" for i in range(d)]
    few = nodes.limit(loop + 1).count() <= loop

    def tree(f: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"cluster": [int(f["cluster"].iloc[0])], "cells": [len(f)], "points": [int(f["n"].sum())], "icd": [longest_tree_edge(f[cs].to_numpy(float))]})

    if few:
        icd = nodes.groupBy("cluster").applyInPandas(tree, "cluster long, cells long, points long, icd double")
    else:
        longest = spanning_edges(nodes.withColumnRenamed("cell_key", "node"), cs).groupBy("cluster").agg(F.max("w").alias("icd"))
        icd = nodes.groupBy("cluster").agg(F.count("*").alias("cells"), F.sum("n").alias("points")).join(longest, "cluster", "left").withColumn("icd", F.coalesce("icd", F.lit(float("nan"))))
    icd = icd.withColumn("icd", F.when(F.isnan("icd"), F.lit(singleton_icd).cast("double")).otherwise(F.col("icd")))
    square = sum((F.pow(F.col(c) - F.col(f"b_{c}"), 2) for c in cs), F.lit(0.0))
    other = nodes.select(F.col("cluster").alias("b_cluster"), *(F.col(c).alias(f"b_{c}") for c in cs))
    if few:
        ecd = nodes.select("cluster", *cs).join(F.broadcast(other), F.col("cluster") != F.col("b_cluster")).groupBy("cluster").agg(F.sqrt(F.min(square)).alias("ecd"))
    else:
        ecd = nearest_other(nodes, cs)
    out = scored(icd.join(ecd, "cluster", "left"))
    flag = F.when(F.col("ecd").isNull(), "universe").when(F.col("icd").isNull(), "singleton").when(F.col("icd") == 0, "degenerate").otherwise("ok")
    return out.withColumn("flag", flag)
