"""Feature-tree pre-clustering: points fold into cluster features, which are then agglomerated by centroids.

A cluster feature is (n, sum, sum of squares); features add up, so every partition builds a tree of its own
over its points in the order of pid and only its leaf entries travel. Dealing the points to other partitions
changes the trees.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators.points import PointSet
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise

#: Most leaf entries that are agglomerated on the driver; more of them are folded again first.
ENTRIES = 5_000
ENTRY = "n double, ss double, ls array<double>"


class Node:
    """Up to ``branching`` entries; a leaf's entries are features, an inner node's are nodes with their sums."""

    def __init__(self, leaf: bool):
        self.leaf = leaf
        self.n: list[float] = []
        self.ls: list[np.ndarray] = []
        self.ss: list[float] = []
        self.child: list[Node] = []

    def nearest(self, x: np.ndarray) -> int:
        centre = np.array(self.ls) / np.array(self.n)[:, None]
        return int(((centre - x) ** 2).sum(axis=1).argmin())

    def total(self) -> tuple[float, np.ndarray, float]:
        return sum(self.n), np.sum(self.ls, axis=0), sum(self.ss)


class Tree:
    def __init__(self, threshold: float, branching: int):
        self.threshold, self.branching = threshold, branching
        self.root = Node(True)

    def add(self, x: np.ndarray, w: float = 1.0, ss: float | None = None) -> None:
        """A point of weight ``w``, or a feature of ``w`` points with centroid ``x`` and sum of squares ``ss``."""
        split = self._add(self.root, x, w, w * float(x @ x) if ss is None else ss)
        if split:
            root = Node(False)
            for part in split:
                self._append(root, part)
            self.root = root

    @staticmethod
    def _append(node: Node, child: Node) -> None:
        n, ls, ss = child.total()
        node.n.append(n)
        node.ls.append(ls)
        node.ss.append(ss)
        node.child.append(child)

    def _add(self, node: Node, x: np.ndarray, w: float, ss: float) -> tuple[Node, Node] | None:
        if node.n:
            i = node.nearest(x)
            n, ls, sq = node.n[i] + w, node.ls[i] + w * x, node.ss[i] + ss
            if node.leaf:
                if max(sq / n - float(ls @ ls) / n**2, 0.0) ** 0.5 <= self.threshold:
                    node.n[i], node.ls[i], node.ss[i] = n, ls, sq
                    return None
            else:
                split = self._add(node.child[i], x, w, ss)
                if not split:
                    node.n[i], node.ls[i], node.ss[i] = n, ls, sq
                    return None
                del node.n[i], node.ls[i], node.ss[i], node.child[i]
                for part in split:
                    self._append(node, part)
                return self._split(node) if len(node.n) > self.branching else None
        node.n.append(w)
        node.ls.append(w * x)
        node.ss.append(ss)
        return self._split(node) if len(node.n) > self.branching else None

    @staticmethod
    def _split(node: Node) -> tuple[Node, Node]:
        """By the farthest pair of entries; each entry goes to the nearer of the two."""
        c = np.array(node.ls) / np.array(node.n)[:, None]
        d = ((c[:, None, :] - c[None, :, :]) ** 2).sum(axis=2)
        a, b = np.unravel_index(d.argmax(), d.shape)
        if a == b:
            b = (a + 1) % len(c)
        parts = Node(node.leaf), Node(node.leaf)
        for i in range(len(c)):
            part = parts[0] if i == a or (i != b and d[i, a] <= d[i, b]) else parts[1]
            part.n.append(node.n[i])
            part.ls.append(node.ls[i])
            part.ss.append(node.ss[i])
            if not node.leaf:
                part.child.append(node.child[i])
        return parts

    def leaves(self) -> Iterator[tuple[float, np.ndarray, float]]:
        stack = [self.root]
        while stack:
            node = stack.pop()
            if node.leaf:
                yield from zip(node.n, node.ls, node.ss, strict=True)
            else:
                stack += node.child


def _leaves(tree: Tree) -> pd.DataFrame:
    rows = [(float(n), float(ss), [float(v) for v in ls]) for n, ls, ss in tree.leaves()]
    return pd.DataFrame(rows, columns=["n", "ss", "ls"])


def entries(p: PointSet, threshold: float, branching: int = 50) -> DataFrame:
    """Leaf entries of all partitions: n, ss, ls (array). They add up to the whole set."""
    ship(p.df.sparkSession)
    xs = p.xs

    def build(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tree = Tree(threshold, branching)
        for f in frames:
            for x, w in zip(f[xs].to_numpy(float), f["w"].to_numpy(float), strict=True):
                tree.add(x, w)
        yield _leaves(tree)

    return p.df.select("pid", *xs, "w").sortWithinPartitions("pid").drop("pid").mapInPandas(build, ENTRY)


def refolded(found: DataFrame, threshold: float, branching: int, limit: int) -> DataFrame:
    """Entries folded by trees of their own under a doubled threshold until ``limit`` remain; they still add up to the whole set.

    Entries are dealt by the order of their centroids, so near ones meet, about ``limit`` to a task.
    """
    found = materialise(found, "entries")
    while (count := found.count()) > limit:
        threshold *= 2

        def build(frames: Iterator[pd.DataFrame], threshold: float = threshold) -> Iterator[pd.DataFrame]:
            tree = Tree(threshold, branching)
            for f in frames:
                for n, ss, ls in zip(f["n"], f["ss"], f["ls"], strict=True):
                    tree.add(np.asarray(ls, float) / n, float(n), float(ss))
            yield _leaves(tree)

        centre = F.transform("ls", lambda v: v / F.col("n"))
        dealt = found.withColumn("centre", centre).repartitionByRange(-(-count // limit), "centre", "n", "ss").sortWithinPartitions("centre", "n", "ss")
        found = materialise(dealt.select("n", "ss", "ls").mapInPandas(build, ENTRY), "entries")
    return found


def centroid_linkage(n: np.ndarray, c: np.ndarray, k: int) -> np.ndarray:
    """Centroids of k clusters: the two nearest centroids merge, weighted by size."""
    n, c = n.astype(float).copy(), c.astype(float).copy()
    d = ((c[:, None, :] - c[None, :, :]) ** 2).sum(axis=2)
    np.fill_diagonal(d, np.inf)
    live = np.ones(len(n), bool)
    while live.sum() > k:
        a, b = np.unravel_index(d.argmin(), d.shape)
        c[a] = (n[a] * c[a] + n[b] * c[b]) / (n[a] + n[b])
        n[a] += n[b]
        live[b] = False
        d[b, :] = d[:, b] = np.inf
        row = ((c - c[a]) ** 2).sum(axis=1)
        row[~live] = np.inf
        row[a] = np.inf
        d[a, :] = d[:, a] = row
    return c[live]


def fit(p: PointSet, threshold: float, k: int, branching: int = 50, limit: int = ENTRIES) -> DataFrame:
    """pid, cluster of every point: the nearest of the k final centroids (broadcast). At most ``limit`` entries reach the driver."""
    rows = refolded(entries(p, threshold, branching), threshold, branching, limit).collect()
    xs = p.xs
    centre = centroid_linkage(np.array([r["n"] for r in rows]), np.array([np.array(r["ls"]) / r["n"] for r in rows]), k) if rows else np.zeros((0, p.d))

    def nearest(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            x = f[xs].to_numpy(float)
            d = ((x[:, None, :] - centre[None, :, :]) ** 2).sum(axis=2)
            yield pd.DataFrame({"pid": f["pid"], "cluster": d.argmin(axis=1)})

    return p.df.select("pid", *xs).mapInPandas(nearest, "pid long, cluster long")
