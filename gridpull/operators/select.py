"""Clusters over all scales: selection by compactness, inclusion tree, one cover, several algorithms."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridpull.operators import compact, detect, shrink
from gridpull.operators.grid import MeanFraction, Rule
from gridpull.operators.points import PointSet
from gridpull.sources.workspace import materialise


@dataclass(frozen=True)
class Settings:
    """What happens at a scale after the pull."""

    pull: shrink.Options = field(default_factory=shrink.Options)
    dense2: Rule = field(default_factory=MeanFraction)
    edges: str = "cross"
    positions: str = "before"
    before_mode: str = "regrid"
    pulled: bool = True


def one_scale(p: PointSet, share: float, scale_id: int, settings: Settings | None = None) -> tuple[DataFrame, DataFrame, list[dict]]:
    """Labels (scale_id, pid, cluster), scores (scale_id, side, cluster, ...) and trace of one scale."""
    settings = settings or Settings()
    side = p.side(share)
    start = p.with_originals()
    pulled = shrink.run(start, side, settings.pull) if settings.pulled else shrink.Result(start, [])
    q = pulled.points
    comps = detect.components(q, side, settings.edges, settings.dense2, settings.pull.offset)
    labels = materialise(detect.label_points(q, comps, side, settings.pull.offset), "labels")
    if settings.positions == "after":
        nodes = compact.nodes_after(comps, q.d)
    elif settings.before_mode == "regrid":
        nodes = compact.nodes_before(q, labels, side, settings.dense2, settings.pull.offset)
    else:
        nodes = compact.nodes_before_centroid(q, labels, comps, side, settings.pull.offset)
    scores = compact.grid_score(materialise(nodes, "nodes"), q.d)
    tag = [F.lit(scale_id).alias("scale_id"), F.lit(float(share)).alias("side")]
    return labels.select(F.lit(scale_id).alias("scale_id"), "pid", "cluster"), scores.select(*tag, "*"), pulled.trace


def multiscale(p: PointSet, shares: list[float], settings: Settings | None = None, threads: int = 3) -> tuple[DataFrame, DataFrame, dict[int, list[dict]]]:
    """All scales: labels, scores, traces. Scales are independent and run as concurrent jobs."""
    with ThreadPoolExecutor(max(1, min(threads, len(shares)))) as pool:
        found = list(pool.map(lambda x: one_scale(p, x[1], x[0], settings), enumerate(shares)))
    labels, scores = found[0][0], found[0][1]
    for a, b, _ in found[1:]:
        labels, scores = labels.unionByName(a), scores.unionByName(b)
    return labels, scores, {i: t for i, (_, _, t) in enumerate(found)}


def best(scores: DataFrame, threshold: float = 1.0) -> DataFrame:
    """Clusters whose compactness is above the threshold."""
    return scores.where(F.col("compactness") > threshold)


def overlaps(members: DataFrame) -> DataFrame:
    """a, b, common, size_a, size_b for every two clusters (node: any key) that share points; ``members`` has node, pid."""
    size = members.groupBy("node").agg(F.countDistinct("pid").alias("size"))
    a = members.select(F.col("node").alias("a"), "pid").distinct()
    b = members.select(F.col("node").alias("b"), "pid").distinct()
    common = a.join(b, "pid").where("a <> b").groupBy("a", "b").agg(F.count("*").alias("common"))
    return common.join(size.select(F.col("node").alias("a"), F.col("size").alias("size_a")), "a").join(size.select(F.col("node").alias("b"), F.col("size").alias("size_b")), "b")


def tree(members: DataFrame, tol: float = 0.0) -> DataFrame:
    """node, size, parent: the smallest cluster that contains a cluster but for a share ``tol`` of it (equal sets: the smaller key contains)."""
    inside = overlaps(members).where(F.col("common") >= F.col("size_a") * (1 - tol)).where("size_b > size_a OR (size_b = size_a AND b < a)")
    w = Window.partitionBy("a").orderBy("size_b", F.desc("b"))
    parent = inside.withColumn("r", F.row_number().over(w)).where("r = 1").select(F.col("a").alias("node"), F.col("b").alias("parent"))
    size = members.groupBy("node").agg(F.countDistinct("pid").alias("size"))
    return size.join(parent, "node", "left")


def crossings(members: DataFrame) -> DataFrame:
    """Pairs of clusters that share points while neither contains the other."""
    return overlaps(members).where("a < b AND common < size_a AND common < size_b").select("a", "b", "common")


def depths(tree_rows: list[tuple]) -> dict:
    """Depth of each node from (node, parent) rows (clusters, a bounded number)."""
    parent = dict(tree_rows)
    out: dict = {}
    for n in parent:
        k, up = 0, parent[n]
        while up is not None:
            k, up = k + 1, parent.get(up)
        out[n] = k
    return out


def flat(members: DataFrame, scores: DataFrame) -> DataFrame:
    """The cover of disjoint clusters that takes a cluster where it is more compact than what it contains.

    ``members`` (node, pid), ``scores`` (node, compactness); clusters are a bounded number. A cluster weighs its
    compactness times its points. Of clusters that cross, those of less weight give way (the greater name
    among equals); what is left is a tree, whose best cover is found from its leaves up.
    """
    sizes = members.groupBy("node").agg(F.countDistinct("pid").alias("size"))
    known = {r["node"]: (r["compactness"] or 0.0) * r["size"] for r in sizes.join(scores, "node", "left").collect()}
    across: dict = {}
    for r in crossings(members).collect():
        across.setdefault(r["a"], set()).add(r["b"])
        across.setdefault(r["b"], set()).add(r["a"])
    stays: set = set()
    for n in sorted(known, key=lambda n: (-known[n], n)):
        if not across.get(n, set()) & stays:
            stays.add(n)
    tree_frame = tree(members.where(F.col("node").isin(sorted(stays))))
    rows = tree_frame.collect()
    children: dict = {}
    for r in rows:
        children.setdefault(r["parent"], []).append(r["node"])

    def pick(n) -> tuple[float, list]:
        under = [pick(c) for c in sorted(children.get(n, []))]
        total = sum(u[0] for u in under)
        own = known[n]
        return (own, [n]) if own >= total else (total, [x for u in under for x in u[1]])

    chosen = [x for r in sorted(children.get(None, [])) for x in pick(r)[1]]
    return tree_frame.sparkSession.createDataFrame([(x,) for x in chosen], tree_frame.select("node").schema)


def unify(p: PointSet, labellings: dict[str, DataFrame], share: float, threshold: float = 1.0, rule: Rule | None = None) -> DataFrame:
    """Clusters of several algorithms (pid, cluster) measured on one grid of the original points; those above the threshold, with their origin."""
    out = None
    start = p.with_originals()
    for name, labels in labellings.items():
        joined = start.df.join(labels.select("pid", F.col("cluster").cast("long").alias("cluster")), "pid", "left")
        nodes = compact.nodes_before(start, joined, p.side(share), rule)
        one = compact.grid_score(materialise(nodes, "nodes"), p.d).select(F.lit(name).alias("algorithm"), "*")
        out = one if out is None else out.unionByName(one)
    return best(out, threshold)
