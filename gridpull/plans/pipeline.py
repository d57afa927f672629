"""From a point set to selected clusters: scales, pull, detection, scores, selection, tree."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridpull.operators import grid, scales, select, shrink
from gridpull.operators.grid import MeanFraction
from gridpull.operators.points import PointSet
from gridpull.sources.workspace import materialise


@dataclass(frozen=True)
class Config:
    """Sides as shares of 1 (None: voted from the histograms), what happens at a scale, and the threshold of selection."""

    shares: Sequence[float] | None = None
    bins: int = scales.BINS
    beta_frac: float = scales.BETA
    s_n: int = scales.SCALES
    settings: select.Settings = field(default_factory=select.Settings)
    threshold: float = 1.0
    threads: int = 3


@dataclass(frozen=True)
class Result:
    """Labels at all scales, scores of all clusters, the kept ones, their tree, and the traces by scale."""

    labels: DataFrame
    clusters: DataFrame
    kept: DataFrame
    tree: DataFrame
    trace: dict[int, list[dict]]
    shares: list[float]
    members: DataFrame
    points: PointSet


def node(scale: str = "scale_id", cluster: str = "cluster") -> Column:
    return F.concat_ws(":", F.col(scale), F.col(cluster))


def run(p: PointSet, config: Config | None = None) -> Result:
    """The whole method. The points are written once: they may come from an expensive query, and every scale reads them again."""
    config = config or Config()
    p = p.on(materialise(p.df, "points"))
    shares = list(config.shares) if config.shares is not None else scales.chosen(p, config.bins, config.beta_frac, config.s_n)
    labels, clusters, trace = select.multiscale(p, shares, config.settings, config.threads)
    kept = select.best(clusters, config.threshold)
    members = labels.join(kept.select("scale_id", "cluster"), ["scale_id", "cluster"], "left_semi").select(node().alias("node"), "pid")
    return Result(labels, clusters, kept, select.tree(members), trace, shares, members, p)


def cover(result: Result) -> DataFrame:
    """Disjoint clusters of a result, over all its scales."""
    scores = result.kept.select(node().alias("node"), "compactness")
    return select.flat(result.members, scores)


class MultiScaleShrinkClusterer:
    """Estimator-like form: ``fit`` finds the clusters of a point set, ``transform`` labels its points by the most compact kept cluster."""

    def __init__(self, config: Config | None = None):
        self.config = config or Config()

    def fit(self, p: PointSet) -> MultiScaleShrinkModel:
        return MultiScaleShrinkModel(run(p, self.config))


@dataclass(frozen=True)
class MultiScaleShrinkModel:
    result: Result

    def transform(self, p: PointSet) -> DataFrame:
        """pid, scale_id, cluster, compactness; null where a point is in no kept cluster.

        A point that was fitted keeps its label. Any other gets, at every scale, the cluster that most of the
        fitted points in its cell have, and of these the most compact; null where no fitted point was labelled.
        """
        score = self.result.kept.select("scale_id", "cluster", "compactness")
        named = self.result.labels.join(score, ["scale_id", "cluster"])
        label, rank = F.struct("scale_id", "cluster", "compactness"), F.struct("compactness", -F.col("scale_id"))
        best = named.groupBy("pid").agg(F.max_by(label, rank).alias("own"))
        fitted = self.result.points
        known = p.df.select("pid", *p.xs).join(fitted.df.select("pid", *p.xs), ["pid", *p.xs], "left_semi").select("pid").join(best, "pid", "left").select("pid", "own")
        new = p.on(p.df.join(fitted.df.select("pid", *p.xs), ["pid", *p.xs], "left_anti"))
        votes = None
        for i, share in enumerate(self.result.shares):
            side = p.side(share)
            cells = grid.assign(fitted, side).select("pid", "w", *grid.keys(p.d)).join(named.where(F.col("scale_id") == i), "pid")
            cells = cells.groupBy(*grid.keys(p.d), "scale_id", "cluster", "compactness").agg(F.sum("w").alias("n"))
            top = cells.groupBy(*grid.keys(p.d)).agg(F.max_by(label, F.struct("n", -F.col("cluster"))).alias("top"))
            one = grid.assign(new, side).select("pid", *grid.keys(p.d)).join(top, grid.keys(p.d)).select("pid", "top.*")
            votes = one if votes is None else votes.unionByName(one)
        other = new.df.select("pid").join(votes.groupBy("pid").agg(F.max_by(label, rank).alias("own")), "pid", "left") if votes is not None else None
        out = known if other is None else known.unionByName(other)
        return out.select("pid", "own.scale_id", "own.cluster", "own.compactness")


def tune(p: PointSet, shares: Sequence[float], t_mvs: Sequence[float | None] = (None,), fractions: Sequence[float] = (1 / 3,), threshold: float = 1.0) -> DataFrame:
    """Leaderboard of parameter sets: clusters above the threshold and their mean compactness weighted by points, best first."""
    rows = []
    for share in shares:
        for t_mv in t_mvs:
            for f in fractions:
                rule = MeanFraction(f)
                settings = select.Settings(pull=replace(shrink.Options(), t_mv=t_mv, dense=rule), dense2=rule)
                _, scores, trace = select.one_scale(p, share, 0, settings)
                kept = select.best(scores, threshold).agg(F.count("*").alias("k"), F.sum(F.col("compactness") * F.col("points")).alias("s"), F.sum("points").alias("n")).first()
                rows.append((float(share), t_mv, float(f), int(kept["k"]), len(trace), float(kept["s"] / kept["n"]) if kept["n"] else 0.0))
    frame = p.df.sparkSession.createDataFrame(rows, "side double, t_mv double, dense_fraction double, clusters int, iterations int, objective double")
    return frame.orderBy(F.desc("objective"), "side")
