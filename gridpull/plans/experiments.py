"""Baselines with and without the pull, and the experiments' workloads."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators import measures, shrink
from gridpull.operators.points import PointSet


def with_and_without(p: PointSet, algorithm: Callable[[PointSet], DataFrame], share: float, options: shrink.Options | None = None) -> DataFrame:
    """The algorithm's rows on the given and on the pulled points, tagged ``pulled``."""
    raw = algorithm(p).withColumn("pulled", F.lit(False))
    pulled = algorithm(shrink.preprocess(p, p.side(share), options)).withColumn("pulled", F.lit(True))
    return raw.unionByName(pulled)


def accuracy(p: PointSet, labels: DataFrame, how: str = "greedy") -> DataFrame:
    """The table of classes for labels (pid, cluster) of a point set with truth."""
    joined = p.df.select("pid", "truth").join(labels.select("pid", "cluster"), "pid", "left")
    return measures.table(measures.match(measures.precision_recall(measures.contingency(joined)), how), joined)
