"""Agglomeration by representative points: the closest clusters merge, by their nearest representatives.

A cluster keeps up to ``r`` scattered members, each drawn the fraction ``alpha`` of the way to its mean.
The merging is sequential, so it runs on a bounded number of points: all of them up to ``SAMPLE``, else a
hash sample of that size, and every other point gets the cluster of the nearest representative; the column
``sampled`` says which.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators.points import PointSet
from gridpull.sources.ship import ship

#: Most points that are merged one by one (a distance matrix of 128 MB).
SAMPLE = 4_000


def scattered(x: np.ndarray, mean: np.ndarray, r: int) -> np.ndarray:
    """Up to r members: the farthest from the mean, then always the one farthest from those chosen."""
    if len(x) <= r:
        return x
    far = ((x - mean) ** 2).sum(axis=1)
    chosen = [int(far.argmax())]
    near = ((x - x[chosen[0]]) ** 2).sum(axis=1)
    while len(chosen) < r:
        i = int(near.argmax())
        chosen.append(i)
        near = np.minimum(near, ((x - x[i]) ** 2).sum(axis=1))
    return x[chosen]


def agglomerate(x: np.ndarray, k: int, alpha: float, r: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Cluster of each point and the representatives of each cluster. Clusters are numbered by their first point."""
    n = len(x)
    members = {i: [i] for i in range(n)}
    reps = {i: x[i : i + 1] for i in range(n)}
    dist = np.empty((n, n))
    for i in range(0, n, 256):  # bounded differences at a time
        dist[i : i + 256] = ((x[i : i + 256, None, :] - x[None, :, :]) ** 2).sum(axis=2)
    np.fill_diagonal(dist, np.inf)
    nearest = dist.argmin(axis=1) if n else np.zeros(0, int)
    least = dist[np.arange(n), nearest]
    while len(members) > max(k, 1):
        a = int(least.argmin())
        b = int(nearest[a])
        a, b = min(a, b), max(a, b)
        members[a] += members.pop(b)
        del reps[b]
        own = x[members[a]]
        mean = own.mean(axis=0)
        reps[a] = (1 - alpha) * scattered(own, mean, r) + alpha * mean
        dist[b, :] = dist[:, b] = np.inf
        least[b] = np.inf
        others = [i for i in members if i != a]
        if not others:
            break
        stack = np.concatenate([reps[i] for i in others])
        starts = np.cumsum([0, *(len(reps[i]) for i in others)][:-1])
        flat = ((stack[:, None, :] - reps[a][None, :, :]) ** 2).sum(axis=2).min(axis=1)
        found = np.minimum.reduceat(flat, starts)
        dist[a, others] = dist[others, a] = found
        stale = [i for i in members if i == a or nearest[i] in (a, b) or dist[i, a] < least[i]]
        for i in stale:
            nearest[i] = int(dist[i].argmin())
            least[i] = dist[i, nearest[i]]
    label = np.zeros(n, int)
    order = sorted(members)
    for number, i in enumerate(order):
        label[members[i]] = number
    return label, [reps[i] for i in order]


def fit(p: PointSet, k: int, alpha: float, r: int, sample: int = SAMPLE) -> DataFrame:
    """pid, cluster of every point, and whether the clusters come from a sample."""
    ship(p.df.sparkSession)
    xs = p.xs
    few = p.df.limit(sample + 1).count() <= sample
    chosen = p.df if few else p.df.orderBy(F.xxhash64("pid"), "pid").limit(sample)

    def group(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("pid")
        label, reps = agglomerate(f[xs].to_numpy(float), k, alpha, r)
        rows = [(c, *map(float, point)) for c, points in enumerate(reps) for point in points]
        out = pd.DataFrame({"pid": f["pid"].astype("int64"), "cluster": label.astype("int64")}).assign(**dict.fromkeys(xs, 0.0))
        return pd.concat([out, pd.DataFrame([(-1, *x) for x in rows], columns=["pid", "cluster", *xs])])

    schema = "pid long, cluster long, " + ", ".join(f"{x} double" for x in xs)
    found = chosen.select("pid", *(F.col(x).cast("double").alias(x) for x in xs)).groupBy().applyInPandas(group, schema)
    if few:
        return found.where("pid >= 0").select("pid", "cluster", F.lit(False).alias("sampled"))
    rows = found.where("pid < 0").collect()  # k * r representatives
    points = np.array([[row[x] for x in xs] for row in rows])
    owner = np.array([row["cluster"] for row in rows])

    def nearest(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            x = f[xs].to_numpy(float)
            d = ((x[:, None, :] - points[None, :, :]) ** 2).sum(axis=2)
            yield pd.DataFrame({"pid": f["pid"], "cluster": owner[d.argmin(axis=1)]})

    return p.df.select("pid", *xs).mapInPandas(nearest, "pid long, cluster long").withColumn("sampled", F.lit(True))


def sweep(p: PointSet, k: int, alphas: Sequence[float], rs: Sequence[int], sample: int = SAMPLE) -> DataFrame:
    """alpha, r, purity, rand, sampled for every pair of options: independent tasks over the same points (all with truth, up to ``sample``)."""
    ship(p.df.sparkSession)
    known = p.df.where("truth IS NOT NULL")
    few = known.limit(sample + 1).count() <= sample
    rows = (known if few else known.orderBy(F.xxhash64("pid"), "pid").limit(sample)).collect()
    rows.sort(key=lambda row: row["pid"])
    x = np.array([[row[c] for c in p.xs] for row in rows], float)
    truth = np.unique([row["truth"] for row in rows], return_inverse=True)[1]
    spark = p.df.sparkSession
    grid = spark.createDataFrame([(float(a), int(r)) for a in alphas for r in rs], "alpha double, r int")

    def one(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = []
            for a, r in zip(f["alpha"], f["r"], strict=True):
                label, _ = agglomerate(x, k, float(a), int(r))
                table = np.zeros((label.max() + 1, truth.max() + 1))
                np.add.at(table, (label, truth), 1)
                pairs = lambda v: (v * (v - 1) / 2).sum()
                ij, i, j, n = pairs(table), pairs(table.sum(1)), pairs(table.sum(0)), len(x) * (len(x) - 1) / 2
                rand = (ij - i * j / n) / ((i + j) / 2 - i * j / n) if (i + j) / 2 != i * j / n else 0.0
                out.append((a, r, table.max(1).sum() / len(x), rand))
            yield pd.DataFrame(out, columns=["alpha", "r", "purity", "rand"])

    n = len(alphas) * len(rs)
    return grid.repartition(max(n, 1)).mapInPandas(one, "alpha double, r int, purity double, rand double").withColumn("sampled", F.lit(not few))
