"""K-means, and hill climbing to density attractors."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators import grid
from gridpull.operators.points import PointSet
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise


def kmeans(p: PointSet, k: int, seed: int = 1, rounds: int = 20) -> DataFrame:
    """pid, cluster by K-means."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    data = VectorAssembler(inputCols=p.xs, outputCol="features").transform(p.df.select("pid", *p.xs))
    model = KMeans(k=k, seed=seed, maxIter=rounds).fit(data)
    return model.transform(data).select("pid", F.col("prediction").cast("long").alias("cluster"))


#: Cells of a kernel's radius, by the third root of the points around.
FINE = 1.2
#: Partitions over which the cells of a climb are dealt.
CELL_TASKS = 64


def kernel_means(at: np.ndarray, base: np.ndarray, w: np.ndarray, bandwidth: float, chunk: int = 400_000) -> np.ndarray:
    """Means of points in the plane under the kernel ``max(1 - (distance / bandwidth)^2, 0)`` around each place.

    Places are dealt into small squares. Within the disc the kernel is a polynomial, so fine cells of points that lie wholly inside the discs of
    all places of a square count by sums of their powers, kept as running sums along rows of cells; points of the cells at the rim are
    compared with all places of the square, by products of matrices.
    """
    h, mid = float(bandwidth), base.mean(axis=0)
    at, base, w = at - mid, base - mid, w.astype(float)
    low, span = base.min(axis=0), np.ptp(base, axis=0)
    side = max(h / max(8.0, FINE * len(base) ** (1 / 3)), float(span.max()) / 3000, 1e-9)
    nx, ny = (span / side).astype(int) + 1
    cell = np.minimum((base - low) // side, [nx - 1, ny - 1]).astype(int)
    key = cell[:, 0] * ny + cell[:, 1]
    order = np.argsort(key, kind="stable")
    base, w, key = base[order], w[order], key[order]
    x, y = base.T
    starts = np.searchsorted(key, np.arange(nx * ny + 1))
    sums = np.zeros((nx * ny + 1, 8))  # of the cells before each
    for c, power in enumerate((lambda: w, lambda: w * x, lambda: w * y, lambda: w * x * x, lambda: w * x * y, lambda: w * y * y, lambda: w * x * (x * x + y * y), lambda: w * y * (x * x + y * y))):
        np.cumsum(np.bincount(key, power(), nx * ny), out=sums[1:, c])
    del key, order
    out = np.empty_like(at)
    square = np.floor((at - low) / side).astype(np.int64)
    name = square[:, 0] * (int(np.abs(square).max(initial=0)) * 4 + 4) + square[:, 1]
    asked = np.argsort(name, kind="stable")
    begins = np.flatnonzero(np.diff(name[asked], prepend=name[asked][:1] - 1))
    for s, e in zip(begins.tolist(), np.append(begins[1:], len(at)).tolist(), strict=True):
        p = at[asked[s:e]]
        (px, py), (qx, qy) = p.min(axis=0), p.max(axis=0)
        k = np.arange(max(0, int((px - h - low[0]) // side)), min(nx - 1, int((qx + h - low[0]) // side)) + 1)
        left = low[0] + k * side
        near = np.maximum(np.maximum(left - qx, px - left - side), 0.0)
        far = np.maximum(qx - left, left + side - px)
        outer, inner = np.sqrt(np.maximum(h * h - near**2, 0.0)), np.sqrt(np.maximum(h * h - far**2, 0.0))
        a = np.clip(np.floor((py - outer - low[1]) / side).astype(int), 0, ny)
        d = np.clip(np.floor((qy + outer - low[1]) / side).astype(int) + 1, 0, ny)
        b = np.ceil((qy - inner - low[1]) / side).astype(int)
        c = np.floor((py + inner - low[1]) / side).astype(int)
        b, c = np.clip(b, 0, ny), np.clip(c, 0, ny)
        whole = (far < h) & (b < c)
        b, c = np.where(whole, b, d), np.where(whole, c, d)
        a, b, c, d = (k * ny + v for v in (a, b, c, d))
        m = (sums[c] - sums[b]).sum(axis=0)
        a, b, c, d = starts[a], starts[b], starts[c], starts[d]
        x0, y0 = p.T
        inside = h * h - x0**2 - y0**2
        total = m[0] * inside + 2 * (x0 * m[1] + y0 * m[2]) - m[3] - m[5]
        sx = m[1] * inside + 2 * (x0 * m[3] + y0 * m[4]) - m[6]
        sy = m[2] * inside + 2 * (x0 * m[4] + y0 * m[5]) - m[7]
        first, size = np.concatenate([a, c]), np.concatenate([b - a, d - c])
        first, size = first[size > 0], size[size > 0]
        rim = np.repeat(first - (np.cumsum(size) - size), size) + np.arange(size.sum())
        got = np.column_stack([total, sx, sy])
        ask = np.column_stack([2 * x0, 2 * y0, -np.ones(len(p)), inside])
        wide = max(1, min(4_000, chunk // 16))
        for t in range(0, len(rim), wide):  # a bounded table of pairs at a time
            own = rim[t : t + wide]
            bx, by, bw = x[own], y[own], w[own]
            points, heavy = np.vstack([bx, by, bx * bx + by * by, np.ones(len(own))]), np.column_stack([bw, bw * bx, bw * by])
            rows = max(1, chunk // len(own))
            for u in range(0, len(p), rows):
                f = ask[u : u + rows] @ points
                np.maximum(f, 0.0, out=f)
                got[u : u + rows] += f @ heavy
        out[asked[s:e]] = got[:, 1:] / got[:, :1] + mid
    return out


def _climbed(p: PointSet, now: DataFrame, base: DataFrame, bandwidth: float) -> DataFrame:
    """One round in the plane, a task for each cell of points."""
    ship(now.sparkSession)

    def one(key: tuple, f: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(f) or not len(b):
            return pd.DataFrame({"pid": f["pid"][:0], "x0": f["x0"][:0], "x1": f["x1"][:0]})
        x = kernel_means(f[["x0", "x1"]].to_numpy(float), b[["b_x0", "b_x1"]].to_numpy(float), b["w"].to_numpy(), bandwidth)
        return pd.DataFrame({"pid": f["pid"].to_numpy(), "x0": x[:, 0], "x1": x[:, 1]})

    keys = grid.keys(p.d)
    own = now.select("*", *grid.index(PointSet(now, p.d, p.units), bandwidth)).repartition(CELL_TASKS, *keys).groupBy(*keys)  # a number of tasks that Spark does not lower
    return own.cogroup(base.repartition(CELL_TASKS, *keys).groupBy(*keys)).applyInPandas(one, "pid long, x0 double, x1 double")


def hill_climb(p: PointSet, bandwidth: float, rounds: int = 5) -> PointSet:
    """Every point climbs to the kernel mean of the original points within ``bandwidth``; attractors are where points come to rest.

    In the plane points within reach are summed by strips (``kernel_means``), in other dimensions pair by pair.
    """
    fixed = p.df.select("w", *(F.col(x).cast("double").alias(f"b_{x}") for x in p.xs))
    at = PointSet(fixed.withColumnsRenamed({f"b_{x}": x for x in p.xs}), p.d, p.units)
    base = materialise(grid._exploded(at.df.select("*", *grid.index(at, bandwidth)), p.d, p.d, (-1, 0, 1)).select("w", *(F.col(x).alias(f"b_{x}") for x in p.xs), *(F.col(f"t{i}").alias(f"g{i}") for i in range(p.d))), "kernel")
    now = p.df.select("pid", *(F.col(x).cast("double").alias(x) for x in p.xs))
    for _ in range(rounds):
        if p.d == 2:
            now = materialise(_climbed(p, now, base, bandwidth), "climbed")
            continue
        q = PointSet(now, p.d, p.units)
        joined = now.select("*", *grid.index(q, bandwidth)).join(base.withColumnRenamed("w", "weight"), grid.keys(p.d))
        square = sum((F.pow(F.col(x) - F.col(f"b_{x}"), 2) for x in p.xs), F.lit(0.0))
        kernel = F.col("weight") * F.greatest(1 - square / float(bandwidth) ** 2, F.lit(0.0))
        mean = joined.withColumn("k", kernel).groupBy("pid").agg(*((F.sum(F.col("k") * F.col(f"b_{x}")) / F.sum("k")).alias(x) for x in p.xs))
        now = materialise(mean, "climbed")
    rest = p.df.drop(*p.xs).join(now, "pid")
    return PointSet(rest.select("pid", *p.xs, "w", *(["truth"] if "truth" in p.df.columns else [])), p.d, None if p.units is None else p.units)
