"""Scales: histograms of all dimensions in one scan, density spans, votes; ladders; granularity."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators.points import PointSet
from gridpull.sources.ship import ship

BINS, BETA, SCALES = 50, 0.05, 3


def _bin(p: PointSet, x: str, bins: int):
    return F.greatest(F.lit(0), F.least(F.floor(F.col(x) * bins / p.one), F.lit(bins - 1))).cast("int")


def histograms(p: PointSet, bins: int = BINS, method: str = "auto") -> DataFrame:
    """dim, bin, cnt. ``rows`` explodes every point to its d bins; ``batches`` counts them by Arrow batch and ships the counts (the default for d > 8)."""
    if method == "auto":
        method = "rows" if p.d <= 8 else "batches"
    if method == "rows":
        places = F.array(*(F.struct(F.lit(i).alias("dim"), _bin(p, x, bins).alias("bin")) for i, x in enumerate(p.xs)))
        rows = p.df.select("w", F.explode(places).alias("at")).select("w", "at.*")
        return rows.groupBy("dim", "bin").agg(F.sum("w").alias("cnt"))
    ship(p.df.sparkSession)
    d = p.d

    def count(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import numpy as np

        total = np.zeros((d, bins), np.int64)
        for f in frames:
            for i in range(d):
                total[i] += np.bincount(f.iloc[:, i], f["w"], bins).astype(np.int64)
        dim, b = np.nonzero(total)
        yield pd.DataFrame({"dim": dim.astype(np.int32), "bin": b.astype(np.int32), "cnt": total[dim, b]})

    binned = p.df.select(*(_bin(p, x, bins).alias(f"b{i}") for i, x in enumerate(p.xs)), "w")
    return binned.mapInPandas(count, "dim int, bin int, cnt long").groupBy("dim", "bin").agg(F.sum("cnt").alias("cnt"))


def spans_of(counts: Sequence[int], beta: float, grow: str = "heavier", reuse: bool = False) -> list[tuple[int, int, int, bool]]:
    """(first bin, last bin, mass, complete) of one dimension's density spans.

    Spans start at the fullest bin that no span has (leftmost among equals) and take adjacent bins until
    their mass exceeds ``beta``: the heavier side (``heavier``, left among equals), sides in turn
    (``alternate``, left first) or both sides at once (``symmetric``). Bins belong to one span unless
    ``reuse`` is set; a span that cannot exceed ``beta`` is not complete. Every non-empty bin is in a span.
    """
    n = len(counts)
    used = [False] * n
    out = []
    for start in sorted(range(n), key=lambda i: (-counts[i], i)):
        if used[start] or not counts[start]:
            continue
        lo = hi = start
        mass, left_next = counts[start], True
        free = lambda i: 0 <= i < n and (reuse or not used[i])
        while mass <= beta:
            left, right = free(lo - 1), free(hi + 1)
            if not left and not right:
                break
            if grow == "symmetric":
                take_left, take_right = left, right
            elif grow == "alternate":
                take_left = left and (left_next or not right)
                take_right = not take_left
                left_next = not left_next
            else:
                take_left = left and (not right or counts[lo - 1] >= counts[hi + 1])
                take_right = not take_left
            if take_left:
                lo -= 1
                mass += counts[lo]
            if take_right:
                hi += 1
                mass += counts[hi]
        for i in range(lo, hi + 1):
            used[i] = True
        out.append((lo, hi, mass, mass > beta))
    return out


SPANS_SQL = "dim int, seq int, lo_bin int, hi_bin int, width int, mass long, complete boolean"


def density_spans(hist: DataFrame, beta: float | None = None, bins: int = BINS, beta_frac: float = BETA, grow: str = "heavier", reuse: bool = False) -> DataFrame:
    """Spans of every dimension: dim, seq, lo_bin, hi_bin, width (bins), mass, complete. A group is one histogram of ``bins`` rows."""
    ship(hist.sparkSession)

    def one(f: pd.DataFrame) -> pd.DataFrame:
        counts = [0] * bins
        for b, c in zip(f["bin"], f["cnt"], strict=True):
            counts[int(b)] += int(c)
        limit = sum(counts) * beta_frac if beta is None else beta
        rows = [(int(f["dim"].iloc[0]), i, lo, hi, hi - lo + 1, mass, ok) for i, (lo, hi, mass, ok) in enumerate(spans_of(counts, limit, grow, reuse))]
        return pd.DataFrame(rows, columns=["dim", "seq", "lo_bin", "hi_bin", "width", "mass", "complete"])

    return hist.groupBy("dim").applyInPandas(one, SPANS_SQL)


def vote(spans: DataFrame, s_n: int = SCALES, bins: int = BINS, tol: int = 0) -> DataFrame:
    """scale_id, side (share of 1), votes: the most frequent widths of complete spans, narrow first among equals.

    With ``tol`` widths are rounded to its multiples.
    """
    width = F.col("width") if not tol else F.greatest(F.lit(1), F.round(F.col("width") / tol)).cast("int") * tol
    counted = spans.where("complete").groupBy(width.cast("int").alias("width")).agg(F.count("*").alias("votes"))
    top = counted.orderBy(F.desc("votes"), F.asc("width")).limit(s_n)
    from pyspark.sql import Window

    rank = F.row_number().over(Window.orderBy(F.desc("votes"), F.asc("width"))) - 1  # at most s_n rows
    return top.select(rank.cast("int").alias("scale_id"), F.least(F.col("width") / F.lit(float(bins)), F.lit(1.0)).alias("side"), "votes")


def chosen(p: PointSet, bins: int = BINS, beta_frac: float = BETA, s_n: int = SCALES, tol: int = 0, grow: str = "heavier") -> list[float]:
    """The sides that the histograms vote for (at most ``s_n`` numbers)."""
    return [r["side"] for r in vote(density_spans(histograms(p, bins), bins=bins, beta_frac=beta_frac, grow=grow), s_n, bins, tol).orderBy("scale_id").collect()]


def geometric(s_min: float, factor: float, s_max: float) -> list[float]:
    """s_min, s_min * factor, ... while not above s_max."""
    if s_min <= 0 or factor <= 1:
        raise ValueError("needs s_min > 0 and factor > 1")
    out, s = [], s_min
    while s <= s_max * (1 + 1e-12):
        out.append(min(s, s_max))
        s *= factor
    return out


def granularity(p: PointSet, side: float | None = None) -> DataFrame:
    """The shortest distance between points at different places: exact.

    Points are joined within surrounding cells of ``side``; without one the nearest neighbour along each
    dimension's order bounds the distance, and that bound is the side.
    """
    from pyspark.sql import Window

    from gridpull.operators import grid

    places = p.on(p.df.groupBy(*p.xs).agg(F.sum("w").alias("w"), F.min("pid").alias("pid")).select("pid", *p.xs, "w"))
    square = lambda a, b: sum((F.pow((F.col(a + x) - F.col(b + x)).cast("double"), 2) for x in p.xs), F.lit(0.0))
    if side is None:
        strip = F.floor(F.col(p.xs[0]) * 64 / p.one)
        w = Window.partitionBy(strip).orderBy(*p.xs)
        lagged = places.df.select(*p.xs, *(F.lag(x).over(w).alias(f"b_{x}") for x in p.xs)).where("b_x0 IS NOT NULL")
        bound = lagged.agg(F.min(square("", "b_"))).first()[0]
        if bound is None:
            return places.df.sparkSession.createDataFrame([(None,)], "granularity double")
        side = max(bound**0.5, 1e-12)
        side = max(2 * int(side // 2 + 1), 2) if p.units else side * (1 + 1e-9)
    at = places.df.select("pid", *p.xs, *grid.index(p, side))
    b = grid._exploded(at, p.d, p.d, (-1, 0, 1)).select(F.col("pid").alias("b_pid"), *(F.col(x).alias(f"b_{x}") for x in p.xs), *(F.col(f"t{i}").alias(f"g{i}") for i in range(p.d)))
    pairs = at.join(b, grid.keys(p.d)).where("pid < b_pid")
    return pairs.agg(F.sqrt(F.min(square("", "b_"))).alias("granularity"))
