"""Point sets: a DataFrame with pid, coordinates x0..x{d-1}, a weight w and, if known, truth.

Coordinates are doubles in [0,1), or whole numbers of ``units`` (micro-units in the oracle queries), for
which every sum is exact and results do not depend on the order of rows.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Largest coordinate below 1.
UPPER = 1 - 1e-9
MICRO = 1_000_000


@dataclass(frozen=True)
class PointSet:
    """Points of one dimension count. ``units`` is None for doubles in [0,1)."""

    df: DataFrame
    d: int
    units: int | None = None

    @property
    def xs(self) -> list[str]:
        return [f"x{i}" for i in range(self.d)]

    @property
    def os(self) -> list[str]:
        return [f"o{i}" for i in range(self.d)]

    @property
    def one(self) -> float:
        return self.units or 1.0

    def side(self, share: float) -> float:
        """A cell side given as a share of the unit length, even in whole units."""
        return 2 * round(share * self.units / 2) if self.units else share

    def on(self, df: DataFrame) -> PointSet:
        return replace(self, df=df)

    def with_originals(self) -> PointSet:
        """Keep the present positions as o0.. beside the moving ones."""
        return self if "o0" in self.df.columns else self.on(self.df.withColumns({f"o{i}": F.col(f"x{i}") for i in range(self.d)}))

    def at_originals(self) -> PointSet:
        return self.on(self.df.drop(*self.xs).withColumnsRenamed(dict(zip(self.os, self.xs, strict=True))))

    def fixed(self, units: int = MICRO) -> PointSet:
        return PointSet(self.df.withColumns({x: F.floor(F.col(x) * units).cast("long") for x in self.xs}), self.d, units)


def points(df: DataFrame, xs: Sequence[str | Column], pid: str = "pid", w: str | None = None, truth: str | None = None, units: int | None = None) -> PointSet:
    """A point set from named columns; rows with a null or NaN coordinate are dropped."""
    cols = [F.col(x) if isinstance(x, str) else x for x in xs]
    kind = "long" if units else "double"
    out = df.select(
        F.col(pid).cast("long").alias("pid"),
        *(c.cast(kind).alias(f"x{i}") for i, c in enumerate(cols)),
        (F.col(w).cast("long") if w else F.lit(1).cast("long")).alias("w"),
        *([F.col(truth).cast("string").alias("truth")] if truth else []),
    )
    bad = F.lit(False)
    for i in range(len(cols)):
        bad = bad | F.col(f"x{i}").isNull() | (F.isnan(f"x{i}") if not units else F.lit(False))
    return PointSet(out.where(~bad), len(cols), units)


def from_array(df: DataFrame, column: str, d: int, pid: str, truth: str | None = None) -> PointSet:
    """A point set from the first ``d`` entries of an array column."""
    return points(df, [F.get(column, i) for i in range(d)], pid, truth=truth)


def normalise(p: PointSet, how: str = "minmax", clip: float = 0.01, bounds: Sequence[tuple[float, float]] | None = None) -> PointSet:
    """Into [0,1): ``minmax``; ``clip`` (to exact percentiles first); ``zscore`` (three deviations each way); ``bounds`` (given).

    A constant column becomes 0. One pass over the points; the bounds are one row.
    """
    if bounds is not None:
        limits = [(F.lit(float(lo)), F.lit(float(hi))) for lo, hi in bounds]
        frame = p.df
    else:
        aggs = []
        for x in p.xs:
            if how == "minmax":
                lo, hi = F.min(x), F.max(x)
            elif how == "clip":
                lo, hi = F.percentile(x, clip), F.percentile(x, 1 - clip)
            elif how == "zscore":
                lo, hi = F.avg(x) - 3 * F.stddev_pop(x), F.avg(x) + 3 * F.stddev_pop(x)
            else:
                raise ValueError(how)
            aggs += [lo.cast("double").alias(f"lo_{x}"), hi.cast("double").alias(f"hi_{x}")]
        frame = p.df.crossJoin(F.broadcast(p.df.agg(*aggs)))
        limits = [(F.col(f"lo_{x}"), F.col(f"hi_{x}")) for x in p.xs]
    scaled = {}
    for x, (lo, hi) in zip(p.xs, limits, strict=True):
        share = F.when(hi > lo, (F.col(x) - lo) / (hi - lo)).otherwise(0.0)
        scaled[x] = F.least(F.greatest(share, F.lit(0.0)), F.lit(UPPER))
    keep = [c for c in p.df.columns]
    return PointSet(frame.withColumns(scaled).select(*keep), p.d, None)


def collapsed(p: PointSet) -> PointSet:
    """Points at one place as one point of their total weight (exact: all moves are by cell)."""
    return p.on(p.df.groupBy(*p.xs).agg(F.sum("w").alias("w"), F.min("pid").alias("pid")).select("pid", *p.xs, "w"))


def summarised(p: PointSet, cell: float) -> PointSet:
    """Approximate: points of one micro-cell as one weighted point at their centroid; off by a micro-cell's diagonal at most."""
    keys = [F.floor(F.col(x) / cell).alias(f"m{i}") for i, x in enumerate(p.xs)]
    mean = [F.sum(F.col("w") * F.col(x)) / F.sum("w") for x in p.xs]
    out = p.df.groupBy(*keys).agg(F.min("pid").alias("pid"), F.sum("w").alias("w"), *((m if p.units is None else F.round(m).cast("long")).alias(x) for m, x in zip(mean, p.xs, strict=True)))
    return p.on(out.select("pid", *p.xs, "w"))
