"""Grids: cells of points, their statistics, density rules and surrounding cells."""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridpull.operators.points import PointSet

#: Largest number of cells that are paired by a nested loop (counted); beyond it the prefix join gives the same pairs.
PAIRWISE_CELLS = 3_000
#: Most offsets per cell that an offset join explodes; beyond it the first dimensions are joined and the rest filtered.
OFFSETS = 81


def keys(d: int) -> list[str]:
    return [f"g{i}" for i in range(d)]


def index(p: PointSet, side: float, grid: int = 0, offset: float = 0.5) -> list[Column]:
    """Cell index in each dimension; grid 1 is shifted by ``offset`` of a side. Any integer, nothing is clipped."""
    shift = (int(offset * side) if p.units else offset * side) if grid else 0
    return [F.floor((F.col(x) + shift) / F.lit(float(side))).cast("long").alias(g) for x, g in zip(p.xs, keys(p.d), strict=True)]


def assign(p: PointSet, side: float, grid: int = 0, offset: float = 0.5) -> DataFrame:
    """The points with their cell."""
    return p.df.select("*", *index(p, side, grid, offset))


def cells(p: PointSet, side: float, grid: int = 0, offset: float = 0.5) -> DataFrame:
    """Non-empty cells: index, n (weight), s0.. (coordinate sums)."""
    sums = [F.sum(F.col("w") * F.col(x)).alias(f"s{i}") for i, x in enumerate(p.xs)]
    return assign(p, side, grid, offset).groupBy(*keys(p.d)).agg(F.sum("w").alias("n"), *sums)


def both_cells(p: PointSet, side: float, offset: float = 0.5) -> DataFrame:
    """Cells of both grids in one scan: grid, index, n, s0..."""
    places = [F.struct(F.lit(g).alias("grid"), *index(p, side, g, offset)) for g in (0, 1)]
    rows = p.df.select("w", *p.xs, F.explode(F.array(*places)).alias("at")).select("w", *p.xs, "at.*")
    sums = [F.sum(F.col("w") * F.col(x)).alias(f"s{i}") for i, x in enumerate(p.xs)]
    return rows.groupBy("grid", *keys(p.d)).agg(F.sum("w").alias("n"), *sums)


def with_centroids(c: DataFrame, d: int) -> DataFrame:
    return c.withColumns({f"c{i}": F.col(f"s{i}") / F.col("n") for i in range(d)})


def with_density(c: DataFrame, d: int, share: float) -> DataFrame:
    """Density n / side^d, and its logarithm, which does not overflow in many dimensions; ``share`` is the side as a share of 1."""
    return c.withColumns({"density": F.col("n") / F.pow(F.lit(share), F.lit(d)), "log10_density": F.log10("n") - d * F.log10(F.lit(share))})


class Rule:
    """Which cells are dense."""

    def pick(self, c: DataFrame, by: list[str]) -> DataFrame:
        raise NotImplementedError


@dataclass(frozen=True)
class Absolute(Rule):
    """At least ``least`` points."""

    least: float

    def pick(self, c, by):
        return c.where(F.col("n") >= self.least)


@dataclass(frozen=True)
class Density(Rule):
    """At least ``least`` points a unit of volume, compared as logarithms."""

    least: float
    share: float
    d: int

    def pick(self, c, by):
        return c.where(F.log10("n") >= math.log10(self.least) + self.d * math.log10(self.share))


@dataclass(frozen=True)
class Bound(Rule):
    """So many points that at most ``cells`` cells can be dense: n >= total / cells."""

    cells: int

    def pick(self, c, by):
        return _with_totals(c, by).where(F.col("n") * self.cells >= F.col("all_n")).drop("all_n", "all_cells")


@dataclass(frozen=True)
class TopCells(Rule):
    """The ``cells`` fullest cells of each grid, smaller index first among equals."""

    cells: int

    def pick(self, c, by):
        order = [F.desc("n"), *(F.asc(k) for k in c.columns if k.startswith("g") and k[1:].isdigit())]
        if not by:
            return c.orderBy(*order).limit(self.cells)
        return c.where("grid = 0").orderBy(*order).limit(self.cells).union(c.where("grid = 1").orderBy(*order).limit(self.cells))


@dataclass(frozen=True)
class MeanFraction(Rule):
    """At least a share of the mean count of the grid's non-empty cells, and ``least`` points."""

    share: float = 1 / 3
    least: int = 1

    def pick(self, c, by):
        mean = F.col("all_n").cast("double") / F.col("all_cells")
        return _with_totals(c, by).where((F.col("n") >= mean * F.lit(self.share)) & (F.col("n") >= self.least)).drop("all_n", "all_cells")


@dataclass(frozen=True)
class All(Rule):
    """Every non-empty cell."""

    def pick(self, c, by):
        return c


def _with_totals(c: DataFrame, by: list[str]) -> DataFrame:
    totals = F.broadcast(c.groupBy(*by).agg(F.sum("n").alias("all_n"), F.count("*").alias("all_cells")))
    return c.join(totals, by) if by else c.crossJoin(totals)


def dense(c: DataFrame, rule: Rule | None = None) -> DataFrame:
    """The dense cells; thresholds are per grid where the cells carry one."""
    return (rule or MeanFraction()).pick(c, ["grid"] if "grid" in c.columns else [])


def scale_health(c: DataFrame) -> DataFrame:
    """Cells, points, the share of cells with one or two points, and whether the side is too small for the data."""
    few = F.avg(F.when(F.col("n") <= 2, 1.0).otherwise(0.0))
    return c.agg(F.count("*").alias("cells"), F.sum("n").alias("points"), few.alias("few_share"), (few > 0.5).alias("too_fine"))


def offsets(d: int, values: tuple[int, ...] = (-1, 0, 1)) -> list[tuple[int, ...]]:
    return list(product(values, repeat=d))


def _exploded(c: DataFrame, d: int, q: int, values: tuple[int, ...]) -> DataFrame:
    """Each cell once for each shift of its first q indices, as t0..t{q-1}."""
    shifts = F.array(*(F.struct(*(F.lit(v).alias(f"e{i}") for i, v in enumerate(o))) for o in offsets(q, values)))
    moved = c.withColumn("shift", F.explode(shifts))
    return moved.withColumns({f"t{i}": F.col(f"g{i}") + F.col(f"shift.e{i}") for i in range(q)}).drop("shift")


def neighbours(c: DataFrame, d: int, strategy: str = "auto", q: int | None = None, values: tuple[int, ...] = (-1, 0, 1), other: DataFrame | None = None) -> DataFrame:
    """Pairs of a cell and a surrounding cell: the cell's g0.., and every column of the other with prefix ``b_``.

    Surrounding cells differ by at most one in every index and are not the cell itself. ``values`` are the
    allowed differences and ``other`` the cells to look in, if not the same ones.
    """
    same = other is None
    b = (c if same else other).select(*(F.col(x).alias(f"b_{x}") for x in (c if same else other).columns))
    a = c.select(*keys(d), *(["grid"] if "grid" in c.columns else []))
    lo, hi = min(values), max(values)
    if strategy == "auto":
        strategy = "offset_join" if len(values) ** d <= OFFSETS else "prefix_join"
    if strategy == "pairwise":
        near = F.lit(True)
        for i in range(d):
            near = near & (F.col(f"b_g{i}") - F.col(f"g{i}")).between(lo, hi)
        if b.limit(PAIRWISE_CELLS + 1).count() > PAIRWISE_CELLS:
            return neighbours(c, d, "prefix_join", q, values, other)
        pairs = a.join(F.broadcast(b), near)
    else:
        q = d if strategy == "offset_join" else (q or max(1, min(d, 3)))
        exploded = _exploded(a, d, q, values)
        on = [F.col(f"t{i}") == F.col(f"b_g{i}") for i in range(q)]
        pairs = exploded.join(b, on).drop(*(f"t{i}" for i in range(q)))
        for i in range(q, d):
            pairs = pairs.where((F.col(f"b_g{i}") - F.col(f"g{i}")).between(lo, hi))
    if same:
        itself = F.lit(True)
        for i in range(d):
            itself = itself & (F.col(f"g{i}") == F.col(f"b_g{i}"))
        pairs = pairs.where(~itself)
    return pairs


def separable_sums(c: DataFrame, d: int) -> DataFrame:
    """n and s0.. summed over each cell and its surroundings, one dimension after another (d passes instead of 3^d shifts)."""
    values = ["n", *(f"s{i}" for i in range(d))]
    now = c.select(*keys(d), *values)
    for i in range(d):
        shifted = now.withColumn("e", F.explode(F.array(F.lit(-1), F.lit(0), F.lit(1)))).withColumn(f"g{i}", F.col(f"g{i}") + F.col("e"))
        now = shifted.groupBy(*keys(d)).agg(*(F.sum(v).alias(v) for v in values))
    return now


def fits(d: int, base: int) -> bool:
    """Whether a cell of so many dimensions packs into 63 bits."""
    return 2 * base**d < 1 << 63


def packed(d: int, base: int, grid: Column | None = None) -> Column:
    """One BIGINT for a cell of indices in (-4, base - 4); exact, for base^d * 2 below 2^63."""
    if not fits(d, base):
        raise ValueError("cell index does not fit 63 bits")
    out = grid.cast("long") if grid is not None else F.lit(0).cast("long")
    for k in keys(d):
        out = out * base + (F.col(k) + 4)
    return out
