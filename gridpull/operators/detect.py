"""Clusters: components of dense cells, and what points get."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators import graph, grid
from gridpull.operators.grid import Rule, keys
from gridpull.operators.points import PointSet
from gridpull.sources.workspace import materialise

#: Most labelled cells that are broadcast onto the points (counted); beyond it they are joined by shuffle.
BROADCAST_CELLS = 500_000


def key_base(p: PointSet, side: float) -> int:
    """Base of the packed cell number: cells a dimension and room for moved points."""
    return int(p.one / side) + 8


def dense_union(p: PointSet, side: float, rule: Rule | None = None, offset: float = 0.5, grids: int = 2) -> DataFrame:
    """Dense cells of both grids with a packed number: grid, g0.., n, s0.., cell_key."""
    c = grid.both_cells(p, side, offset)
    c = grid.dense(c if grids == 2 else c.where("grid = 0"), rule)
    if grid.fits(p.d, key_base(p, side)):
        return c.withColumn("cell_key", grid.packed(p.d, key_base(p, side), F.col("grid")))
    listed = materialise(c.orderBy("grid", *keys(p.d)), "dense_cells")  # too many dimensions for one number: cells are numbered in order
    return materialise(listed.withColumn("cell_key", F.monotonically_increasing_id()), "dense_keys")


def edges(dense: DataFrame, d: int, kind: str = "cross", strategy: str = "auto") -> DataFrame:
    """src, dst of adjacent dense cells. ``cross``: cells of the two grids that overlap (base cell i meets shifted cells i and i+1);
    ``same``: surrounding cells of one grid; ``both``."""
    out = None
    if kind in ("cross", "both"):
        a, b = dense.where("grid = 0").drop("grid"), dense.where("grid = 1").drop("grid")
        pairs = grid.neighbours(a.select("*"), d, strategy, values=(0, 1), other=b)
        own = a.select(*keys(d), F.col("cell_key").alias("src"))
        out = pairs.join(own, keys(d)).select("src", F.col("b_cell_key").alias("dst"))
    if kind in ("same", "both"):
        for g in (0, 1):
            one = dense.where(F.col("grid") == g).drop("grid")
            pairs = grid.neighbours(one, d, strategy)
            own = one.select(*keys(d), F.col("cell_key").alias("src"))
            same = pairs.join(own, keys(d)).select("src", F.col("b_cell_key").alias("dst")).where("src < dst")
            out = same if out is None else out.union(same)
    return out


def components(p: PointSet, side: float, kind: str = "cross", rule: Rule | None = None, offset: float = 0.5, grids: int = 2, method: str = "auto") -> DataFrame:
    """The dense cells with the smallest cell number of their component."""
    dense = materialise(dense_union(p, side, rule, offset, grids), "dense")
    comp = graph.joined(edges(dense, p.d, kind), method)
    joined = dense.join(comp, dense["cell_key"] == comp["node"], "left")
    return joined.select(*dense.columns, F.coalesce("component", "cell_key").alias("component"))


def label_points(p: PointSet, comps: DataFrame, side: float, offset: float = 0.5) -> DataFrame:
    """Every point with the component of its dense cell in either grid (they agree where both are dense); null for outliers."""
    out, small = p.df, comps.count() <= BROADCAST_CELLS
    for g in (0, 1):
        own = comps.where(F.col("grid") == g).select(*keys(p.d), F.col("component").alias(f"component{g}"))
        at = p.on(out).df.select("*", *grid.index(p, side, g, offset))
        out = at.join(F.broadcast(own) if small else own, keys(p.d), "left").drop(*keys(p.d))
    return out.withColumn("cluster", F.coalesce("component0", "component1")).drop("component0", "component1").withColumn("is_outlier", F.col("cluster").isNull())
