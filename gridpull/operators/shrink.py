"""The density pull: dense cells move as rigid bodies to the centroid of what surrounds them."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.operators import grid
from gridpull.operators.grid import MeanFraction, Rule, keys
from gridpull.operators.points import PointSet
from gridpull.sources.workspace import materialise

#: Most moving cells whose movements are broadcast onto the points; beyond it they are joined by shuffle.
BROADCAST_CELLS = 200_000


@dataclass(frozen=True)
class Options:
    """How a pull runs. ``t_mv`` is a share of the side (None: half the cell's diagonal)."""

    dense: Rule = field(default_factory=MeanFraction)
    t_mv: float | None = None
    t_amv: float = 0.05
    patience: int = 2
    t_it: int = 20
    grids: int = 2
    offset: float = 0.5
    divisor: str = "all"
    neighbour: str = "auto"
    write_every: int = 3


@dataclass(frozen=True)
class Result:
    """The moved points and one row of figures an iteration."""

    points: PointSet
    trace: list[dict]


def surround(dense: DataFrame, d: int, strategy: str = "auto") -> DataFrame:
    """For each dense cell: mass and coordinate sums of its surrounding dense cells (cells without any are absent)."""
    pairs = grid.neighbours(dense, d, strategy)
    return pairs.groupBy(*keys(d)).agg(F.sum("b_n").alias("mass"), *(F.sum(f"b_s{i}").alias(f"t{i}") for i in range(d)))


def movement(dense: DataFrame, around: DataFrame, p: PointSet, side: float, t_mv: float | None = None) -> DataFrame:
    """The dense cells with mass and m0..: to the surrounding centroid if what surrounds weighs more and is far enough, else 0."""
    d = p.d
    limit = d * side * side / 4 if t_mv is None else (t_mv * side) ** 2
    joined = dense.join(around, keys(d), "left")
    way = {}
    for i in range(d):
        m = F.col(f"t{i}") / F.col("mass") - F.col(f"s{i}") / F.col("n")
        way[f"m{i}"] = F.round(m).cast("long") if p.units else m
    joined = joined.withColumns(way)
    square = sum((F.col(f"m{i}") * F.col(f"m{i}") for i in range(d)), F.lit(0))
    goes = (F.coalesce("mass", F.lit(0)) > F.col("n")) & (square >= limit)
    zero = F.lit(0).cast("long" if p.units else "double")
    return joined.withColumns({f"m{i}": F.when(goes, F.col(f"m{i}")).otherwise(zero) for i in range(d)}).select(*keys(d), "n", *(f"s{i}" for i in range(d)), F.coalesce("mass", F.lit(0)).alias("mass"), *(f"m{i}" for i in range(d)))


def apply(p: PointSet, moves: DataFrame, side: float, g: int, offset: float = 0.5, small: bool = False) -> PointSet:
    """Move every point with its cell; points of other cells stay. The points are not shuffled while the moves are few:
    ``small`` says that they were counted, else Spark's own threshold decides."""
    moving = moves.where(sum((F.abs(f"m{i}") for i in range(p.d)), F.lit(0)) > 0).select(*keys(p.d), *(f"m{i}" for i in range(p.d)))
    at = p.on(p.df.select("*", *grid.index(p, side, g, offset)))
    joined = at.df.join(F.broadcast(moving) if small else moving, keys(p.d), "left")
    zero = F.lit(0).cast("long" if p.units else "double")
    moved = {x: F.col(x) + F.coalesce(f"m{i}", zero) for i, x in enumerate(p.xs)}
    if not p.units:
        moved = {x: F.round(v, 9) for x, v in moved.items()}
    return p.on(joined.withColumns(moved).select(*p.df.columns))


def moves_of(p: PointSet, side: float, g: int, options: Options) -> DataFrame:
    """Movements of one iteration on grid ``g``."""
    dense = grid.dense(grid.cells(p, side, g, options.offset), options.dense)
    return movement(dense, surround(dense, p.d, options.neighbour), p, side, options.t_mv)


def step(p: PointSet, side: float, g: int = 0, options: Options | None = None) -> PointSet:
    """One iteration as one lazy plan."""
    options = options or Options()
    return apply(p, moves_of(p, side, g, options), side, g, options.offset)


def mean_move(moves: DataFrame, d: int) -> DataFrame:
    """Figures of an iteration from its cells: dense cells, their points, moving cells, total movement."""
    length = F.sqrt(sum((F.pow(F.col(f"m{i}").cast("double"), 2) for i in range(d)), F.lit(0.0)))
    return moves.agg(F.count("*").alias("dense_cells"), F.coalesce(F.sum("n"), F.lit(0)).alias("dense_points"), F.count_if(length > 0).alias("moving_cells"), F.coalesce(F.sum(F.col("n") * length), F.lit(0.0)).alias("total_move"))


def run(p: PointSet, side: float, options: Options | None = None) -> Result:
    """Iterate until the mean movement stays below ``t_amv`` sides ``patience`` times in a row, or ``t_it`` iterations.

    The movements of an iteration are a small table; points are written anew every ``write_every``
    iterations and in between are the last written ones with the movement tables applied in turn.
    """
    options = options or Options()
    p = p.with_originals()
    total = p.df.agg(F.sum("w")).first()[0] or 0
    trace, calm = [], 0
    for i in range(options.t_it):
        g = i % options.grids
        moves = materialise(moves_of(p, side, g, options), "moves")
        row = mean_move(moves, p.d).first().asDict()
        divisor = total if options.divisor == "all" else row["dense_points"]
        mean = row["total_move"] / divisor / side if divisor else 0.0
        trace.append({"iteration": i, "grid": g, **row, "discarded_points": total - row["dense_points"], "mean_move": mean})
        if row["moving_cells"]:
            p = apply(p, moves, side, g, options.offset, row["moving_cells"] <= BROADCAST_CELLS)
            if (i + 1) % options.write_every == 0:
                p = p.on(materialise(p.df, "points"))
        calm = calm + 1 if mean < options.t_amv else 0
        if calm >= options.patience:
            break
    return Result(p, trace)


def preprocess(p: PointSet, side: float, options: Options | None = None) -> PointSet:
    """The pulled points in the shape of the given ones, for any other algorithm."""
    out = run(p, side, options).points
    return out.on(out.df.drop(*out.os)) if "o0" not in p.df.columns else out


def gravity_step(p: PointSet, radius: float, pull: float, softening: float) -> PointSet:
    """Each point is drawn by the points within ``radius`` with inverse-square force; neighbours come from a grid of that side."""
    place = grid.index(p, radius)
    a = p.df.select("*", *place)
    b = grid._exploded(a.select("pid", "w", *p.xs, *keys(p.d)), p.d, p.d, (-1, 0, 1)).select(F.col("pid").alias("b_pid"), F.col("w").alias("b_w"), *(F.col(x).alias(f"b_{x}") for x in p.xs), *(F.col(f"t{i}").alias(f"g{i}") for i in range(p.d)))
    square = sum(((F.col(f"b_{x}") - F.col(x)) * (F.col(f"b_{x}") - F.col(x)) for x in p.xs), F.lit(0.0))
    force = F.col("b_w") * pull / (F.col("r2") + softening)
    pairs = a.select("pid", *p.xs, *keys(p.d)).join(b, keys(p.d)).where("pid <> b_pid").withColumn("r2", square).where(F.col("r2") <= radius * radius)
    drawn = pairs.groupBy("pid").agg(*(F.sum(force * (F.col(f"b_{x}") - F.col(x))).alias(f"f{i}") for i, x in enumerate(p.xs)))
    moved = p.df.join(drawn, "pid", "left").withColumns({x: F.col(x) + F.coalesce(f"f{i}", F.lit(0.0)) for i, x in enumerate(p.xs)})
    return PointSet(moved.select(*p.df.columns), p.d, None)


def pointwise_step(p: PointSet, side: float, g: int = 0, offset: float = 0.5) -> PointSet:
    """The variant that condenses piece by piece: every point moves to the centroid of its own and the surrounding cells."""
    c = grid.cells(p, side, g, offset)
    around = grid.separable_sums(c, p.d)
    at = grid.assign(p, side, g, offset)
    joined = at.join(around, keys(p.d))
    centre = {x: F.col(f"s{i}") / F.col("n") for i, x in enumerate(p.xs)}
    if p.units:
        centre = {x: F.round(v).cast("long") for x, v in centre.items()}
    return p.on(joined.withColumns(centre).select(*p.df.columns))

