"""SQL functions and table functions: cells, offsets, scales, spans, the longest edge of a spanning tree."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from gridpull.operators.compact import longest_tree_edge
from gridpull.operators.scales import geometric, spans_of
from gridpull.sources.ship import ship


@F.udtf(returnType="o array<int>")
class NeighbourOffsets:
    """neighbour_offsets(d): the shifts of an index to its surrounding cells."""

    def eval(self, d: int):
        for o in product((-1, 0, 1), repeat=d):
            if any(o):
                yield (list(o),)


@F.udtf(returnType="scale_id int, side double")
class GridScales:
    """grid_scales(smallest, factor, largest)."""

    def eval(self, smallest: float, factor: float, largest: float):
        for i, s in enumerate(geometric(float(smallest), float(factor), float(largest))):
            yield i, s


@F.udtf(returnType="seq int, lo_bin int, hi_bin int, mass long, complete boolean")
class DensitySpans:
    """density_spans(counts, beta): spans of one histogram given as an array."""

    def eval(self, counts: list, beta: float):
        for i, (lo, hi, mass, ok) in enumerate(spans_of([int(c) for c in counts], float(beta))):
            yield i, lo, hi, int(mass), bool(ok)


@F.pandas_udf(DoubleType())
def tree_edge(x: pd.Series, y: pd.Series) -> float:
    """Aggregate: longest edge of the spanning tree of points in the plane; null for a single point."""
    e = longest_tree_edge(np.column_stack([x.to_numpy(float), y.to_numpy(float)]))
    return float("nan") if np.isnan(e) else e


def register(spark: SparkSession) -> None:
    """Make the functions available in SQL: cell_of(x, side, grid), neighbour_offsets, grid_scales, density_spans, tree_edge."""
    ship(spark)
    spark.udtf.register("neighbour_offsets", NeighbourOffsets)
    spark.udtf.register("grid_scales", GridScales)
    spark.udtf.register("density_spans", DensitySpans)
    spark.udf.register("tree_edge", tree_edge)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_of(x DOUBLE, side DOUBLE, grid INT) RETURNS BIGINT RETURN CAST(floor((x + CASE WHEN grid = 1 THEN side / 2 ELSE 0 END) / side) AS BIGINT)")
