"""Queries: normalisation, features, histograms, spans, votes, granularity, cells, density rules, surroundings."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import Window
from pyspark.sql import functions as F

from gridpull.operators import grid, scales, shrink
from gridpull.operators.points import MICRO, normalise, points
from gridpull.plans import sqltext as S
from gridpull.plans.registry import query
from gridpull.sources import fixtures as X
from gridpull.sources.tables import table


def micro(column: str) -> Column:
    return F.floor(F.col(column) * MICRO).cast("long")


def _norm_sql(source: str, pid: str, cols: list[str], lo: str, hi: str) -> str:
    limits = ", ".join(f"CAST({lo.format(c=c)} AS DOUBLE) AS lo{i}, CAST({hi.format(c=c)} AS DOUBLE) AS hi{i}" for i, c in enumerate(cols))
    xs = ", ".join(f"CAST(floor(least(greatest(CASE WHEN hi{i} > lo{i} THEN (CAST({c} AS DOUBLE) - lo{i}) / (hi{i} - lo{i}) ELSE 0 END, 0), 0.999999999e0) * {MICRO}) AS BIGINT) AS x{i}" for i, c in enumerate(cols))
    return f"WITH l AS (SELECT {limits} FROM {source}) SELECT {pid} AS pid, {xs} FROM {source}, l"


@query("norm_minmax_lineitem", _norm_sql("lineitem", X.EVEN.pid, ["l_quantity", "l_extendedprice"], "min({c})", "max({c})"))
def norm_minmax_lineitem(spark, sf):
    p = points(table(spark, sf, "lineitem").selectExpr(f"{X.EVEN.pid} AS pid", "l_quantity", "l_extendedprice"), ["l_quantity", "l_extendedprice"])
    return normalise(p).df.select("pid", micro("x0").alias("x0"), micro("x1").alias("x1"))


@query("norm_clip_events", _norm_sql("events", "event_id", ["value"], "quantile_cont({c}, 0.01)", "quantile_cont({c}, 0.99)"))
def norm_clip_events(spark, sf):
    p = points(table(spark, sf, "events"), ["value"], "event_id")
    return normalise(p, "clip").df.select("pid", micro("x0").alias("x0"))


@query("norm_zscore_orders", "WITH l AS (SELECT avg(o_totalprice) AS m, stddev_pop(o_totalprice) AS s FROM orders) SELECT o_orderkey AS pid, CAST(round(least(greatest((o_totalprice - (m - 3 * s)) / (6 * s), 0), 0.999999999e0) * 1000) AS BIGINT) AS x0 FROM orders, l")
def norm_zscore_orders(spark, sf):
    p = points(table(spark, sf, "orders"), ["o_totalprice"], "o_orderkey")
    return normalise(p, "zscore").df.select("pid", F.round(F.col("x0") * 1000).cast("long").alias("x0"))


@query("text_features_documents", f"SELECT pid, {', '.join(f'x{i}' for i in range(16))}, truth FROM ({X.DOCS16.sql()})")
def text_features_documents(spark, sf):
    return X.DOCS16.load(spark, sf).df.drop("w")


@query("text_features_labelled", f"SELECT pid, {', '.join(f'x{i}' for i in range(7))}, truth FROM ({X.DOCS7.sql()})")
def text_features_labelled(spark, sf):
    return X.DOCS7.load(spark, sf).df.drop("w")


_GRAVITY = f"""
WITH f AS ({X.VERTEX.sql()}), p AS (SELECT pid, w, x0 / 1000000e0 AS x0, x1 / 1000000e0 AS x1, x2 / 1000000e0 AS x2 FROM f),
j AS (SELECT a.pid, b.w * 0.0001e0 / (pow(b.x0 - a.x0, 2) + pow(b.x1 - a.x1, 2) + pow(b.x2 - a.x2, 2) + 0.001e0) AS k, b.x0 - a.x0 AS d0, b.x1 - a.x1 AS d1, b.x2 - a.x2 AS d2
      FROM p a JOIN p b ON a.pid <> b.pid AND pow(b.x0 - a.x0, 2) + pow(b.x1 - a.x1, 2) + pow(b.x2 - a.x2, 2) <= 0.0625e0),
s AS (SELECT pid, sum(k * d0) AS f0, sum(k * d1) AS f1, sum(k * d2) AS f2 FROM j GROUP BY pid)
SELECT p.pid, CAST(round((x0 + coalesce(f0, 0)) * 1000000) AS BIGINT) AS x0, CAST(round((x1 + coalesce(f1, 0)) * 1000000) AS BIGINT) AS x1,
       CAST(round((x2 + coalesce(f2, 0)) * 1000000) AS BIGINT) AS x2 FROM p LEFT JOIN s USING (pid)
"""


def doubles(p):
    """The same points as doubles in [0,1)."""
    return type(p)(p.df.withColumns({x: F.col(x) / MICRO for x in p.xs}), p.d, None)


@query("gravity_step_small", _GRAVITY)
def gravity_step_small(spark, sf):
    moved = shrink.gravity_step(doubles(X.VERTEX.load(spark, sf)), 0.25, 1e-4, 1e-3)
    return moved.df.select("pid", *(F.round(F.col(x) * MICRO).cast("long").alias(x) for x in moved.xs))


@query("granularity_exact", f"WITH f AS ({X.CUP.sql()}) SELECT round(sqrt(min(pow(CAST(a.x0 - b.x0 AS DOUBLE), 2) + pow(CAST(a.x1 - b.x1 AS DOUBLE), 2))), 6) AS granularity FROM f a JOIN f b ON a.pid < b.pid AND (a.x0 <> b.x0 OR a.x1 <> b.x1)")
def granularity_exact(spark, sf):
    return scales.granularity(X.CUP.load(spark, sf)).select(F.round("granularity", 6).alias("granularity"))


@query("scales_geometric", f"WITH v AS (SELECT DISTINCT x0 FROM ({X.EVEN.sql()})), g AS (SELECT min(gap) / 1000000e0 AS lo, (max(x0) - min(x0)) / 1000000e0 AS hi FROM (SELECT x0, x0 - lag(x0) OVER (ORDER BY x0) AS gap FROM v)) SELECT CAST(i AS INTEGER) AS scale_id, round(lo * pow(2, i), 9) AS side FROM g, range(0, 64) t(i) WHERE lo * pow(2, i) <= hi * (1 + 1e-12)")
def scales_geometric(spark, sf):
    """Sides from the least gap between a column's values, doubled up to their extent."""
    values = X.EVEN.load(spark, sf).df.select("x0").distinct()  # quantities, a few numbers
    gaps = values.select("x0", (F.col("x0") - F.lag("x0").over(Window.orderBy("x0"))).alias("gap"))
    found = gaps.agg((F.min("gap") / MICRO).alias("lo"), ((F.max("x0") - F.min("x0")) / MICRO).alias("hi")).first()
    sides = scales.geometric(found["lo"], 2.0, found["hi"]) if found["lo"] else []
    return spark.createDataFrame([(i, round(s, 9)) for i, s in enumerate(sides)], "scale_id int, side double")


def _hist_sql(fixture, bins: int) -> str:
    parts = " UNION ALL ".join(f"SELECT {i} AS dim, CAST(greatest(0, least(floor(x{i} * {bins} / 1000000e0), {bins - 1})) AS INTEGER) AS bin, w FROM f" for i in range(fixture.d))
    return f"WITH f AS ({fixture.sql()}) SELECT CAST(dim AS INTEGER) AS dim, bin, CAST(sum(w) AS BIGINT) AS cnt FROM ({parts}) GROUP BY dim, bin"


for _name, _fixture in (("lineitem", X.EVEN), ("documents", X.DOCS2), ("events", X.VALUES), ("documents13", X.DOCS13)):
    query(f"hist_{_name}", _hist_sql(_fixture, 50))(lambda spark, sf, f=_fixture: scales.histograms(f.load(spark, sf), 50))
query("hist_batches", _hist_sql(X.DOCS2, 50))(lambda spark, sf: scales.histograms(X.DOCS2.load(spark, sf), 50, "batches"))

for _name, _fixture, _grow in (("spans_events", X.VALUES, "heavier"), ("spans_documents", X.DOCS2, "heavier"), ("spans_grow_symmetric", X.DOCS2, "symmetric"), ("spans_grow_alternate", X.DOCS2, "alternate")):
    query(_name)(lambda spark, sf, f=_fixture, g=_grow: scales.density_spans(scales.histograms(f.load(spark, sf), 50), bins=50, grow=g))


#: Spans for the vote: runs of adjacent bins of a histogram that hold a bin's even share of the points at least.
_RUNS = (
    f"WITH h AS ({_hist_sql(X.DOCS13, 50)}), k AS (SELECT dim, bin, bin - row_number() OVER (PARTITION BY dim ORDER BY bin) AS run FROM (SELECT *, sum(cnt) OVER (PARTITION BY dim) AS total FROM h) WHERE cnt * 50 >= total), "
    "s AS (SELECT dim, count(*) AS width FROM k GROUP BY dim, run) "
)


@query("scale_votes", _RUNS + "SELECT CAST(row_number() OVER (ORDER BY votes DESC, width) - 1 AS INTEGER) AS scale_id, width / 50e0 AS side, votes FROM (SELECT width, count(*) AS votes FROM s GROUP BY width ORDER BY votes DESC, width LIMIT 3)")
def scale_votes(spark, sf):
    whole, ordered = Window.partitionBy("dim"), Window.partitionBy("dim").orderBy("bin")
    full = scales.histograms(X.DOCS13.load(spark, sf), 50).withColumn("total", F.sum("cnt").over(whole)).where("cnt * 50 >= total")
    runs = full.withColumn("run", F.col("bin") - F.row_number().over(ordered)).groupBy("dim", "run").agg(F.count("*").cast("int").alias("width"))
    return scales.vote(runs.withColumn("complete", F.lit(True)), 3, 50)


@query("scales_voted_documents")
def scales_voted_documents(spark, sf):
    return scales.vote(scales.density_spans(scales.histograms(X.DOCS2.load(spark, sf), 50), bins=50), 3, 50)


def _cells(name, fixture, side, g):
    query(name, f"WITH f AS ({fixture.sql()}) {S.cells('f', fixture.d, side, g)}")(lambda spark, sf: grid.cells(fixture.load(spark, sf), side, g))


_cells("cells_base_lineitem", X.EVEN, 100_000, 0)
_cells("cells_interleaved_lineitem", X.EVEN, 100_000, 1)
_cells("cells_lineitem_d3", X.EVEN3, 100_000, 0)
_cells("cells_documents", X.DOCS2, 125_000, 0)
_cells("cells_embeddings_d4", X.Vectors(4), 250_000, 0)
_cells("cells_embeddings_d16", X.Vectors(16), 500_000, 0)


@query("cells_both_grids", f"WITH f AS ({X.DOCS2.sql()}) {S.union_cells('f', 2, 125_000)}")
def cells_both_grids(spark, sf):
    return grid.both_cells(X.DOCS2.load(spark, sf), 125_000)


@query("cells_density", f"WITH f AS ({X.DOCS2.sql()}), c AS ({S.cells('f', 2, 125_000)}) SELECT g0, g1, n, round(n / pow(0.125e0, 2), 6) AS density, round(log10(n) - 2 * log10(0.125e0), 6) AS log10_density, round(s0 / CAST(n AS DOUBLE), 6) AS c0, round(s1 / CAST(n AS DOUBLE), 6) AS c1 FROM c")
def cells_density(spark, sf):
    c = grid.with_centroids(grid.with_density(grid.cells(X.DOCS2.load(spark, sf), 125_000), 2, 0.125), 2)
    return c.select("g0", "g1", "n", *(F.round(x, 6).alias(x) for x in ("density", "log10_density", "c0", "c1")))


def _dense(name, fixture, side, rule, condition):
    sql = f"WITH f AS ({fixture.sql()}), c AS ({S.cells('f', fixture.d, side)}) " + condition
    query(name, sql)(lambda spark, sf: grid.dense(grid.cells(fixture.load(spark, sf), side), rule))


_dense("dense_absolute", X.DOCS2, 125_000, grid.Absolute(10), "SELECT * FROM c WHERE n >= 10")
_dense("dense_bound", X.EVEN, 50_000, grid.Bound(300), "SELECT * FROM c WHERE n * 300 >= (SELECT sum(n) FROM c)")
_dense("dense_topcells", X.DOCS2, 125_000, grid.TopCells(12), "SELECT * FROM c ORDER BY n DESC, g0, g1 LIMIT 12")
_dense("dense_mean_third", X.DOCS2, 125_000, grid.MeanFraction(), S.dense("c"))
_dense("dense_all", X.DOCS2, 125_000, grid.All(), "SELECT * FROM c")
_dense("dense_by_density", X.DOCS2, 125_000, grid.Density(640.0, 0.125, 2), "SELECT * FROM c WHERE log10(n) >= log10(640e0) + 2 * log10(0.125e0)")


@query("scale_health", f"WITH f AS ({X.DOCS13.sql()}), c AS ({S.cells('f', 13, 200_000)}) SELECT count(*) AS cells, CAST(sum(n) AS BIGINT) AS points, round(avg(CASE WHEN n <= 2 THEN 1e0 ELSE 0e0 END), 6) AS few_share, avg(CASE WHEN n <= 2 THEN 1e0 ELSE 0e0 END) > 0.5 AS too_fine FROM c")
def scale_health(spark, sf):
    return grid.scale_health(grid.cells(X.DOCS13.load(spark, sf), 200_000)).withColumn("few_share", F.round("few_share", 6))


def _neighbours(name, fixture, side, strategy, q=None):
    d = fixture.d
    cols = ", ".join([*(f"a.g{i}" for i in range(d)), *(f"b.g{i} AS b_g{i}" for i in range(d)), "b.n AS b_n"])
    sql = f"WITH f AS ({fixture.sql()}), c AS ({S.cells('f', d, side)}), e AS ({S.dense('c')}) SELECT {cols} FROM e a JOIN e b ON {S.near(d)} AND NOT ({S.same(d)})"
    query(name, sql)(lambda spark, sf: grid.neighbours(grid.dense(grid.cells(fixture.load(spark, sf), side)), d, strategy, q).select(*grid.keys(d), *(f"b_g{i}" for i in range(d)), "b_n"))


_neighbours("neighbours_offset", X.DOCS2, 62_500, "offset_join")
_neighbours("neighbours_prefix", X.DOCS13, 500_000, "prefix_join", 3)
_neighbours("neighbours_pairwise", X.EVEN3, 250_000, "pairwise")
_neighbours("neighbours_auto", X.EVEN3, 125_000, "auto")


@query("separable_sums", f"WITH f AS ({X.DOCS2.sql()}), c AS ({S.cells('f', 2, 125_000)}), o AS (SELECT a.i AS i, b.i AS j FROM range(-1, 2) a(i), range(-1, 2) b(i)) SELECT g0 + i AS g0, g1 + j AS g1, CAST(sum(n) AS BIGINT) AS n, CAST(sum(s0) AS BIGINT) AS s0, CAST(sum(s1) AS BIGINT) AS s1 FROM c, o GROUP BY 1, 2")
def separable_sums(spark, sf):
    return grid.separable_sums(grid.cells(X.DOCS2.load(spark, sf), 125_000), 2)


_STEP = f"WITH {S.shrunk(X.CUP.sql(), 2, 100_000, 1)} "


@query("surround_centroid", _STEP + "SELECT * FROM a0")
def surround_centroid(spark, sf):
    return shrink.surround(grid.dense(grid.cells(X.CUP.load(spark, sf), 100_000)), 2)


@query("movement_rule", _STEP + "SELECT * FROM m0")
def movement_rule(spark, sf):
    return shrink.moves_of(X.CUP.load(spark, sf), 100_000, 0, shrink.Options())


@query("movement_apply", _STEP + "SELECT pid, x0, x1, w, truth FROM p1")
def movement_apply(spark, sf):
    return shrink.step(X.CUP.load(spark, sf), 100_000).df


@query("pointwise_step", f"WITH f AS ({X.EVEN.sql()}), c AS ({S.cells('f', 2, 100_000)}), z AS (SELECT a.g0, a.g1, sum(b.n) AS n, sum(b.s0) AS s0, sum(b.s1) AS s1 FROM c a JOIN c b ON {S.near(2)} GROUP BY a.g0, a.g1), q AS (SELECT *, {S.index(2, 100_000)} FROM f) SELECT pid, CAST(round(CAST(z.s0 AS DOUBLE) / z.n) AS BIGINT) AS x0, CAST(round(CAST(z.s1 AS DOUBLE) / z.n) AS BIGINT) AS x1, w, truth FROM q JOIN z USING (g0, g1)")
def pointwise_step(spark, sf):
    return shrink.pointwise_step(X.EVEN.load(spark, sf), 100_000).df


@query("points_collapsed", f"WITH f AS ({X.EVEN.sql()}) SELECT min(pid) AS pid, x0, x1, CAST(sum(w) AS BIGINT) AS w FROM f GROUP BY x0, x1")
def points_collapsed(spark, sf):
    from gridpull.operators.points import collapsed

    return collapsed(X.EVEN.load(spark, sf)).df


@query("points_summarised", f"WITH f AS ({X.EVEN.sql()}), m AS (SELECT *, CAST(floor(x0 / 6250e0) AS BIGINT) AS a, CAST(floor(x1 / 6250e0) AS BIGINT) AS b FROM f) SELECT min(pid) AS pid, CAST(round(sum(w * x0) / CAST(sum(w) AS DOUBLE)) AS BIGINT) AS x0, CAST(round(sum(w * x1) / CAST(sum(w) AS DOUBLE)) AS BIGINT) AS x1, CAST(sum(w) AS BIGINT) AS w FROM m GROUP BY a, b")
def points_summarised(spark, sf):
    from gridpull.operators.points import summarised

    return summarised(X.EVEN.load(spark, sf), 6250).df
