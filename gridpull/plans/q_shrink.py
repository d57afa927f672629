"""Queries: the pull over several iterations, its ablations, detection, point labels."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from gridpull.operators import detect, grid, measures, shrink
from gridpull.plans import sqltext as S
from gridpull.plans.registry import query
from gridpull.sources import fixtures as X
from gridpull.sources.tables import table
from gridpull.sources.workspace import materialise

SIDE = 100_000
DOCS_SIDE = 62_500


def iterated(p, side, iterations, grids=2, rule=None):
    """So many iterations, originals kept; each one's movements are a written table, as in ``shrink.run``."""
    options = shrink.Options(dense=rule or grid.MeanFraction(), grids=grids)
    p = p.with_originals()
    for k in range(iterations):
        moves = materialise(shrink.moves_of(p, side, k % grids, options), "moves")
        p = shrink.apply(p, moves, side, k % grids)
    return p


def _points(fixture, d, side, k, grids=2, rule="mean"):
    cols = ", ".join(["pid", *(f"x{i}" for i in range(d)), *(f"o{i}" for i in range(d))])
    return f"WITH {S.shrunk(fixture.sql(), d, side, k, grids, rule)} SELECT {cols} FROM p{k}"


def _iter(name, fixture, side, k, grids=2, rule=None, text="mean"):
    d = fixture.d
    query(name, _points(fixture, d, side, k, grids, text))(lambda spark, sf: iterated(fixture.load(spark, sf), side, k, grids, rule).df.select("pid", *(f"x{i}" for i in range(d)), *(f"o{i}" for i in range(d))))


_iter("shrink_iter1", X.CUP, SIDE, 1)
_iter("shrink_iter2_interleaved", X.CUP, SIDE, 2)
_iter("shrink_iter3", X.DOCS2, DOCS_SIDE, 3)
_iter("shrink_single_grid", X.CUP, SIDE, 2, grids=1)
_iter("shrink_all_cells", X.CUP, SIDE, 2, rule=grid.All(), text="true")
_iter("shrink_iter2_docs13", X.DOCS13, 500_000, 2)
_iter("shrink_vertex_two_grids", X.VERTEX, 250_000, 2, rule=grid.Absolute(4), text="n >= 4")


def _trace_sql(fixture, d, side, k):
    rows = []
    for i in range(k):
        length = " + ".join(f"CAST(m{j} AS DOUBLE) * m{j}" for j in range(d))
        moves = " OR ".join(f"m{j} <> 0" for j in range(d))
        rows.append(
            f"SELECT {i} AS iteration, {i % 2} AS grid, count(*) AS dense_cells, CAST(sum(n) AS BIGINT) AS dense_points, count(*) FILTER (WHERE {moves}) AS moving_cells, "
            f"CAST(round(sum(n * sqrt({length})) / (SELECT sum(w) FROM f)) AS BIGINT) AS mean_move FROM m{i}"
        )
    return f"WITH {S.shrunk(fixture.sql(), d, side, k)} {' UNION ALL '.join(rows)}"


@query("shrink_trace", _trace_sql(X.CUP, 2, SIDE, 4))
def shrink_trace(spark, sf):
    side = SIDE
    trace = shrink.run(X.CUP.load(spark, sf), side, shrink.Options(t_it=4, t_amv=0.0)).trace
    rows = [(t["iteration"], t["grid"], t["dense_cells"], t["dense_points"], t["moving_cells"], int(t["mean_move"] * side + 0.5)) for t in trace]
    return spark.createDataFrame(rows, "iteration int, grid int, dense_cells long, dense_points long, moving_cells long, mean_move long")


@query("shrink_stable")
def shrink_stable(spark, sf):
    result = shrink.run(X.CUP.load(spark, sf), SIDE)
    rows = [(t["iteration"], t["grid"], t["dense_cells"], t["discarded_points"], t["moving_cells"], float(t["mean_move"])) for t in result.trace]
    return spark.createDataFrame(rows, "iteration int, grid int, dense_cells long, discarded_points long, moving_cells long, mean_move double")


@query("shrink_points_stable")
def shrink_points_stable(spark, sf):
    return shrink.run(X.CUP.load(spark, sf), SIDE).points.df


@query("shrink_preprocess")
def shrink_preprocess(spark, sf):
    return shrink.preprocess(X.DOCS2.load(spark, sf), DOCS_SIDE).df


def _extent(name, fixture, k=2):
    side = 50_000
    tail = "SELECT truth, count(*) AS points, min(x0) AS lo_x0, min(x1) AS lo_x1, max(x0) AS hi_x0, max(x1) AS hi_x1 FROM p{k} GROUP BY truth"
    sql = f"WITH {S.shrunk(fixture.sql(), 2, side, k)} {tail.format(k=k)}"
    query(name, sql)(lambda spark, sf: measures.extent(iterated(fixture.load(spark, sf), side, k).df, ["x0", "x1"]).drop("radius2"))


_extent("extent_trace_ring", X.RING)
_extent("extent_trace_disc", X.DISC)


def _components(name, fixture, side, kind, pulled=0):
    d = fixture.d
    base = 1_000_000 // side + 8
    source = f"p{pulled}"
    sql = f"WITH RECURSIVE {S.shrunk(fixture.sql(), d, side, pulled)}, {S.dense_union(source, d, side, base)}, {S.edges(d, kind)}, {S.components()} SELECT grid, {', '.join(f'g{i}' for i in range(d))}, n, cell_key, component FROM u JOIN comp USING (cell_key)"
    cols = ["grid", *grid.keys(d), "n", "cell_key", "component"]
    query(name, sql)(lambda spark, sf: detect.components(iterated(fixture.load(spark, sf), side, pulled), side, kind).select(*cols))


_components("components_same", X.CUP, SIDE, "same")
_components("components_cross", X.CUP, SIDE, "cross")
_components("components_both", X.DOCS2, DOCS_SIDE, "both")
_components("components_pulled", X.CUP, SIDE, "cross", pulled=2)
_components("grid_no_shrink", X.DOCS2, DOCS_SIDE, "cross")
_components("components_d3", X.EVEN3, 200_000, "cross")


def _star_sql():
    base = 1_000_000 // SIDE + 8
    return f"WITH RECURSIVE {S.shrunk(X.CUP.sql(), 2, SIDE, 0)}, {S.dense_union('p0', 2, SIDE, base)}, {S.edges(2, 'cross')}, {S.components()} SELECT cell_key, component FROM u JOIN comp USING (cell_key)"


@query("components_star", _star_sql())
def components_star(spark, sf):
    return detect.components(X.CUP.load(spark, sf), SIDE, "cross", method="star").select("cell_key", "component")


def _labelled(fixture, side, k):
    base = 1_000_000 // side + 8
    return f"WITH RECURSIVE {S.shrunk(fixture.sql(), fixture.d, side, k)}, {S.dense_union(f'p{k}', fixture.d, side, base)}, {S.edges(fixture.d, 'cross')}, {S.components()}, lb AS ({S.labels(f'p{k}', fixture.d, side)}) "


def labelled(spark, sf, fixture, side, k):
    p = iterated(fixture.load(spark, sf), side, k)
    return p, detect.label_points(p, detect.components(p, side, "cross"), side)


@query("point_labels", _labelled(X.CUP, SIDE, 2) + "SELECT pid, cluster, cluster IS NULL AS is_outlier FROM lb")
def point_labels(spark, sf):
    return labelled(spark, sf, X.CUP, SIDE, 2)[1].select("pid", "cluster", "is_outlier")


@query("outliers_anti", _labelled(X.DOCS2, DOCS_SIDE, 1) + "SELECT pid FROM lb WHERE cluster IS NULL")
def outliers_anti(spark, sf):
    return labelled(spark, sf, X.DOCS2, DOCS_SIDE, 1)[1].where("is_outlier").select("pid")


_PR = ", c1 AS (SELECT cluster, truth, count(*) AS n FROM lb JOIN f USING (pid) GROUP BY 1, 2), ct AS (SELECT *, CAST(sum(n) OVER (PARTITION BY cluster) AS BIGINT) AS cluster_n, CAST(sum(n) OVER (PARTITION BY truth) AS BIGINT) AS truth_n FROM c1), pr AS (SELECT *, n / CAST(cluster_n AS DOUBLE) AS p, n / CAST(truth_n AS DOUBLE) AS r, 2 * n / CAST(cluster_n + truth_n AS DOUBLE) AS f FROM ct WHERE cluster IS NOT NULL) "


def contingency(spark, sf):
    return measures.contingency(labelled(spark, sf, X.DOCS2, DOCS_SIDE, 1)[1])


@query("precision_recall", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + "SELECT cluster, truth, n, cluster_n, truth_n, round(p, 6) AS precision, round(r, 6) AS recall, round(f, 6) AS f FROM pr")
def precision_recall(spark, sf):
    return measures.precision_recall(contingency(spark, sf)).select("cluster", "truth", "n", "cluster_n", "truth_n", *(F.round(c, 6).alias(c) for c in ("precision", "recall", "f")))


@query("matching_many_to_one", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + "SELECT truth, cluster, n FROM (SELECT *, row_number() OVER (PARTITION BY truth ORDER BY f DESC, cluster) AS k FROM pr) WHERE k = 1")
def matching_many_to_one(spark, sf):
    return measures.match(measures.precision_recall(contingency(spark, sf)), "per_class_best").select("truth", "cluster", "n")


#: One pair after the other: a pair counts if neither its class nor its cluster has been taken.
_GREEDY = ", o AS (SELECT *, row_number() OVER (ORDER BY f DESC, truth, cluster) AS k FROM pr), gr(k, ts, cs, hit) AS (SELECT CAST(0 AS BIGINT), CAST([] AS VARCHAR[]), CAST([] AS BIGINT[]), false UNION ALL SELECT z.k, CASE WHEN ok THEN list_append(ts, truth) ELSE ts END, CASE WHEN ok THEN list_append(cs, cluster) ELSE cs END, ok FROM (SELECT o.k, o.truth, o.cluster, gr.ts, gr.cs, NOT list_contains(gr.ts, o.truth) AND NOT list_contains(gr.cs, o.cluster) AS ok FROM gr JOIN o ON o.k = gr.k + 1) z) "


@query("matching_greedy", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + _GREEDY + "SELECT truth, cluster, n FROM gr JOIN o USING (k) WHERE hit")
def matching_greedy(spark, sf):
    return measures.match(measures.precision_recall(contingency(spark, sf)), "greedy").select("truth", "cluster", "n")


@query("matching_threshold", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + "SELECT truth, cluster, n FROM (SELECT *, row_number() OVER (PARTITION BY truth ORDER BY f DESC, cluster) AS k FROM pr WHERE p >= 0.5 AND r >= 0.2) WHERE k = 1")
def matching_threshold(spark, sf):
    return measures.match(measures.precision_recall(contingency(spark, sf)), "threshold", 0.5, 0.2).select("truth", "cluster", "n")


@query("accuracy_pivot", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + "SELECT cluster, CAST(coalesce(sum(n) FILTER (WHERE truth = 'de'), 0) AS BIGINT) AS de, CAST(coalesce(sum(n) FILTER (WHERE truth = 'en'), 0) AS BIGINT) AS en, CAST(coalesce(sum(n) FILTER (WHERE truth = 'es'), 0) AS BIGINT) AS es, CAST(coalesce(sum(n) FILTER (WHERE truth = 'fr'), 0) AS BIGINT) AS fr FROM pr GROUP BY cluster")
def accuracy_pivot(spark, sf):
    return contingency(spark, sf).groupBy("cluster").pivot("truth", ["de", "en", "es", "fr"]).sum("n").na.fill(0)


@query("accuracy_table", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + ", b AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY truth ORDER BY f DESC, cluster) AS k FROM pr) WHERE k = 1), cs AS (SELECT truth, count(*) AS class_size FROM f GROUP BY truth) SELECT truth, class_size, cluster, cluster_n AS cluster_size, n AS overlap, round(100 * p, 2) AS precision_pct, round(100 * r, 2) AS recall_pct FROM cs LEFT JOIN b USING (truth)")
def accuracy_table(spark, sf):
    labels = labelled(spark, sf, X.DOCS2, DOCS_SIDE, 1)[1]
    return measures.table(measures.match(measures.precision_recall(measures.contingency(labels)), "per_class_best"), labels)


@query("cluster_sizes", _labelled(X.CUP, SIDE, 2) + "SELECT row_number() OVER (ORDER BY size DESC, cluster) AS rank, size FROM (SELECT cluster, count(*) AS size FROM lb WHERE cluster IS NOT NULL GROUP BY cluster)")
def cluster_sizes(spark, sf):
    return measures.sizes(labelled(spark, sf, X.CUP, SIDE, 2)[1]).withColumn("rank", F.col("rank").cast("long"))


_AGREE = """, t AS (SELECT * FROM ct WHERE cluster IS NOT NULL),
q AS (SELECT sum(n * (n - 1) / 2e0) AS ij, CAST(sum(n) AS DOUBLE) AS inside, sum(n * ln(n)) AS hij FROM t),
qa AS (SELECT sum(cluster_n * (cluster_n - 1) / 2e0) AS a, sum(cluster_n * ln(cluster_n)) AS ha FROM (SELECT DISTINCT cluster, cluster_n FROM t)),
qb AS (SELECT sum(tn * (tn - 1) / 2e0) AS b, CAST(sum(tn) AS DOUBLE) AS all_n FROM (SELECT truth, count(*) AS tn FROM f WHERE truth IS NOT NULL GROUP BY truth)),
qh AS (SELECT sum(tn * ln(tn)) AS hb FROM (SELECT sum(n) AS tn FROM t GROUP BY truth)),
qp AS (SELECT CAST(sum(m) AS DOUBLE) AS pure FROM (SELECT max(n) AS m FROM t GROUP BY cluster)),
v AS (SELECT *, a * b / (all_n * (all_n - 1) / 2) AS expected, ln(inside) - ha / inside AS h1, ln(inside) - hb / inside AS h2, ln(inside) - hij / inside AS h12 FROM q, qa, qb, qh, qp)
SELECT round(pure / inside, 6) AS purity, round((ij - expected) / ((a + b) / 2 - expected), 6) AS adjusted_rand, round(2 * (h1 + h2 - h12) / (h1 + h2), 6) AS normalised_mutual_information, round(1 - inside / all_n, 6) AS noise_share FROM v"""


@query("agreement_measures", _labelled(X.DOCS2, DOCS_SIDE, 1) + _PR + _AGREE)
def agreement_measures(spark, sf):
    found = measures.agreement(labelled(spark, sf, X.DOCS2, DOCS_SIDE, 1)[1])
    return found.select(*(F.round(c, 6).alias(c) for c in found.columns))


#: Precision and recall in hundredths of a percent, halves up, as the published tables have them: a table for each source, a class for each language.
_RATIOS = """WITH d AS (SELECT lang, source FROM documents WHERE lang IS NOT NULL AND source IS NOT NULL),
a AS (SELECT lang, dense_rank() OVER (ORDER BY lang) AS class_no, count(*) AS class_size FROM d GROUP BY lang),
b AS (SELECT source, dense_rank() OVER (ORDER BY source) AS table_no, count(*) AS cluster_size FROM d GROUP BY source),
o AS (SELECT lang, source, count(*) AS overlap FROM d GROUP BY lang, source)
SELECT CAST(table_no AS INTEGER) AS table_no, CAST(class_no AS INTEGER) AS class_no, CAST((20000 * overlap + cluster_size) // (2 * cluster_size) AS BIGINT) / 100e0 AS precision_pct,
  CAST((20000 * overlap + class_size) // (2 * class_size) AS BIGINT) / 100e0 AS recall_pct FROM o JOIN a USING (lang) JOIN b USING (source)"""


@query("published_tables_recomputed", _RATIOS)
def published_tables_recomputed(spark, sf):
    """The ratios of the published tables, from class sizes, cluster sizes and overlaps in the documents."""
    d = table(spark, sf, "documents").where("lang IS NOT NULL AND source IS NOT NULL").groupBy("lang", "source").agg(F.count("*").alias("overlap"))
    d = materialise(d, "overlaps")
    number = lambda c: F.dense_rank().over(Window.orderBy(c))  # noqa: E731  a row for each language or source
    a = d.groupBy("lang").agg(F.sum("overlap").alias("class_size")).withColumn("class_no", number("lang"))
    b = d.groupBy("source").agg(F.sum("overlap").alias("cluster_size")).withColumn("table_no", number("source"))
    percent = lambda whole: (F.expr(f"(20000 * overlap + {whole}) div (2 * {whole})") / 100.0)
    return d.join(a, "lang").join(b, "source").select("table_no", "class_no", percent("cluster_size").alias("precision_pct"), percent("class_size").alias("recall_pct"))
