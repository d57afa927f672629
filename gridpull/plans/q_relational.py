"""Queries: relational operators around the methods, each with the same rows in SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from gridpull.operators import detect, grid, scales, shrink
from gridpull.plans import sqltext as S
from gridpull.plans.q_shrink import DOCS_SIDE, SIDE, _trace_sql, iterated, shrink_trace
from gridpull.plans.registry import query
from gridpull.sources import fixtures as X
from gridpull.sources.tables import table
from gridpull.sources.workspace import materialise, new_path

_DOCS = f"f AS ({X.DOCS2.sql()}), c AS ({S.cells('f', 2, DOCS_SIDE)}), e AS ({S.dense('c')})"
_EVEN = f"f AS ({X.EVEN.sql()}), c AS ({S.cells('f', 2, SIDE)}), e AS ({S.dense('c')})"
_AT = f"q AS (SELECT *, {S.index(2, DOCS_SIDE)} FROM f)"
_STEP = f"{S.shrunk(X.CUP.sql(), 2, SIDE, 1)}"


def docs(spark, sf):
    return X.DOCS2.load(spark, sf)


def docs_cells(spark, sf):
    return grid.cells(docs(spark, sf), DOCS_SIDE)


def docs_dense(spark, sf):
    return grid.dense(docs_cells(spark, sf))


def docs_at(spark, sf):
    return grid.assign(docs(spark, sf), DOCS_SIDE)


@query("rel_semi_dense", f"WITH {_EVEN}, q AS (SELECT *, {S.index(2, SIDE)} FROM f) SELECT pid FROM q WHERE EXISTS (SELECT 1 FROM e WHERE e.g0 = q.g0 AND e.g1 = q.g1)")
def rel_semi_dense(spark, sf):
    p = X.EVEN.load(spark, sf)
    return grid.assign(p, SIDE).join(grid.dense(grid.cells(p, SIDE)), ["g0", "g1"], "left_semi").select("pid")


@query("rel_anti_sparse", f"WITH {_DOCS}, {_AT}, {S.dense_union('f', 2, DOCS_SIDE, 24)}, r AS (SELECT *, CAST(floor((x0 + {DOCS_SIDE // 2}) / {DOCS_SIDE}e0) AS BIGINT) AS h0, CAST(floor((x1 + {DOCS_SIDE // 2}) / {DOCS_SIDE}e0) AS BIGINT) AS h1 FROM q) SELECT pid FROM r WHERE NOT EXISTS (SELECT 1 FROM u WHERE grid = 0 AND u.g0 = r.g0 AND u.g1 = r.g1) AND NOT EXISTS (SELECT 1 FROM u WHERE grid = 1 AND u.g0 = r.h0 AND u.g1 = r.h1)")
def rel_anti_sparse(spark, sf):
    p = docs(spark, sf)
    u = detect.dense_union(p, DOCS_SIDE)
    left = grid.assign(p, DOCS_SIDE).join(u.where("grid = 0"), ["g0", "g1"], "left_anti").drop("g0", "g1")
    return grid.assign(p.on(left), DOCS_SIDE, 1).join(u.where("grid = 1"), ["g0", "g1"], "left_anti").select("pid")


@query("rel_left_nomove", f"WITH {_STEP} SELECT g0, g1, m0, m1, mass = 0 AS alone FROM m0")
def rel_left_nomove(spark, sf):
    return shrink.moves_of(X.CUP.load(spark, sf), SIDE, 0, shrink.Options()).select("g0", "g1", "m0", "m1", (F.col("mass") == 0).alias("alone"))


@query("rel_full_grids", f"WITH {_DOCS}, {S.dense_union('f', 2, DOCS_SIDE, 24)} SELECT coalesce(a.g0, b.g0) AS g0, coalesce(a.g1, b.g1) AS g1, a.n AS base_n, b.n AS shifted_n FROM (SELECT * FROM u WHERE grid = 0) a FULL JOIN (SELECT * FROM u WHERE grid = 1) b ON a.g0 = b.g0 AND a.g1 = b.g1")
def rel_full_grids(spark, sf):
    u = detect.dense_union(docs(spark, sf), DOCS_SIDE)
    a = u.where("grid = 0").select("g0", "g1", F.col("n").alias("base_n"))
    return a.join(u.where("grid = 1").select("g0", "g1", F.col("n").alias("shifted_n")), ["g0", "g1"], "full")


@query("rel_range_cheb", f"WITH {_DOCS} SELECT a.g0, a.g1, b.g0 AS h0, b.g1 AS h1 FROM e a JOIN e b ON greatest(abs(a.g0 - b.g0), abs(a.g1 - b.g1)) = 1")
def rel_range_cheb(spark, sf):
    e = docs_dense(spark, sf).select("g0", "g1")
    b = e.select(F.col("g0").alias("h0"), F.col("g1").alias("h1"))
    return e.join(b, F.greatest(F.abs(F.col("g0") - F.col("h0")), F.abs(F.col("g1") - F.col("h1"))) == 1)


def _moved(hint):
    def run(spark, sf):
        p = X.CUP.load(spark, sf)
        moves = shrink.moves_of(p, SIDE, 0, shrink.Options()).select("g0", "g1", "m0", "m1")
        at = grid.assign(p, SIDE)
        return at.join(moves.hint(hint), ["g0", "g1"], "left").select("pid", *((F.col(f"x{i}") + F.coalesce(f"m{i}", F.lit(0))).alias(f"x{i}") for i in (0, 1)))

    return run


for _name, _hint in (("rel_broadcast_move", "broadcast"), ("rel_merge_move", "merge"), ("rel_shuffle_hash_move", "shuffle_hash")):
    query(_name, f"WITH {_STEP} SELECT pid, x0, x1 FROM p1")(_moved(_hint))


@query("rel_cross_pairs", f"WITH {_DOCS} SELECT a.g0, a.g1, b.g0 AS h0, b.g1 AS h1, CAST(round(sqrt(pow(a.s0 / CAST(a.n AS DOUBLE) - b.s0 / CAST(b.n AS DOUBLE), 2) + pow(a.s1 / CAST(a.n AS DOUBLE) - b.s1 / CAST(b.n AS DOUBLE), 2))) AS BIGINT) AS dist FROM e a JOIN e b ON (a.g0, a.g1) < (b.g0, b.g1)")
def rel_cross_pairs(spark, sf):
    e = grid.with_centroids(docs_dense(spark, sf), 2)
    a, b = e.select("g0", "g1", "c0", "c1"), e.select(F.col("g0").alias("h0"), F.col("g1").alias("h1"), F.col("c0").alias("d0"), F.col("c1").alias("d1"))
    pairs = a.join(F.broadcast(b), F.struct("g0", "g1") < F.struct("h0", "h1"))
    return pairs.select("g0", "g1", "h0", "h1", F.round(F.sqrt(F.pow(F.col("c0") - F.col("d0"), 2) + F.pow(F.col("c1") - F.col("d1"), 2))).cast("long").alias("dist"))


@query("rel_asof_map", "WITH m AS (SELECT date_trunc('hour', ts) AS at, count(*) AS n FROM events GROUP BY 1) SELECT event_id, m.n FROM events e ASOF LEFT JOIN m ON e.ts >= m.at")
def rel_asof_map(spark, sf):
    e = table(spark, sf, "events").select("event_id", "ts")
    hours = e.groupBy(F.date_trunc("hour", "ts").alias("hour")).agg(F.count("*").alias("n"))
    # as-of without an inequality join: an event looks up its own hour, hours without a map take the last one before
    asked = e.select(F.date_trunc("hour", "ts").alias("hour")).distinct().join(hours, "hour", "left")
    filled = asked.withColumn("n", F.last("n", ignorenulls=True).over(Window.orderBy("hour").rowsBetween(Window.unboundedPreceding, 0)))
    return e.withColumn("hour", F.date_trunc("hour", "ts")).join(filled, "hour", "left").select("event_id", "n")


@query("rel_interval_span", "WITH s(seq, lo, hi) AS (VALUES (0, 0.0, 20.0), (1, 20.0, 55.0), (2, 55.0, 120.0)) SELECT event_id, seq FROM events LEFT JOIN s ON value >= lo AND value < hi")
def rel_interval_span(spark, sf):
    s = spark.createDataFrame([(0, 0.0, 20.0), (1, 20.0, 55.0), (2, 55.0, 120.0)], "seq int, lo double, hi double")
    e = table(spark, sf, "events")
    return e.join(F.broadcast(s), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi")), "left").select("event_id", "seq")


_DENSE_FLAG = f"{_DOCS}, {_AT}, d AS (SELECT q.*, e.n IS NOT NULL AS dense FROM q LEFT JOIN e USING (g0, g1))"


def flagged(spark, sf):
    return docs_at(spark, sf).join(docs_dense(spark, sf).select("g0", "g1", F.lit(True).alias("dense")), ["g0", "g1"], "left").withColumn("dense", F.coalesce("dense", F.lit(False)))


@query("rel_cube_accuracy", f"WITH {_DENSE_FLAG} SELECT truth, kind, count(*) AS n FROM (SELECT truth, CASE WHEN dense THEN 'dense' ELSE 'sparse' END AS kind FROM d) GROUP BY CUBE (truth, kind)")
def rel_cube_accuracy(spark, sf):
    return flagged(spark, sf).withColumn("kind", F.when(F.col("dense"), "dense").otherwise("sparse")).cube("truth", "kind").agg(F.count("*").alias("n"))


@query("rel_rollup_source", "SELECT source, lang, count(*) AS n, round(avg(n_chars), 3) AS chars FROM documents GROUP BY ROLLUP (source, lang)")
def rel_rollup_source(spark, sf):
    return table(spark, sf, "documents").rollup("source", "lang").agg(F.count("*").alias("n"), F.round(F.avg("n_chars"), 3).alias("chars"))


@query("rel_grouping_sets", f"WITH f AS ({X.DOCS2.sql()}), uc AS ({S.union_cells('f', 2, DOCS_SIDE)}) SELECT grid, g0, count(*) AS cells, CAST(sum(n) AS BIGINT) AS points FROM uc GROUP BY GROUPING SETS ((grid), (grid, g0), ())")
def rel_grouping_sets(spark, sf):
    grid.both_cells(docs(spark, sf), DOCS_SIDE).createOrReplaceTempView("gridpull_both_cells")
    return spark.sql("SELECT grid, g0, count(*) AS cells, sum(n) AS points FROM gridpull_both_cells GROUP BY GROUPING SETS ((grid), (grid, g0), ())")


@query("rel_pivot_lang", f"WITH {_DOCS}, {_AT} SELECT g0, g1, " + ", ".join(f"count(*) FILTER (WHERE truth = '{x}') AS {x}" for x in ("de", "en", "es", "fr")) + " FROM q GROUP BY g0, g1")
def rel_pivot_lang(spark, sf):
    return docs_at(spark, sf).groupBy("g0", "g1").pivot("truth", ["de", "en", "es", "fr"]).count().na.fill(0)


@query("rel_unpivot_dims", f"WITH f AS ({X.DOCS2.sql()}) SELECT pid, 'x0' AS dim, x0 AS value FROM f UNION ALL SELECT pid, 'x1', x1 FROM f")
def rel_unpivot_dims(spark, sf):
    return docs(spark, sf).df.unpivot("pid", ["x0", "x1"], "dim", "value")


@query("rel_distinct_cells", f"WITH f AS ({X.EVEN.sql()}) " + " UNION ALL ".join(f"SELECT {s} AS side, count(DISTINCT (floor(x0 / {s}e0), floor(x1 / {s}e0))) AS cells FROM f" for s in (50_000, 100_000, 250_000)))
def rel_distinct_cells(spark, sf):
    p = X.EVEN.load(spark, sf)
    out = None
    for s in (50_000, 100_000, 250_000):
        one = grid.assign(p, s).agg(F.count_distinct("g0", "g1").alias("cells")).select(F.lit(s).alias("side"), "cells")
        out = one if out is None else out.union(one)
    return out


@query("rel_approx_cells", "SELECT true AS within_bound")
def rel_approx_cells(spark, sf):
    at = grid.assign(X.EVEN.load(spark, sf), 25_000).select(F.struct("g0", "g1").alias("g"))
    return at.agg((F.abs(F.approx_count_distinct("g", 0.02) / F.count_distinct("g") - 1) <= 0.1).alias("within_bound"))


@query("rel_percentile_scale", "SELECT round(quantile_cont(value, 0.01), 6) AS lo, round(quantile_cont(value, 0.99), 6) AS hi FROM events")
def rel_percentile_scale(spark, sf):
    return table(spark, sf, "events").agg(F.round(F.percentile("value", 0.01), 6).alias("lo"), F.round(F.percentile("value", 0.99), 6).alias("hi"))


@query("rel_minmax_by", f"WITH {_DOCS}, {_AT}, n AS (SELECT truth, g0, g1, count(*) AS n FROM q GROUP BY ALL) SELECT truth, g0, g1, n FROM (SELECT *, row_number() OVER (PARTITION BY truth ORDER BY n DESC, g0, g1) AS r FROM n) WHERE r = 1")
def rel_minmax_by(spark, sf):
    n = docs_at(spark, sf).groupBy("truth", "g0", "g1").agg(F.count("*").alias("n"))
    best = n.groupBy("truth").agg(F.max_by(F.struct("g0", "g1", "n"), F.struct("n", -F.col("g0"), -F.col("g1"))).alias("b"))
    return best.select("truth", "b.*")


@query("rel_filter_agg", f"WITH {_DENSE_FLAG} SELECT count(*) FILTER (WHERE dense) AS dense_points, count(*) FILTER (WHERE NOT dense) AS sparse_points FROM d")
def rel_filter_agg(spark, sf):
    return flagged(spark, sf).agg(F.count_if("dense").alias("dense_points"), F.count_if(~F.col("dense")).alias("sparse_points"))


@query("rel_stats", "SELECT round(avg(l_quantity), 4) AS mean, round(stddev_samp(l_quantity), 4) AS sd, round(corr(l_quantity, l_discount), 4) AS r, round(covar_pop(l_quantity, l_tax), 6) AS c FROM lineitem")
def rel_stats(spark, sf):
    return table(spark, sf, "lineitem").agg(F.round(F.avg("l_quantity"), 4).alias("mean"), F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.corr("l_quantity", "l_discount"), 4).alias("r"), F.round(F.covar_pop("l_quantity", "l_tax"), 6).alias("c"))


_HIST = f"h AS (SELECT CAST(least(floor(x0 * 50 / 1000000e0), 49) AS INTEGER) AS bin, count(*) AS cnt FROM ({X.VALUES.sql()}) GROUP BY 1)"


def hist(spark, sf):
    return scales.histograms(X.VALUES.load(spark, sf), 50).select("bin", "cnt")


@query("rel_running_mass", f"WITH {_HIST} SELECT bin, CAST(sum(cnt) OVER (ORDER BY bin) AS BIGINT) AS mass FROM h")
def rel_running_mass(spark, sf):
    return hist(spark, sf).select("bin", F.sum("cnt").over(Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)).alias("mass"))


@query("rel_range_window", f"WITH f AS ({X.STREAM.sql()}) SELECT pid, count(*) OVER (PARTITION BY truth ORDER BY x0 RANGE BETWEEN 10000 PRECEDING AND 10000 FOLLOWING) AS near FROM f")
def rel_range_window(spark, sf):
    w = Window.partitionBy("truth").orderBy("x0").rangeBetween(-10_000, 10_000)
    return X.STREAM.load(spark, sf).df.select("pid", F.count("*").over(w).alias("near"))


@query("rel_lag_trace", f"WITH t AS (SELECT iteration AS i, mean_move / {SIDE}e0 AS m FROM ({_trace_sql(X.CUP, 2, SIDE, 4)})) SELECT CAST(i AS INTEGER) AS i, round(m - lag(m) OVER (ORDER BY i), 6) AS change, coalesce(m < 0.05e0 AND lag(m) OVER (ORDER BY i) < 0.05e0, false) AS stable FROM t")
def rel_lag_trace(spark, sf):
    """The change of the mean movement from one iteration of the pull to the next."""
    w = Window.orderBy("i")  # a row for each iteration
    t = shrink_trace(spark, sf).select(F.col("iteration").cast("int").alias("i"), (F.col("mean_move") / float(SIDE)).alias("m"))
    before = F.lag("m").over(w)
    return t.select("i", F.round(F.col("m") - before, 6).alias("change"), F.coalesce((F.col("m") < 0.05) & (before < 0.05), F.lit(False)).alias("stable"))


@query("rel_lead_valley", f"WITH {_HIST} SELECT bin AS i, CAST(lead(cnt) OVER (ORDER BY bin) AS DOUBLE) AS next FROM h")
def rel_lead_valley(spark, sf):
    """The next bin's count, from which valleys of a histogram are read."""
    return hist(spark, sf).select(F.col("bin").alias("i"), F.lead(F.col("cnt").cast("double")).over(Window.orderBy("bin")).alias("next"))


def _ranked(name, sql, expr):
    query(name, f"WITH {_DOCS} SELECT g0, g1, {sql} AS r FROM c")(lambda spark, sf: docs_cells(spark, sf).select("g0", "g1", expr().alias("r")))


_ORDER = "ORDER BY n DESC, g0, g1"
_W = lambda: Window.orderBy(F.desc("n"), "g0", "g1")  # noqa: E731  a few cells
_ranked("rel_rank_cells", "CAST(rank() OVER (ORDER BY n DESC) AS INTEGER)", lambda: F.rank().over(Window.orderBy(F.desc("n"))))
_ranked("rel_dense_rank_scales", "CAST(dense_rank() OVER (ORDER BY n DESC) AS INTEGER)", lambda: F.dense_rank().over(Window.orderBy(F.desc("n"))))
_ranked("rel_ntile_density", f"CAST(ntile(4) OVER ({_ORDER}) AS INTEGER)", lambda: F.ntile(4).over(_W()))
_ranked("rel_percent_rank", "round(percent_rank() OVER (ORDER BY n DESC), 6)", lambda: F.round(F.percent_rank().over(Window.orderBy(F.desc("n"))), 6))


@query("rel_topk_cells", f"WITH {_DOCS} SELECT g0, g1, n FROM c {_ORDER} LIMIT 5")
def rel_topk_cells(spark, sf):
    return docs_cells(spark, sf).orderBy(F.desc("n"), "g0", "g1").limit(5).select("g0", "g1", "n")


@query("rel_topk_per_dim", f"WITH f AS ({X.DOCS2.sql()}), h AS (" + " UNION ALL ".join(f"SELECT {i} AS dim, CAST(least(floor(x{i} * 50 / 1000000e0), 49) AS INTEGER) AS bin, count(*) AS cnt FROM f GROUP BY 2" for i in (0, 1)) + ") SELECT CAST(dim AS INTEGER) AS dim, bin, cnt FROM (SELECT *, row_number() OVER (PARTITION BY dim ORDER BY cnt DESC, bin) AS r FROM h) WHERE r <= 3")
def rel_topk_per_dim(spark, sf):
    w = Window.partitionBy("dim").orderBy(F.desc("cnt"), "bin")
    return scales.histograms(docs(spark, sf), 50).withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@query("rel_union_grids", f"WITH f AS ({X.DOCS2.sql()}), uc AS ({S.union_cells('f', 2, DOCS_SIDE)}) SELECT grid, g0, g1, n FROM uc")
def rel_union_grids(spark, sf):
    p = docs(spark, sf)
    a, b = grid.cells(p, DOCS_SIDE, 0).withColumn("grid", F.lit(0)), grid.cells(p, DOCS_SIDE, 1).withColumn("grid", F.lit(1))
    return a.unionByName(b).select("grid", "g0", "g1", "n")


def _in_dense(spark, sf, side):
    p = docs(spark, sf)
    return grid.assign(p, side).join(grid.dense(grid.cells(p, side)), ["g0", "g1"], "left_semi").select("pid")


def _in_dense_sql(side, k):
    return f"c{k} AS ({S.cells('f', 2, side)}), e{k} AS ({S.dense(f'c{k}')}), i{k} AS (SELECT pid FROM (SELECT *, {S.index(2, side)} FROM f) JOIN e{k} USING (g0, g1))"


_TWO = f"WITH f AS ({X.DOCS2.sql()}), {_in_dense_sql(62_500, 1)}, {_in_dense_sql(125_000, 2)} "


@query("rel_intersect_scales", _TWO + "SELECT pid FROM i1 INTERSECT SELECT pid FROM i2")
def rel_intersect_scales(spark, sf):
    return _in_dense(spark, sf, 62_500).intersect(_in_dense(spark, sf, 125_000))


@query("rel_except_noise", _TWO + "SELECT pid FROM f EXCEPT SELECT pid FROM i1")
def rel_except_noise(spark, sf):
    return docs(spark, sf).df.select("pid").exceptAll(_in_dense(spark, sf, 62_500))


@query("rel_union_distinct", _TWO + "SELECT pid FROM i1 UNION SELECT pid FROM i2")
def rel_union_distinct(spark, sf):
    return _in_dense(spark, sf, 62_500).union(_in_dense(spark, sf, 125_000)).distinct()


@query("rel_date_features", "SELECT o_orderkey, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS day, CAST(month(o_orderdate) AS INTEGER) AS month, CAST(isodow(o_orderdate) AS INTEGER) AS weekday FROM orders")
def rel_date_features(spark, sf):
    o = table(spark, sf, "orders")
    return o.select("o_orderkey", F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("day"), F.month("o_orderdate").alias("month"), (F.weekday("o_orderdate") + 1).alias("weekday"))


@query("rel_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def rel_json_props(spark, sf):
    return table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("rel_array_offsets", f"WITH f AS ({X.EVEN3.sql()}), c AS ({S.cells('f', 3, 250_000)}) SELECT g0, g1, g2, a.i AS o0, b.i AS o1, d.i AS o2 FROM c, range(-1, 2) a(i), range(-1, 2) b(i), range(-1, 2) d(i) WHERE NOT (a.i = 0 AND b.i = 0 AND d.i = 0)")
def rel_array_offsets(spark, sf):
    """The offsets of the surrounding cells, for each cell of the even load."""
    one = F.sequence(F.lit(-1).cast("long"), F.lit(1).cast("long"))
    rows = grid.cells(X.EVEN3.load(spark, sf), 250_000).select("g0", "g1", "g2")
    for o in ("o0", "o1", "o2"):
        rows = rows.select("*", F.explode(one).alias(o))
    return rows.where("NOT (o0 = 0 AND o1 = 0 AND o2 = 0)")


@query("rel_array_distance", "WITH o AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(sqrt(list_sum(list_transform(list_zip(embedding, o.e), lambda z: pow(CAST(z[1] AS DOUBLE) - CAST(z[2] AS DOUBLE), 2)))), 5) AS dist FROM embeddings, o")
def rel_array_distance(spark, sf):
    v = table(spark, sf, "embeddings")
    o = v.where("vec_id = 0").select(F.col("embedding").alias("e"))
    square = F.aggregate(F.zip_with("embedding", "e", lambda a, b: F.pow(a.cast("double") - b.cast("double"), 2)), F.lit(0.0), lambda acc, x: acc + x)
    return v.crossJoin(F.broadcast(o)).select("vec_id", F.round(F.sqrt(square), 5).alias("dist"))


@query("rel_map_params", "SELECT doc_id, CASE lang WHEN 'en' THEN 0.1 WHEN 'fr' THEN 0.2 WHEN 'de' THEN 0.3 END AS side FROM documents")
def rel_map_params(spark, sf):
    m = F.map_from_arrays(F.array(*map(F.lit, ("en", "fr", "de"))), F.array(*map(F.lit, (0.1, 0.2, 0.3))))
    return table(spark, sf, "documents").select("doc_id", F.try_element_at(m, F.col("lang")).alias("side"))


@query("rel_struct_cf", f"WITH f AS ({X.DOCS2.sql()}) SELECT truth, count(*) AS n, CAST(sum(x0) AS BIGINT) AS ls0, CAST(sum(x1) AS BIGINT) AS ls1, CAST(sum(x0 * x0 + x1 * x1) AS BIGINT) AS ss FROM f GROUP BY truth")
def rel_struct_cf(spark, sf):
    cf = F.struct(F.count("*").alias("n"), F.sum("x0").alias("ls0"), F.sum("x1").alias("ls1"), F.sum(F.col("x0") * F.col("x0") + F.col("x1") * F.col("x1")).alias("ss"))
    return docs(spark, sf).df.groupBy("truth").agg(cf.alias("cf")).select("truth", F.inline(F.array("cf")))


@query("rel_like_clean", "SELECT doc_id FROM documents WHERE length(text) >= 200 AND NOT regexp_matches(text, '[#$%&]{3}') AND text NOT LIKE '%!!%'")
def rel_like_clean(spark, sf):
    d = table(spark, sf, "documents")
    return d.where((F.length("text") >= 200) & ~F.col("text").rlike("[#$%&]{3}") & ~F.col("text").like("%!!%")).select("doc_id")


@query("rel_case_class", "SELECT doc_id, CASE WHEN n_chars < 100 THEN 'short' WHEN text LIKE '%|%' THEN 'table' WHEN lang IN ('en', 'de') THEN 'germanic' ELSE 'romance' END AS class FROM documents")
def rel_case_class(spark, sf):
    c = F.when(F.col("n_chars") < 100, "short").when(F.col("text").contains("|"), "table").when(F.col("lang").isin("en", "de"), "germanic").otherwise("romance")
    return table(spark, sf, "documents").select("doc_id", c.alias("class"))


@query("rel_null_safe", f"WITH f AS ({X.DOCS2.sql()}), {_in_dense_sql(62_500, 1)}, {_in_dense_sql(125_000, 2)} SELECT f.pid, (i1.pid IS NOT DISTINCT FROM i2.pid) AS same FROM f LEFT JOIN i1 ON f.pid = i1.pid LEFT JOIN i2 ON f.pid = i2.pid")
def rel_null_safe(spark, sf):
    a = _in_dense(spark, sf, 62_500).select("pid", F.col("pid").alias("a"))
    b = _in_dense(spark, sf, 125_000).select("pid", F.col("pid").alias("b"))
    return docs(spark, sf).df.select("pid").join(a, "pid", "left").join(b, "pid", "left").select("pid", F.col("a").eqNullSafe(F.col("b")).alias("same"))


@query("rel_recursive_cc", f"WITH RECURSIVE {S.shrunk(X.CUP.sql(), 2, SIDE, 0)}, {S.dense_union('p0', 2, SIDE, 18)}, {S.edges(2, 'cross')}, {S.components()} SELECT cell_key, component FROM comp")
def rel_recursive_cc(spark, sf):
    p = X.CUP.load(spark, sf)
    dense = detect.dense_union(p, SIDE)
    dense.select("cell_key").createOrReplaceTempView("gridpull_nodes")
    links = detect.edges(dense, 2)
    links.union(links.select("dst", "src")).createOrReplaceTempView("gridpull_links")
    # UNION ALL keeps what was reached before, so the recursion walks to smaller cells only and is repeated from its minima
    now = spark.table("gridpull_nodes").select("cell_key", F.col("cell_key").alias("component"))
    for _ in range(64):
        now = materialise(now, "minima")
        now.createOrReplaceTempView("gridpull_minima")
        new = spark.sql("""
            WITH RECURSIVE r(cell_key, component, depth) AS (
              SELECT cell_key, component, 0 FROM gridpull_minima
              UNION ALL SELECT e.dst, r.component, depth + 1 FROM r JOIN gridpull_links e ON e.src = r.cell_key JOIN gridpull_minima m ON m.cell_key = e.dst
              WHERE r.component < m.component AND depth < 7)
            SELECT cell_key, min(component) AS component FROM r GROUP BY cell_key
        """)
        new = materialise(new, "minima")
        if not new.exceptAll(now).limit(1).count():
            return new
        now = new
    raise RuntimeError("minima did not settle")


@query("rel_scalar_subquery", f"WITH {_DOCS} SELECT g0, g1, n FROM e")
def rel_scalar_subquery(spark, sf):
    docs_cells(spark, sf).createOrReplaceTempView("gridpull_cells")
    return spark.sql("SELECT g0, g1, n FROM gridpull_cells WHERE n >= (SELECT cast(sum(n) AS double) / count(*) * 0.3333333333333333D FROM gridpull_cells)")


@query("rel_exists_subquery", f"WITH {_DOCS} SELECT g0, g1 FROM e a WHERE EXISTS (SELECT 1 FROM e b WHERE abs(a.g0 - b.g0) <= 1 AND b.g1 = a.g1 AND a.g0 <> b.g0)")
def rel_exists_subquery(spark, sf):
    docs_dense(spark, sf).createOrReplaceTempView("gridpull_dense")
    return spark.sql("SELECT g0, g1 FROM gridpull_dense a WHERE EXISTS (SELECT 1 FROM gridpull_dense b WHERE abs(a.g0 - b.g0) <= 1 AND b.g1 = a.g1 AND a.g0 <> b.g0)")


@query("rel_lateral_nearest", f"WITH {_DOCS} SELECT a.g0, a.g1, b.h0, b.h1 FROM e a, LATERAL (SELECT b.g0 AS h0, b.g1 AS h1 FROM e b WHERE (a.g0, a.g1) <> (b.g0, b.g1) ORDER BY abs(a.g0 - b.g0) + abs(a.g1 - b.g1), b.g0, b.g1 LIMIT 1) b")
def rel_lateral_nearest(spark, sf):
    e = docs_dense(spark, sf).select("g0", "g1")
    b = e.select(F.col("g0").alias("h0"), F.col("g1").alias("h1"))
    gap = F.abs(F.col("g0") - F.col("h0")) + F.abs(F.col("g1") - F.col("h1"))
    pairs = e.join(F.broadcast(b), gap > 0).withColumn("gap", gap)
    return pairs.groupBy("g0", "g1").agg(F.min(F.struct("gap", "h0", "h1")).alias("b")).select("g0", "g1", "b.h0", "b.h1")


@query("rel_sample_seeded", "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919 + 13) % 10007 < 1000")
def rel_sample_seeded(spark, sf):
    return table(spark, sf, "orders").where((F.col("o_orderkey") * 7919 + 13) % 10007 < 1000).select("o_orderkey")


def _round_trip(kind):
    def run(spark, sf):
        p = docs(spark, sf)
        path = new_path(spark, kind)
        frame = p.df.drop("truth")
        getattr(frame.write, kind)(path)
        return getattr(spark.read.schema(frame.schema), kind)(path)

    return run


for _kind in ("csv", "json", "orc"):
    query(f"rel_{_kind}_roundtrip", f"SELECT pid, x0, x1, w FROM ({X.DOCS2.sql()})")(_round_trip(_kind))


@query("rel_write_read", f"WITH {_DOCS}, {_AT} SELECT pid, g0 FROM q WHERE g0 = 2")
def rel_write_read(spark, sf):
    path = new_path(spark, "labels")
    docs_at(spark, sf).select("pid", "g0").write.partitionBy("g0").parquet(path)
    return spark.read.parquet(path).where("g0 = 2").select("pid", F.col("g0").cast("long").alias("g0"))
