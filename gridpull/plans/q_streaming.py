"""Queries: streams (a table replayed in micro-batches against the same rows in batch), and SQL functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from gridpull.functions import sqlapi
from gridpull.operators import grid
from gridpull.operators.points import MICRO
from gridpull.plans import sqltext as S
from gridpull.plans.registry import query
from gridpull.sources import fixtures as X
from gridpull.sources.tables import table
from gridpull.streaming import points as T

_S = f"f AS (SELECT p.*, e.ts, e.user_id FROM ({X.STREAM.sql()}) p JOIN events e ON e.event_id = p.pid)"
SIDE = 250_000
#: A watermark longer than the table, so that in-order replays drop nothing.
LONG = "400 days"


def rows(spark, sf):
    own = table(spark, sf, "events").select(F.col("event_id").alias("pid"), F.col("ts").cast("timestamp").alias("ts"), "user_id")
    return X.STREAM.load(spark, sf).df.join(own, "pid").select("pid", "x0", "x1", "w", "ts", "user_id")


def batches(spark, sf, name, files=3):
    return T.replay(spark, rows(spark, sf), ["ts", "pid"], files, name)


def last(frame, keys):
    """The last value of each key over the batches of a stream in update mode."""
    rest = [c for c in frame.columns if c not in keys and c != "batch"]
    return frame.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("v")).select(*keys, "v.*")


@query("stream_hist_tumbling", f"WITH {_S}, h AS (SELECT date_trunc('day', ts) AS start, 0 AS dim, least(floor(x0 * 20 / 1000000e0), 19) AS bin FROM f UNION ALL SELECT date_trunc('day', ts), 1, least(floor(x1 * 20 / 1000000e0), 19) FROM f) SELECT strftime(start, '%Y-%m-%d') AS start, CAST(dim AS INTEGER) AS dim, CAST(bin AS INTEGER) AS bin, count(*) AS cnt FROM h GROUP BY ALL")
def stream_hist_tumbling(spark, sf):
    out = T.run_to_table(T.histograms(batches(spark, sf, "hist"), 2, MICRO, 20, "1 day", watermark=LONG), "hist", "update")
    return last(out, ["start", "dim", "bin"]).withColumn("start", F.date_format("start", "yyyy-MM-dd"))


@query("stream_cells_sliding", f"WITH {_S}, q AS (SELECT *, {S.index(2, SIDE)} FROM f), w AS (SELECT date_trunc('day', ts) - k * INTERVAL 1 DAY AS start, g0, g1, x0 FROM q, range(0, 2) t(k)) SELECT strftime(start, '%Y-%m-%d') AS start, g0, g1, count(*) AS n, CAST(sum(x0) AS BIGINT) AS s0 FROM w GROUP BY ALL")
def stream_cells_sliding(spark, sf):
    out = T.run_to_table(T.cells(batches(spark, sf, "cells"), 2, MICRO, SIDE, 0, "2 days", "1 day", LONG), "cells", "update")
    return last(out, ["start", "g0", "g1"]).select(F.date_format("start", "yyyy-MM-dd").alias("start"), "g0", "g1", "n", "s0")


@query("stream_session_users", f"WITH {_S}, g AS (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM f), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(DISTINCT k) AS sessions, count(*) AS events FROM s GROUP BY user_id")
def stream_session_users(spark, sf):
    s = T.run_to_table(T.session_counts(batches(spark, sf, "sessions"), "user_id", "6 hours", LONG), "sessions", "complete")
    s = s.where(F.col("batch") == s.agg(F.max("batch")).first()[0])  # every batch of this mode holds all sessions so far
    return s.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query("stream_late_rows")
def stream_late_rows(spark, sf):
    """Days of a replay whose files come latest first: rows behind a watermark of a day are dropped."""
    late = T.replay(spark, rows(spark, sf), [F.desc("ts"), "pid"], 3, "late")
    out = T.run_to_table(T.histograms(late, 2, MICRO, 20, "1 day", watermark="1 day"), "late", "update")
    return last(out, ["start", "dim", "bin"]).groupBy("start").agg(F.sum("cnt").alias("cnt"))


@query("stream_stateful_cells", f"WITH {_S}, q AS (SELECT *, {S.index(2, SIDE)} FROM f) SELECT g0, g1, count(*) AS n, CAST(sum(x0) AS BIGINT) AS s0, CAST(sum(x1) AS BIGINT) AS s1 FROM q GROUP BY g0, g1")
def stream_stateful_cells(spark, sf):
    out = T.run_to_table(T.running_cells(batches(spark, sf, "state").drop("ts", "user_id"), 2, MICRO, SIDE), "state", "update")
    return last(out, ["g0", "g1"])


@query("stream_static_label", f"WITH {_S}, c AS ({S.cells('f', 2, SIDE)}), e AS ({S.dense('c')}), q AS (SELECT *, {S.index(2, SIDE)} FROM f) SELECT pid, CASE WHEN e.n IS NOT NULL THEN q.g0 * 100 + q.g1 END AS cluster FROM q LEFT JOIN e USING (g0, g1)")
def stream_static_label(spark, sf):
    p = X.STREAM.load(spark, sf)
    known = grid.dense(grid.cells(p, SIDE)).select("g0", "g1", (F.col("g0") * 100 + F.col("g1")).alias("cluster"))
    return T.run_to_table(T.label(batches(spark, sf, "label"), 2, MICRO, SIDE, known).select("pid", "cluster"), "label")


@query("stream_dedup", f"WITH {_S} SELECT pid FROM f")
def stream_dedup(spark, sf):
    twice = rows(spark, sf)
    stream = T.replay(spark, twice.unionByName(twice), ["ts", "pid"], 2, "dedup")
    return T.run_to_table(T.deduplicated(stream, "pid", LONG).select("pid"), "dedup")


@query("udtf_offsets", "SELECT a.i AS o0, b.i AS o1 FROM (VALUES (-1), (0), (1)) a(i), (VALUES (-1), (0), (1)) b(i) WHERE NOT (a.i = 0 AND b.i = 0)")
def udtf_offsets(spark, sf):
    sqlapi.register(spark)
    return spark.sql("SELECT o[0] AS o0, o[1] AS o1 FROM neighbour_offsets(2)")


@query("udtf_scales", "SELECT CAST(i AS INTEGER) AS scale_id, 0.25e0 * pow(2, i) AS side FROM range(0, 3) t(i)")
def udtf_scales(spark, sf):
    sqlapi.register(spark)
    return spark.sql("SELECT * FROM grid_scales(0.25D, 2.0D, 1.0D)")


@query("udtf_spans", "SELECT * FROM (VALUES (0, 1, 2, CAST(14 AS BIGINT), true), (1, 3, 7, CAST(6 AS BIGINT), false)) t(seq, lo_bin, hi_bin, mass, complete)")
def udtf_spans(spark, sf):
    sqlapi.register(spark)
    return spark.sql("SELECT * FROM density_spans(array(0, 5, 9, 4, 0, 1, 1, 0), 10.0D)")


@query("udf_cell_of", f"WITH f AS ({X.DOCS2.sql()}) SELECT pid, CAST(floor(x0 / 62500e0) AS BIGINT) AS g0, CAST(floor((x1 + 31250e0) / 62500e0) AS BIGINT) AS g1 FROM f")
def udf_cell_of(spark, sf):
    sqlapi.register(spark)
    X.DOCS2.load(spark, sf).df.createOrReplaceTempView("gridpull_points")
    return spark.sql("SELECT pid, cell_of(x0, 62500, 0) AS g0, cell_of(x1, 62500, 1) AS g1 FROM gridpull_points")


@query("udaf_icd", "SELECT * FROM (VALUES (1, 1e0), (2, 5e0)) t(k, icd)")
def udaf_icd(spark, sf):
    sqlapi.register(spark)
    f = spark.createDataFrame([(1, 0.0, 0.0), (1, 1.0, 0.0), (1, 2.0, 0.0), (2, 0.0, 0.0), (2, 3.0, 4.0)], "k int, x double, y double")
    return f.groupBy("k").agg(sqlapi.tree_edge("x", "y").alias("icd"))
