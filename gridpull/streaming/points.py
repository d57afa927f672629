"""Streams of points: windowed histograms and cells, running cells, sessions, labels by the last cell map."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from gridpull.operators import grid, scales
from gridpull.operators.points import PointSet
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise, new_path


def histograms(stream: DataFrame, d: int, units: int, bins: int, window: str, slide: str | None = None, watermark: str = "1 day", ts: str = "ts") -> DataFrame:
    """start, dim, bin, cnt for each tumbling or sliding window; rows later than the watermark are dropped."""
    p = PointSet(stream, d, units)
    places = F.array(*(F.struct(F.lit(i).alias("dim"), scales._bin(p, x, bins).alias("bin")) for i, x in enumerate(p.xs)))
    w = F.window(ts, window, slide) if slide else F.window(ts, window)
    rows = stream.withWatermark(ts, watermark).select(ts, "w", F.explode(places).alias("at"))
    return rows.groupBy(w.alias("window"), F.col("at.dim").alias("dim"), F.col("at.bin").alias("bin")).agg(F.sum("w").alias("cnt")).select(F.col("window.start").alias("start"), "dim", "bin", "cnt")


def cells(stream: DataFrame, d: int, units: int, side: int, g: int, window: str, slide: str | None = None, watermark: str = "1 day", ts: str = "ts") -> DataFrame:
    """start, g0.., n, s0.. for each window."""
    p = PointSet(stream, d, units)
    w = F.window(ts, window, slide) if slide else F.window(ts, window)
    at = grid.assign(p.on(stream.withWatermark(ts, watermark)), side, g)
    sums = [F.sum(F.col("w") * F.col(x)).alias(f"s{i}") for i, x in enumerate(p.xs)]
    return at.groupBy(w.alias("window"), *grid.keys(d)).agg(F.sum("w").alias("n"), *sums).select(F.col("window.start").alias("start"), *grid.keys(d), "n", *(f"s{i}" for i in range(d)))


def session_counts(stream: DataFrame, key: str, gap: str, watermark: str = "1 day", ts: str = "ts") -> DataFrame:
    """key, start, n of sessions that a pause of ``gap`` ends."""
    s = F.session_window(ts, gap)
    return stream.withWatermark(ts, watermark).groupBy(s.alias("session"), key).agg(F.count("*").alias("n")).select(key, F.col("session.start").alias("start"), "n")


def running_cells(stream: DataFrame, d: int, units: int, side: int) -> DataFrame:
    """g0.., n, s0..: a row for each cell that a batch touches, with its totals so far (state: one tuple a cell)."""
    ship(stream.sparkSession)
    ks, xs = grid.keys(d), [f"x{i}" for i in range(d)]
    at = grid.assign(PointSet(stream, d, units), side)
    values = [f"v{i}" for i in range(d + 1)]
    out = ", ".join([*(f"{k} long" for k in ks), "n long", *(f"s{i} long" for i in range(d))])

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = list(state.get) if state.exists else [0] * (d + 1)
        for f in frames:
            total[0] += int(f["w"].sum())
            for i, x in enumerate(xs):
                total[i + 1] += int((f["w"] * f[x]).sum())
        state.update(tuple(total))
        yield pd.DataFrame([[*key, *total]], columns=[*ks, "n", *(f"s{i}" for i in range(d))])

    return at.groupBy(*ks).applyInPandasWithState(update, out, ", ".join(f"{v} long" for v in values), "update", GroupStateTimeout.NoTimeout)


def label(stream: DataFrame, d: int, units: int, side: int, cell_map: DataFrame) -> DataFrame:
    """Every point of the stream with the cluster of its cell in a static map (g0.., cluster), or null."""
    return grid.assign(PointSet(stream, d, units), side).join(F.broadcast(cell_map), grid.keys(d), "left").drop(*grid.keys(d))


def deduplicated(stream: DataFrame, key: str, watermark: str = "1 day", ts: str = "ts") -> DataFrame:
    """One row for each key within the watermark."""
    return stream.withWatermark(ts, watermark).dropDuplicatesWithinWatermark([key])


def shrink_batches(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str):
    """A query that hands every micro-batch to ``each`` (for a pull of the batch and any sink)."""
    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def replay(spark: SparkSession, rows: DataFrame, order: list, files: int, name: str) -> DataFrame:
    """``rows`` as a stream of ``files`` Parquet files in the given order, one file a micro-batch (for replaying a table)."""
    path = new_path(spark, f"stream-{name}")
    numbered = rows.withColumn("_file", F.ntile(files).over(Window.orderBy(*order)))  # a replay of a table for tests: one ordered task
    numbered = materialise(numbered, "replay")
    for i in range(1, files + 1):
        numbered.where(F.col("_file") == i).drop("_file").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return what it wrote (Parquet for append, else the last value of memory)."""
    spark = stream.sparkSession
    checkpoint = new_path(spark, f"checkpoint-{name}")
    if mode == "append":
        path = new_path(spark, f"sink-{name}")
        stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    path = new_path(spark, f"batches-{name}")

    def keep(frame: DataFrame, number: int) -> None:
        frame.withColumn("batch", F.lit(number)).write.mode("append").parquet(path)

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(path)
