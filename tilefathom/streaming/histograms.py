"""A spatial histogram of a stream of points, kept as versions of a small table that quantile queries read at any time."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.histogram import cells_of
from ..sources.tables import work_path


def stream_cells(stream: DataFrame, coords: Sequence[Column], time: Column, g: int, watermark: str = "2 hours", window: str | None = None, slide: str | None = None) -> DataFrame:
    """Streaming counts and tight boxes by grid cell, and by event-time window where one is given (the watermark then bounds the state; later rows are dropped).

    coords are already normalised to [0, 1] by constants; rows outside fall into the cells of the rim.
    """
    names = [f"c{i}" for i in range(len(coords))]
    rows = stream.select(time.cast("timestamp").alias("at"), *[F.greatest(F.lit(0.0), F.least(F.lit(1.0), c)).alias(n) for c, n in zip(coords, names, strict=True)])
    if window is None:
        return cells_of(rows, names, g)
    rows = rows.withWatermark("at", watermark).withColumn("window", F.window("at", window, slide) if slide else F.window("at", window))
    return cells_of(rows, names, g, "window")


def session_counts(stream: DataFrame, time: Column, key: str, gap: str, watermark: str) -> DataFrame:
    """(key, start, end, cnt) of sessions that end after a gap. In append mode a session appears once the watermark has passed its end, in complete mode (for a bounded run) all do."""
    rows = stream.select(time.cast("timestamp").alias("at"), F.col(key).alias("key")).withWatermark("at", watermark)
    counted = rows.groupBy(F.session_window("at", gap).alias("w"), "key").agg(F.count("*").alias("cnt"))
    return counted.select("key", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "cnt")


def run_to_versions(cells: DataFrame, mode: str = "complete", path: str | None = None, late: list[int] | None = None) -> str:
    """Run the stream over what is there, each batch written as a version; returns the folder. In update mode a version holds the changed cells only.

    late receives the number of rows of each batch that came behind the watermark and were left out (of groups that a task had already combined, as Spark counts them)."""
    spark = cells.sparkSession
    path = path or work_path(spark, "stream-histogram")

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("at_version", F.lit(number)).write.mode("overwrite").parquet(f"{path}/versions/version={number}")

    query = cells.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()
    try:
        query.awaitTermination()
        if late is not None:
            late += [sum(o.numRowsDroppedByWatermark for o in p.stateOperators) for p in query.recentProgress]
    finally:
        query.stop()
    return path


def latest(spark, path: str, keys: Sequence[str] = ("cell",), complete: bool = True) -> DataFrame:
    """The newest version, or in update mode the newest row of each key over all versions."""
    rows = spark.read.parquet(f"{path}/versions")
    if complete:
        return rows.filter(F.col("version") == rows.agg(F.max("version")).first()[0]).drop("version", "at_version")
    w = W.partitionBy(*keys).orderBy(F.desc("version"))
    return rows.withColumn("__rank", F.row_number().over(w)).filter("__rank = 1").drop("__rank", "version", "at_version")
