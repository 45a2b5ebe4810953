"""Streaming ingest of returns: windowed densities, flight lines, late rows, swath overlaps, and tiles to redo."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TILES = 16


def event_stream(spark: SparkSession, folder: str, schema) -> DataFrame:
    """Files of events as they arrive; event time becomes a timestamp, which watermarks need."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def tile_counts(events: DataFrame, late: str | None = None, slide: str | None = None) -> DataFrame:
    """(tile, day, n): returns per tile and day, or sliding days; works on streams (with a watermark) and tables."""
    rows = events.withWatermark("ts", late) if late else events
    day = F.window("ts", "1 day", slide) if slide else F.window("ts", "1 day")
    return rows.groupBy((F.col("user_id") % TILES).alias("tile"), day.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("tile", F.col("w.start").alias("day"), "n")


def flight_lines(events: DataFrame, late: str | None = None, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, n): sessions of a sensor that end after a gap."""
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def without_overlap(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Returns that two swaths report alike are kept once."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_area(events: DataFrame, areas: DataFrame) -> DataFrame:
    """Stream to a fixed dictionary of areas (user_id, area_id)."""
    return events.join(areas, "user_id", "left")


def paired(left: DataFrame, right: DataFrame, late: str = "1 hour", within: str = "30 minutes") -> DataFrame:
    """Two streams: returns of one user that come within a span of each other."""
    a = left.withWatermark("ts", late).select(F.col("user_id").alias("ua"), F.col("event_id").alias("a"), F.col("ts").alias("ta"))
    b = right.withWatermark("ts", late).select(F.col("user_id").alias("ub"), F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return a.join(b, F.expr(f"ua = ub AND tb BETWEEN ta AND ta + INTERVAL {within}")).select("a", "b", "ta", "tb")


def _dirty(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    seen = state.get[0] if state.exists else 0
    new = sum(len(b) for b in batches)
    state.update((seen + new,))
    yield pd.DataFrame({"tile": [key[0]], "total": [seen + new], "new": [new]})


def dirty_tiles(events: DataFrame) -> DataFrame:
    """(tile, total, new): tiles that got returns in this batch, with what they have in all; state is one number a tile."""
    tiles = events.withColumn("tile", F.col("user_id") % TILES)
    return tiles.groupBy("tile").applyInPandasWithState(_dirty, "tile long, total long, new long", "total long", "update", "NoTimeout")


def redo(changed: DataFrame, cloud: Callable[[], DataFrame], run: Callable[[DataFrame], DataFrame], sink: str) -> None:
    """For foreachBatch: runs the method again on the areas of a batch's returns and replaces their trees.

    Cuts are normalised over an area, so an area is the least that can be redone alone.
    """
    areas = changed.select("area_id").distinct()
    out = run(cloud().join(F.broadcast(areas), "area_id"))
    out.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("area_id").parquet(sink)
