"""Cleaning: ground returns and stray returns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.functions.columns import cell
from treebasin.operators.graph import degree, length
from treebasin.operators.grid import near_pairs


def remove_ground(pts: DataFrame, side: int = 1000, tolerance: int = 500, normalise: bool = False) -> DataFrame:
    """Leaves out returns within ``tolerance`` of the lowest one of their cell; optionally heights become heights above it."""
    celled = pts.withColumn("_cx", cell("x", F.lit(side))).withColumn("_cy", cell("y", F.lit(side)))
    low = celled.groupBy("area_id", "_cx", "_cy").agg(F.min("z").alias("_low"))
    up = celled.join(low, ["area_id", "_cx", "_cy"]).where(F.col("z") - F.col("_low") > tolerance)
    return (up.withColumn("z", F.col("z") - F.col("_low")) if normalise else up).drop("_cx", "_cy", "_low")


def remove_noise(pts: DataFrame, radius: int = 1000, min_neighbours: int = 3, method: str = "count", c: float = 2.0) -> DataFrame:
    """Leaves out stray returns: fewer than ``min_neighbours`` within a ball, or (``stat``) a mean distance to their neighbours above mean + c deviations of the area."""
    wide = pts.withColumn("r", F.lit(radius).cast("long"))
    arcs = near_pairs(wide).where(F.expr("d2 + dz * dz < r * r"))
    if method == "count":
        d = degree(pts, arcs)
        return pts.join(d.where(F.col("deg") >= min_neighbours).select("pid"), "pid", "left_semi")
    far = arcs.select("area_id", "p", length("space").alias("ln")).groupBy("area_id", F.col("p").alias("pid")).agg(F.avg("ln").alias("mean"))
    stats = far.groupBy("area_id").agg(F.avg("mean").alias("mu"), F.stddev_pop("mean").alias("sd"))
    keep = far.join(F.broadcast(stats), "area_id").where(F.col("mean") <= F.col("mu") + c * F.col("sd"))
    return pts.join(keep.select("pid"), "pid", "left_semi")
