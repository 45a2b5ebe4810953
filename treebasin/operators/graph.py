"""The two neighbourhood graphs and what is read off them in one pass: degree, valence, density."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treebasin.operators import tiles
from treebasin.operators.grid import near_pairs


def with_radius(pts: DataFrame, eps: int | DataFrame) -> DataFrame:
    """Adds the radius r in millimetres: one number, or a table (area_id, eps)."""
    if isinstance(eps, DataFrame):
        return pts.join(F.broadcast(eps.select("area_id", F.col("eps").cast("long").alias("r"))), "area_id")
    return pts.withColumn("r", F.lit(eps).cast("long"))


def planar(pts: DataFrame, eps: int | DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """Arcs between points closer than eps in the plane."""
    return near_pairs(with_radius(pts, eps), ("area_id",), carry)


def cylinder(pts: DataFrame, carry: tuple[str, ...] = (), keys: tuple[str, ...] = ("area_id", "cid")) -> DataFrame:
    """Arcs between points of one cluster inside each other's upright cylinders; ``pts`` has r and h per cluster."""
    return near_pairs(pts, keys, carry, strict=False, tall=True)


def degree(pts: DataFrame, arcs: DataFrame) -> DataFrame:
    """Neighbours of each point, zero included."""
    counts = arcs.groupBy(F.col("p").alias("pid")).agg(F.count(F.lit(1)).alias("deg"))
    return pts.select("area_id", "pid").join(counts, "pid", "left").select("area_id", "pid", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))


def valence(pts: DataFrame, eps: int | DataFrame) -> DataFrame:
    """Mean degree of each area."""
    return degree(pts, planar(pts, eps)).groupBy("area_id").agg(F.count(F.lit(1)).alias("n_points"), F.sum("deg").cast("long").alias("arcs2"), (F.sum("deg") / F.count(F.lit(1))).alias("valence"))


def density(pts: DataFrame, eps: int | DataFrame, metric: str = "plane") -> DataFrame:
    """Points with f: mean distance to the neighbours in micrometres, low where dense. A lone point gets eps."""
    pts = with_radius(pts, eps)
    sums = tiles.density_sums(pts, metric)
    return pts.join(sums, "pid", "left").withColumn("f", F.coalesce("f", (F.col("r") * 1000).cast("double")))


def length(metric: str) -> Column:
    """Arc length in micrometres as a double: in the plane, or in space."""
    d2 = F.col("d2") if metric == "plane" else F.col("d2") + F.col("dz") * F.col("dz")
    return F.sqrt(d2.cast("double")) * 1000
