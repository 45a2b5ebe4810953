"""The small surface beyond built-in functions, for use from SQL. The methods themselves fold neighbour pairs in Arrow batches (see ``tiles``)."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def in_ring(x: str, y: str, ring: Sequence[tuple[int, int]]) -> Column:
    """Whether a point lies in a ring of corners: edges crossed by a ray, in whole numbers."""
    out = F.lit(0)
    px, py = F.col(x), F.col(y)
    for (ax, ay), (bx, by) in zip(ring, [*ring[1:], ring[0]], strict=True):
        spans = (F.lit(ay) > py) != (F.lit(by) > py)
        left = ((px - ax) * (by - ay) < (py - ay) * (bx - ax)) == F.lit(by > ay)
        out = out + F.when(spans & left, 1).otherwise(0)
    return out % 2 == 1


def hull_area(xs: Sequence[int], ys: Sequence[int]) -> float:
    """Area of the convex hull of points, by monotone chains."""
    pts = sorted(set(zip(xs, ys, strict=True)))
    if len(pts) < 3:
        return 0.0

    def chain(order):
        out = []
        for p in order:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) <= (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]):
                out.pop()
            out.append(p)
        return out[:-1]

    ring = chain(pts) + chain(reversed(pts))
    return abs(sum(a[0] * b[1] - b[0] * a[1] for a, b in zip(ring, [*ring[1:], ring[0]], strict=True))) / 2


@F.pandas_udf(T.DoubleType())
def crown_area(x: pd.Series, y: pd.Series) -> float:
    """Grouped aggregate: ground area under a crown."""
    return hull_area(x.tolist(), y.tolist())


@F.udtf(returnType=T.StructType([T.StructField("cx", T.LongType()), T.StructField("cy", T.LongType())]))
class NeighbourCells:
    """Table function: the nine cells around a position."""

    def eval(self, x: int, y: int, eps: int):
        for i in (-1, 0, 1):
            for j in (-1, 0, 1):
                yield x // eps + i, y // eps + j


def install(spark: SparkSession, sf_dir: str) -> None:
    """The SQL door: views of the fixtures and functions under plain names."""
    from treebasin.sources import fixtures

    fixtures.forest_points(spark, sf_dir).createOrReplaceTempView("forest_points")
    fixtures.field_trees(spark, sf_dir).createOrReplaceTempView("field_trees")
    fixtures.raw_cloud(spark, sf_dir).createOrReplaceTempView("raw_cloud")
    spark.udf.register("crown_area", crown_area)
    spark.udtf.register("neighbour_cells", NeighbourCells)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION grid_cell(v BIGINT, side BIGINT) RETURNS BIGINT RETURN floor(v / side)")
