"""Queries that go through files: text, JSON, other formats, and round trips of the sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from treebasin.plans import sqltext as S
from treebasin.plans.shared import points, register
from treebasin.session import scratch_dir
from treebasin.sources import fixtures, readers

_SUM = "SELECT area_id, count(*) AS n, sum(x)::BIGINT AS x, sum(y)::BIGINT AS y, sum(z)::BIGINT AS z FROM pts GROUP BY 1"


def _sums(pts):
    return pts.groupBy("area_id").agg(F.count(F.lit(1)).alias("n"), *[F.sum(c).alias(c) for c in "xyz"])


def _place(spark, name: str) -> str:
    return f"{scratch_dir(spark).rstrip('/')}/treebasin/{name}-{uuid.uuid4().hex}"


@register("scan_csv", S.query(S.base(), _SUM))
def scan_csv(spark, sf):
    path = _place(spark, "xyz")
    points(spark, sf).select("area_id", "pid", *[(F.col(c) / 1000).alias(c) for c in "xyz"]).write.csv(path)
    return _sums(readers.read_xyz(spark, path))


@register("scan_json", S.query(S.base(), "SELECT area_id, count(*) AS n, sum(height)::BIGINT AS h FROM field GROUP BY 1"))
def scan_json(spark, sf):
    path = _place(spark, "inventory")
    fixtures.field_trees(spark, sf).drop("region", "grp").write.json(path)
    return readers.read_inventory(spark, path).groupBy("area_id").agg(F.count(F.lit(1)).alias("n"), F.sum("height").alias("h"))


@register("scan_misc", S.query(S.base(), _SUM))
def scan_misc(spark, sf):
    path = _place(spark, "orc")
    points(spark, sf).write.orc(path)
    return _sums(spark.read.orc(path))


@register("sink_roundtrip", S.query(S.base(), _SUM))
def sink_roundtrip(spark, sf):
    path = _place(spark, "cloud")
    readers.write_cloud(points(spark, sf), path)
    return _sums(spark.read.parquet(path))
