"""All named queries of the library and the SQL that DuckDB runs beside them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from treebasin.operators import segment
from treebasin.plans import files, methods, surround  # noqa: F401  registers
from treebasin.plans.shared import QUERIES, SQL
from treebasin.sources import fixtures


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trees of the forest: the whole method with tops as the reliable side."""
    pts = fixtures.forest_points(spark, sf_dir)
    return segment.find_trees(pts, "top").select("area_id", "pid", "x", "y", "z", "cid", "up", "down", "seg", "tiny")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
