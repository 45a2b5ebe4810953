"""Registration of named queries, and stages that several of them share within one session."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treebasin.operators import segment, tuning
from treebasin.session import materialise
from treebasin.sources import fixtures

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            SQL[name] = sql
        return fn

    return add


def rounded(c: str | Column, digits: int = 6) -> Column:
    c = F.col(c) if isinstance(c, str) else c
    return F.floor(c * 10**digits + 0.5) / float(10**digits)


def rounded_sql(c: str, digits: int = 6) -> str:
    return f"floor(({c}) * {10**digits} + 0.5) / {float(10**digits)}"


#: Written stages by (application, folder, name). Benches switch it off, to time whole queries.
_STAGES: dict[tuple, DataFrame] = {}
SHARE = {"on": True}


def stage(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    if not SHARE["on"]:
        return make()
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _STAGES:
        _STAGES[key] = materialise(make(), "stage")
    return _STAGES[key]


def points(spark: SparkSession, sf_dir: str, shape: str = "cone", thin: int = 1, squeeze: int = 1) -> DataFrame:
    return stage(spark, sf_dir, f"points {shape} {thin} {squeeze}", lambda: fixtures.forest_points(spark, sf_dir, shape, thin, squeeze).drop("cls"))


def epsilons(spark: SparkSession, sf_dir: str, shape: str = "cone", thin: int = 1, squeeze: int = 1) -> DataFrame:
    return stage(spark, sf_dir, f"eps {shape} {thin} {squeeze}", lambda: tuning.pick_epsilon(points(spark, sf_dir, shape, thin, squeeze)))


def based(spark: SparkSession, sf_dir: str, shape: str = "cone") -> DataFrame:
    return stage(spark, sf_dir, f"basins {shape}", lambda: segment.density_basins(points(spark, sf_dir, shape), epsilons(spark, sf_dir, shape)))


def clustered(spark: SparkSession, sf_dir: str, shape: str = "cone") -> DataFrame:
    return stage(spark, sf_dir, f"clusters {shape}", lambda: segment.phase1(points(spark, sf_dir, shape), epsilons(spark, sf_dir, shape)))


def segmented(spark: SparkSession, sf_dir: str, shape: str = "cone", dominant: str = "top", **how) -> DataFrame:
    name = f"trees {shape} {dominant} {sorted(how.items())}"
    return stage(spark, sf_dir, name, lambda: segment.find_trees(points(spark, sf_dir, shape), dominant, epsilons(spark, sf_dir, shape), **how))
