"""Point clouds and inventories as views over the given tables (FIXTURES.md). Integer arithmetic alone, in millimetres."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

AREAS = 14
#: More lines of one order than this would make point ids collide.
LINES = 64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _idiv(a: str, b: int) -> Column:
    return F.expr(f"({a}) div {b}")


def field_trees(spark: SparkSession, sf_dir: str, noisy: bool = False) -> DataFrame:
    """Inventory: area_id, tree_id, x, y, height, dbh, region. Noisy: of every ten, one moved, one misread, one missing."""
    s = table(spark, sf_dir, "supplier").select(
        (F.col("s_nationkey") % AREAS).cast("int").alias("area_id"), "s_nationkey", F.col("s_suppkey").cast("long").alias("tree_id"),
        F.floor(F.abs(F.col("s_acctbal")) * 100 + 0.5).cast("long").alias("bal"),
    )
    s = s.withColumn("rk", (F.row_number().over(W.partitionBy("area_id").orderBy("tree_id")) - 1).cast("long"))
    s = s.withColumn("grp", _idiv("rk", 3)).withColumn("slot", F.col("rk") % 3)
    s = s.withColumn("x", F.expr("(grp % 8) * 14000 + slot * 3200")).withColumn("y", F.expr("(grp div 8) * 14000 + (slot % 2) * 1200"))
    s = s.withColumn("height", F.col("bal") % 12000 + 12000)
    n = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.col("r_name").alias("region"))
    s = s.join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey"), "left")
    if noisy:
        s = s.where("tree_id % 10 <> 2").withColumn("x", F.expr("CASE WHEN tree_id % 10 = 0 THEN x + 5000 ELSE x END")).withColumn("height", F.expr("CASE WHEN tree_id % 10 = 1 THEN height + 6000 ELSE height END"))
    return s.select("area_id", "tree_id", "x", "y", "height", (F.col("height") / 60.0).alias("dbh"), "region", "grp")


def thinned(pts: DataFrame, thin: int) -> DataFrame:
    """About one in ``thin`` of the returns."""
    return pts.where(f"(7919 * pid) % 1009 % {thin} = 0")


def forest_points(spark: SparkSession, sf_dir: str, shape: str = "cone", thin: int = 1, squeeze: int = 1, min_z: int = 500) -> DataFrame:
    """Vegetation returns of the dense forest: area_id, pid, x, y, z, tree_id, grp, cls.

    ``pid`` numbers the lines within their order, so no global sort is needed.
    """
    trees = field_trees(spark, sf_dir).select("area_id", "tree_id", F.col("x").alias("tx"), F.col("y").alias("ty"), "height", "grp")
    line = table(spark, sf_dir, "lineitem").select(
        *[F.col(c).cast("long").alias(c) for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")], F.floor(F.col("l_extendedprice") * 100 + 0.5).cast("long").alias("price"),
    )
    order = W.partitionBy("l_orderkey").orderBy("l_partkey", "l_suppkey", "l_linenumber", "price")
    line = line.withColumn("pid", F.col("l_orderkey") * LINES + F.row_number().over(order))
    line = line.withColumn("u", F.expr("(7919 * l_orderkey + 104729 * l_partkey + 1299709 * l_linenumber) % 10007"))
    line = line.withColumn("dx", F.expr("(15485863 * l_orderkey + 32452843 * l_partkey + 49979687 * l_linenumber) % 2001 - 1000"))
    line = line.withColumn("dy", F.expr("(67867967 * l_orderkey + 86028121 * l_partkey + 7 * price) % 2001 - 1000")).where("dx * dx + dy * dy <= 1000000")
    radius = "CASE WHEN u < 2000 THEN 200 ELSE 300 + 1700 * (10006 - u) div 8006 END" if shape == "cone" else "200 + 1800 * u div 10006"
    p = line.join(trees, F.col("l_suppkey") == F.col("tree_id")).withColumn("rad", F.expr(radius))
    p = p.select(
        "area_id", F.col("pid").cast("long").alias("pid"), F.expr("tx + dx * rad div 1000").alias("x"), F.expr("ty + dy * rad div 1000").alias("y"),
        F.expr("300 + u * (height - 300) div 10006").alias("z"), "tree_id", "grp",
    ).where(F.col("z") > min_z)
    if thin > 1:
        p = thinned(p, thin)
    if squeeze > 1:
        p = p.select("area_id", "pid", *[F.expr(f"{c} div {squeeze}").alias(c) for c in "xyz"], "tree_id", "grp")
    return p.withColumn("cls", F.lit(5))


def raw_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uncleaned returns: vegetation (class 5), ground (2) and stray returns (7) with their attributes."""
    veg = forest_points(spark, sf_dir, min_z=0).select("area_id", "pid", "x", "y", "z", "cls", F.lit(None).cast("string").alias("props"))
    ground = table(spark, sf_dir, "orders").select(
        (F.col("o_custkey") % AREAS).cast("int").alias("area_id"), (-F.col("o_orderkey") * 2 - 2).cast("long").alias("pid"),
        F.expr("15485863L * o_orderkey % 110001 - 2000").alias("x"), F.expr("32452843L * o_orderkey % 20001 - 2000").alias("y"), F.expr("7919L * o_orderkey % 300").alias("z"),
        F.lit(2).alias("cls"), F.lit(None).cast("string").alias("props"),
    )
    noise = table(spark, sf_dir, "events").where("event_type = 'error'").select(
        (F.col("user_id") % AREAS).cast("int").alias("area_id"), (-F.col("event_id") * 2 - 1).cast("long").alias("pid"),
        F.expr("104729L * event_id % 110001 - 2000").alias("x"), F.expr("1299709L * event_id % 20001 - 2000").alias("y"), F.expr("91L * event_id % 40000").alias("z"),
        F.lit(7).alias("cls"), F.col("props").cast("string").alias("props"),
    )
    return veg.unionByName(ground).unionByName(noise)


def part_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """About 30 returns a tree: parts as trees on a grid, line items as returns."""
    line = table(spark, sf_dir, "lineitem").select(
        *[F.col(c).cast("long").alias(c) for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")], F.floor(F.col("l_extendedprice") * 100 + 0.5).cast("long").alias("price"),
    )
    order = W.partitionBy("l_orderkey").orderBy("l_partkey", "l_suppkey", "l_linenumber", "price")
    line = line.withColumn("pid", F.col("l_orderkey") * LINES + F.row_number().over(order))
    return line.select(
        (F.col("l_partkey") % AREAS).cast("int").alias("area_id"), F.col("pid").cast("long").alias("pid"),
        F.expr("(l_partkey div 14 % 50) * 5000 + (15485863 * l_orderkey + 49979687 * l_linenumber) % 2001 - 1000").alias("x"),
        F.expr("(l_partkey div 700) * 5000 + (67867967 * l_orderkey + 7 * price) % 2001 - 1000").alias("y"),
        F.expr("300 + (7919 * l_orderkey + 1299709 * l_linenumber) % 12000").alias("z"), F.col("l_partkey").alias("tree_id"),
    )


def customer_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """About 10 returns a tree: customers as trees on a grid, orders as returns."""
    return table(spark, sf_dir, "orders").select(
        (F.col("o_custkey") % AREAS).cast("int").alias("area_id"), F.col("o_orderkey").cast("long").alias("pid"),
        F.expr("(o_custkey div 14 % 50) * 4000L + 15485863L * o_orderkey % 2001 - 1000").alias("x"), F.expr("(o_custkey div 700) * 4000L + 32452843L * o_orderkey % 2001 - 1000").alias("y"),
        F.expr("300 + 7919L * o_orderkey % 9000").alias("z"), F.col("o_custkey").cast("long").alias("tree_id"),
    )


def embedding_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three of the components of each vector as a position; labels are kept."""
    at = lambda k, plus: F.floor((F.get("embedding", F.lit(k)).cast("double") + plus) * 10000 + 0.5).cast("long")
    return table(spark, sf_dir, "embeddings").where("embedding is not null and size(embedding) >= 3").select(
        F.lit(0).alias("area_id"), F.col("vec_id").cast("long").alias("pid"), at(0, 0).alias("x"), at(1, 0).alias("y"), at(2, 1).alias("z"), "label"
    )


def orders_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(
        F.lit(0).alias("area_id"), F.col("o_orderkey").cast("long").alias("pid"), (F.col("o_custkey") * 100).cast("long").alias("x"),
        (F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")) * 100).cast("long").alias("y"), F.floor(F.col("o_totalprice") * 10 + 0.5).cast("long").alias("z"),
    )


def events_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(
        F.lit(0).alias("area_id"), F.col("event_id").cast("long").alias("pid"), (F.col("user_id") * 100).cast("long").alias("x"),
        F.floor((F.unix_timestamp(F.col("ts").cast("timestamp")) - 1704067200) / 36 + 0.5).cast("long").alias("y"), F.floor(F.col("value") * 1000 + 0.5).cast("long").alias("z"), "event_type",
    )
