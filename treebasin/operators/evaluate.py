"""Detected trees against a field inventory: candidates, one-to-one matching, rates and reports."""

from __future__ import annotations

import time
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from treebasin.functions.columns import cell, near_cells
from treebasin.operators.unions import SMALL
from treebasin.session import materialise

#: Half the planting distance, and the height difference that still counts as the same tree (millimetres).
RADIUS, HEIGHT = 1500, 3000


def trees(labelled: DataFrame, at: str = "top", seg: str = "seg") -> DataFrame:
    """(area_id, seg, x, y, height, n_pts): one row per segment, placed at its top, bottom or centre. Ties go to the smaller point.

    Rows that stand for several points (:func:`treebasin.operators.raster.folded`) have ``high`` and ``n``.
    """
    z, many = F.col("z"), {"high", "n"} <= set(labelled.columns)
    if many and at not in ("top", "bottom"):
        raise ValueError("a centre needs all points")
    xy = F.struct("x", "y")
    if at == "top":
        place = F.max_by(xy, F.struct(z, -F.col("pid")))
    elif at == "bottom":
        place = F.min_by(xy, F.struct(z, F.col("pid")))
    else:
        place = F.struct(F.floor(F.avg("x") + 0.5).cast("long").alias("x"), F.floor(F.avg("y") + 0.5).cast("long").alias("y"))
    out = labelled.where(F.col(seg).isNotNull()).groupBy("area_id", F.col(seg).alias("seg")).agg(place.alias("place"), F.max("high" if many else "z").alias("height"), (F.sum("n") if many else F.count(F.lit(1))).alias("n_pts"))
    return out.select("area_id", "seg", F.col("place.x").alias("x"), F.col("place.y").alias("y"), "height", "n_pts")


def candidates(found: DataFrame, field: DataFrame, r: int = RADIUS, dh: int = HEIGHT) -> DataFrame:
    """(area_id, tree_id, seg, d2, dh): field trees and segments close in the plane and alike in height."""
    a = field.select("area_id", "tree_id", F.col("x").alias("fx"), F.col("y").alias("fy"), F.col("height").alias("fh"), cell("x", F.lit(r)).alias("cx"), cell("y", F.lit(r)).alias("cy"))
    b = found.select("area_id", "seg", "x", "y", "height", cell("x", F.lit(r)).alias("ox"), cell("y", F.lit(r)).alias("oy"), F.explode(near_cells()).alias("o"))
    b = b.withColumn("cx", F.col("ox") + F.col("o.i")).withColumn("cy", F.col("oy") + F.col("o.j"))
    d2 = F.expr("(fx - x) * (fx - x) + (fy - y) * (fy - y)")
    met = a.join(b, ["area_id", "cx", "cy"]).select("area_id", "tree_id", "seg", d2.alias("d2"), F.abs(F.col("fh") - F.col("height")).alias("dh"))
    return met.where((F.col("d2") <= r * r) & (F.col("dh") <= dh))


def _mutual(cands: DataFrame) -> DataFrame:
    rank = F.struct("d2", "dh", "tree_id", "seg")
    tree = cands.groupBy("area_id", "tree_id").agg(F.min(rank).alias("best"))
    seg = cands.groupBy("area_id", "seg").agg(F.min(rank).alias("best"))
    a = tree.select("area_id", "tree_id", F.col("best.seg").alias("seg"), F.col("best.d2").alias("d2"), F.col("best.dh").alias("dh"))
    return a.join(seg.select("area_id", "seg", F.col("best.tree_id").alias("tree_id")), ["area_id", "tree_id", "seg"])


def _ascending(table: pa.Table) -> pa.Table:
    """One area's pairs in ascending order, each taken if its tree and its segment are free."""
    rank = [(n, "ascending") for n in ("d2", "dh", "tree_id", "seg")]
    table, trees_, segs, take = table.sort_by(rank), set(), set(), []
    for t, s in zip(table["tree_id"].to_pylist(), table["seg"].to_pylist(), strict=True):
        free = t not in trees_ and s not in segs
        take.append(free)
        if free:
            trees_.add(t)
            segs.add(s)
    return table.filter(pa.array(take, pa.bool_()))


def match(cands: DataFrame, mode: str = "greedy", max_rounds: int = 50, small: int = SMALL) -> DataFrame:
    """(area_id, tree_id, seg, d2, dh), one to one. ``mutual``: pairs that are each other's best. ``greedy``: again and again on what is left, which equals taking pairs in ascending order.

    If no area has more than ``small`` pairs, by count, they are taken in that order by one task an area.
    """
    cols = ["area_id", "tree_id", "seg", "d2", "dh"]
    if mode == "mutual":
        return _mutual(cands).select(*cols)
    left, taken = materialise(cands.select(*cols), "candidates"), None
    most = left.groupBy("area_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    if most <= small:
        return left.groupBy("area_id").applyInArrow(_ascending, left.schema)
    for _ in range(max_rounds):
        got = materialise(_mutual(left).select(*cols), "matches")
        taken = got if taken is None else taken.unionByName(got)
        left = materialise(left.join(got.select("area_id", "tree_id"), ["area_id", "tree_id"], "left_anti").join(got.select("area_id", "seg"), ["area_id", "seg"], "left_anti"), "candidates")
        if left.isEmpty():
            return taken
    raise RuntimeError("matching did not end")


def rate(matches: DataFrame, field: DataFrame) -> DataFrame:
    """(area_id, n_field, n_matched, rate): matched over field trees."""
    n = field.groupBy("area_id").agg(F.count(F.lit(1)).alias("n_field"))
    m = matches.groupBy("area_id").agg(F.count(F.lit(1)).alias("n_matched"))
    out = n.join(m, "area_id", "left").withColumn("n_matched", F.coalesce("n_matched", F.lit(0)).cast("long"))
    return out.withColumn("rate", F.try_divide(F.col("n_matched").cast("double"), F.col("n_field").cast("double")))


def average(rates: DataFrame) -> DataFrame:
    """Mean over areas, and over all trees."""
    return rates.agg(F.avg("rate").alias("mean_rate"), (F.sum("n_matched") / F.sum("n_field")).alias("pooled_rate"), F.count(F.lit(1)).alias("n_areas"))


def report(matches: DataFrame, field: DataFrame, found: DataFrame) -> DataFrame:
    """Per area: rate with commission, omission, precision, F1 and errors; a rate alone rewards cutting trees to pieces."""
    n_found = found.groupBy("area_id").agg(F.count(F.lit(1)).alias("n_found"))
    err = matches.groupBy("area_id").agg(F.sqrt(F.avg(F.col("d2").cast("double"))).alias("rmse_xy"), F.sqrt(F.avg((F.col("dh") * F.col("dh")).cast("double"))).alias("rmse_h"))
    r = rate(matches, field).join(n_found, "area_id", "left").join(err, "area_id", "left").withColumn("n_found", F.coalesce("n_found", F.lit(0)).cast("long"))
    p = F.try_divide(F.col("n_matched").cast("double"), F.col("n_found").cast("double"))
    return r.select(
        "area_id", "n_field", "n_found", "n_matched", "rate", p.alias("precision"), (F.col("n_found") - F.col("n_matched")).alias("commission"), (F.col("n_field") - F.col("n_matched")).alias("omission"),
        F.try_divide(2.0 * F.col("n_matched"), (F.col("n_field") + F.col("n_found")).cast("double")).alias("f1"), "rmse_xy", "rmse_h",
    )


def wins(rates: DataFrame) -> DataFrame:
    """(method, wins): in how many areas a method has the best rate; equals share the win. ``rates`` has method."""
    best = rates.withColumn("k", F.rank().over(W.partitionBy("area_id").orderBy(F.desc("rate"))))
    return best.groupBy("method").agg(F.count_if(F.col("k") == 1).alias("wins"))


def ratio_to_next(rates: DataFrame, ours: str) -> DataFrame:
    """(density_class, own, next_best, ratio): our mean rate against the best other one, by density class."""
    mean = rates.groupBy("density_class", "method").agg(F.avg("rate").alias("m"))
    agg = mean.groupBy("density_class").agg(F.max(F.when(F.col("method") == ours, F.col("m"))).alias("own"), F.max(F.when(F.col("method") != ours, F.col("m"))).alias("next_best"))
    return agg.withColumn("ratio", F.try_divide("own", "next_best"))


def area_density(pts: DataFrame, side: int = 1000) -> DataFrame:
    """(area_id, n_points, n_cells, density, density_class): returns per occupied square metre; high at the median or above."""
    cells = pts.groupBy("area_id", cell("x", F.lit(side)).alias("cx"), cell("y", F.lit(side)).alias("cy")).agg(F.count(F.lit(1)).alias("n"))
    area = cells.groupBy("area_id").agg(F.sum("n").cast("long").alias("n_points"), F.count(F.lit(1)).alias("n_cells")).withColumn("density", F.col("n_points") / F.col("n_cells"))
    mid = area.agg(F.percentile("density", F.lit(0.5)).alias("mid"))
    return area.crossJoin(F.broadcast(mid)).select("area_id", "n_points", "n_cells", "density", F.when(F.col("density") >= F.col("mid"), "high").otherwise("low").alias("density_class"))


def contingency(labelled: DataFrame, seg: str = "seg", truth: str = "tree_id") -> DataFrame:
    return labelled.groupBy("area_id", F.col(seg).alias("seg"), F.col(truth).alias("tree_id")).agg(F.count(F.lit(1)).alias("n"))


def point_agreement(labelled: DataFrame, seg: str = "seg", truth: str = "tree_id") -> DataFrame:
    """(area_id, n, purity, pair_index): points in their segment's main tree, and the adjusted pair-counting index."""
    c = materialise(contingency(labelled, seg, truth), "contingency")
    two = lambda n: n * (n - 1) / 2.0
    segs = c.groupBy("area_id", "seg").agg(F.max("n").alias("top"), F.sum("n").alias("s")).groupBy("area_id").agg(F.sum("top").alias("top"), F.sum("s").alias("n"), F.sum(two(F.col("s"))).alias("a"))
    trees_ = c.groupBy("area_id", "tree_id").agg(F.sum("n").alias("s")).groupBy("area_id").agg(F.sum(two(F.col("s"))).alias("b"))
    both = c.groupBy("area_id").agg(F.sum(two(F.col("n"))).alias("ab"))
    out = segs.join(trees_, "area_id").join(both, "area_id")
    expected = F.col("a") * F.col("b") / F.nullif(two(F.col("n")), F.lit(0.0))
    index = F.try_divide(F.col("ab") - expected, (F.col("a") + F.col("b")) / 2 - expected)
    return out.select("area_id", F.col("n").cast("long").alias("n"), (F.col("top") / F.col("n")).alias("purity"), F.coalesce(index, F.lit(1.0)).alias("pair_index"))


def timed(make: Callable[[], DataFrame]) -> tuple[float, float]:
    """(planning seconds, run seconds) of a method; its rows go nowhere."""
    t = time.perf_counter()
    df = make()
    planned = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return planned - t, time.perf_counter() - planned


def grid_search(run: Callable[..., DataFrame], grid: list[dict], field: DataFrame, at: str = "top") -> tuple[dict, list[tuple[dict, float, float]], float]:
    """Trial and error for a comparison method: (best setting, (setting, mean rate, seconds) of each, tuning seconds)."""
    began, tried = time.perf_counter(), []
    for setting in grid:
        t = time.perf_counter()
        found = trees(run(**setting), at)
        mean = average(rate(match(candidates(found, field)), field)).first()["mean_rate"] or 0.0
        tried.append((setting, mean, time.perf_counter() - t))
    return max(tried, key=lambda x: x[1])[0], tried, time.perf_counter() - began
