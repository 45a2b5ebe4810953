"""Forms of the compared methods for large clouds against the plain ones."""

from __future__ import annotations

import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from treebasin.operators import basins, evaluate, pointwise, raster, segment, tiles


def _cloud(spark, n: int = 900, side: int = 60, step: int = 250, seed: int = 4):
    """Points on a coarse lattice, so that many are equally near or equally high; below zero too, in two areas."""
    rng = random.Random(seed)
    rows = [(i % 2, i, (rng.randrange(side) - 20) * step, (rng.randrange(side) - 20) * step, rng.randrange(1, 60) * 300) for i in range(n)]
    return spark.createDataFrame(rows, "area_id int, pid long, x long, y long, z long")


def _rows(df):
    return sorted(map(tuple, df.collect()))


def _model(spark, levels: int, share: float = 0.9, seed: int = 5):
    rng = random.Random(seed)
    cells = [(a, x, y, 2000 + rng.randrange(levels) * 500) for a in range(3) for x in range(-14, 14) for y in range(-14, 14) if rng.random() < share]
    return spark.createDataFrame(cells, "area_id int, cx long, cy long, h long")


@pytest.mark.parametrize("how", [{}, {"reach": 1000}, {"dt1": 500, "dt2": 700, "reach": 700}])
def test_f1_f2_top_down_growing_equals_the_plain_loop(spark, how):
    """With tops no wider than the spacing the loop itself runs, otherwise nearest higher points are followed."""
    pts = _cloud(spark)
    given = {"dt1": 1500, "dt2": 2000, "z_switch": 15000, "hmin": 2000, "reach": 2000} | how
    want = pd.concat([pointwise._top_down(**given)(part) for _, part in pts.toPandas().groupby("area_id")])
    want = {r.pid: None if pd.isna(r.seg) else r.seg for r in want.itertuples()}
    assert {r.pid: r.seg for r in pointwise.topdown(pts, **how).collect()} == want


def test_f1_f2_top_down_growing_does_not_visit_points_one_by_one(monkeypatch):
    import pyarrow as pa

    def forbidden(*_):
        raise AssertionError("the loop ran")

    monkeypatch.setattr(pointwise, "_top_down", lambda *_: forbidden)
    rows = {"area_id": [0] * 4, "pid": [1, 2, 3, 4], "x": [0, 100, 3000, 1550], "y": [0] * 4, "z": [9000, 8000, 7000, 6000], "component": [1] * 4}
    got = pointwise._top_down_area(1500, 2000, 15000, 2000, 2000)(pa.table(rows))
    assert got["seg"].to_pylist() == [1, 1, 3, 1]  # equally near to two: with the tree that was begun first


@pytest.mark.parametrize("levels", [2, 9])
def test_f1_f2_raster_methods_by_area_equal_joins_and_rounds(spark, levels):
    model = _model(spark, levels).cache()
    seeds, columns = raster.tops(model, 2).cache(), ["area_id", "cx", "cy", "seed"]
    for how in ({}, {"crown_factor": 0.2, "exclusion": 0.5}, {"crown_factor": 2.0}):
        got = _rows(raster.voronoi(model, seeds, **how).select(columns))
        assert got and got == _rows(raster.voronoi(model, seeds, small=0, **how).select(columns))
    for how in ({}, {"tolerance": 500}, {"tolerance": 1001, "min_h": 2500}):
        got = _rows(raster.watershed(model, **how).select(columns))
        assert got and got == _rows(raster.watershed(model, small=0, **how).select(columns))
    none = model.limit(0)
    assert raster.voronoi(none, raster.tops(none)).count() == 0 and raster.watershed(none).count() == 0


def test_f1_f2_raster_methods_take_no_round_of_jobs(spark, monkeypatch):
    def forbidden(*_):
        raise AssertionError("a round was written")

    monkeypatch.setattr(raster, "materialise", forbidden)
    model = _model(spark, 5)
    assert raster.watershed(model, tolerance=500).count() == model.count()


@pytest.mark.parametrize("at", ["top", "bottom"])
def test_f1_f2_trees_of_folded_cells_equal_those_of_all_points(spark, at):
    pts = _cloud(spark, 2000, 30, 130)
    pts = pts.unionByName(spark.createDataFrame([(0, 9999, None, 5, 5)], pts.schema))
    crowns = raster.watershed(raster.chm(pts), tolerance=3000)
    rows = raster.folded(pts, at)
    assert rows.count() < 0.5 * pts.count()
    got = _rows(evaluate.trees(raster.to_points(rows, crowns), at))
    assert got and got == _rows(evaluate.trees(raster.to_points(pts, crowns), at))
    with pytest.raises(ValueError, match="all points"):
        evaluate.trees(rows.withColumn("seg", F.lit(1)), "centre")


@pytest.mark.parametrize("wide,crowd,keep", [(128, 100_000, 1 << 24), (4, 40, 0)])
def test_f1_f2_one_pass_over_heights_equals_descents_and_crossings(spark, monkeypatch, wide, crowd, keep):
    """Clusters, heights beyond a cylinder, a point without a place, equal heights and equal places included."""
    for name, value in (("WIDE", wide), ("CROWD", crowd), ("KEEP", keep)):
        monkeypatch.setattr(tiles, name, value)
    rng = random.Random(3)
    rows = [(i % 3, i, (rng.randrange(30) - 12) * 50, (rng.randrange(30) - 12) * 50, rng.randrange(1, 30) * 100, i // 3 % 2, 200, f"n{i}") for i in range(600)]
    rows += [(0, 9999, None, 5, 5, 0, 200, "lost"), (1, 9998, 90_000, 90_000, 5, 0, 200, "lone")]
    clustered = spark.createDataFrame(rows, "area_id int, pid long, x long, y long, z long, cid long, r long, name string").coalesce(2).cache()
    based = segment.height_basins(clustered).cache()
    pairs, tops = segment.side_pairs(based)
    for small in (1 << 20, 0):
        got = basins.Heights(segment.height_fields(clustered), small)
        assert _rows(got.minima()) == _rows(tops)
        columns = ["area_id", "cid", "side", "a", "b", "saddle_min", "saddle_max", "n_edges"]
        assert _rows(got.crossings().select(columns)) == _rows(pairs.select(columns)) != []
        own = got.labelled(got.minima().select("root", F.col("root").alias("label")))
        want = based.select("pid", "name", F.shiftright("up_root", 1), F.shiftright("down_root", 1))
        assert _rows(own.select("pid", "name", "up", "down")) == _rows(want)


def test_f1_f2_phase_two_deals_points_to_tiles_once(spark, monkeypatch):
    dealt, plain = [], tiles._dealt
    monkeypatch.setattr(tiles, "_dealt", lambda *a, **k: dealt.append(1) or plain(*a, **k))
    pts = _cloud(spark, 300).withColumn("cid", F.col("area_id").cast("long")).withColumn("r", F.lit(600).cast("long"))
    assert segment.sides(pts, 0.7, 0.1).count() == 300
    assert len(dealt) == 1
