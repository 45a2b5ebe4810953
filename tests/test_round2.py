"""Forms for large clouds against the plain ones."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from treebasin.operators import basins, evaluate, graph, grid, pointwise, raster, segment, tiles


def _cloud(spark, n: int = 400, side: int = 40, step: int = 50, seed: int = 3):
    """Points on a coarse lattice, so that many distances equal a radius; below zero too, in three areas."""
    rng = random.Random(seed)
    rows = [(i % 3, i, (rng.randrange(side) - 15) * step, (rng.randrange(side) - 15) * step, rng.randrange(1, 40) * 100, i % 4 // 2, 900) for i in range(n)]
    return spark.createDataFrame(rows, "area_id int, pid long, x long, y long, z long, cid long, h long")


def _rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("spread", [1, 1000])
def test_f8_bands_equal_all_pairs_without_a_join(spark, spread):
    pts = _cloud(spark).withColumn("x", F.col("x") * spread).withColumn("y", F.col("y") * spread).withColumn("r", F.lit(200 * spread).cast("long"))
    got = grid.brute_digest(pts)
    want = grid.brute_pairs(pts).groupBy("area_id", F.col("p").alias("pid")).agg(F.count(F.lit(1)), F.sum("q"), F.sum("d2"))
    assert _rows(got) == _rows(want)
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()


def test_f8_query_makes_no_join_on_areas(spark, sf):
    from treebasin.plans import registry

    plan = registry.queries()["near_pairs_bruteforce"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan


@pytest.mark.parametrize("eps,r", [(200, 200), (200, 250), (250, 200)])
def test_f4_f5_counts_equal_set_operations_on_pairs(spark, eps, r):
    pts = _cloud(spark).withColumn("r", F.lit(r).cast("long"))
    a = graph.planar(pts.drop("r"), eps).where("p < q").select("area_id", "p", "q")
    b = graph.cylinder(pts).where("p < q").select("area_id", "p", "q")
    got = {k: (n, s) for k, n, s in tiles.both_graphs(pts, eps).groupBy("shared").agg(F.sum("n"), F.sum("s")).collect()}
    for k, want in ((1, a.intersect(b)), (0, a.exceptAll(b))):
        assert got[k] == tuple(want.agg(F.count(F.lit(1)), F.sum("p")).first())


def test_f4_f5_queries_have_no_rows_of_pairs(spark, sf):
    from treebasin.plans import registry

    for name in ("set_intersect_arcs", "set_except_arcs"):
        plan = registry.queries()[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert "Join" not in plan and "Generate" not in plan


@pytest.mark.parametrize("side,small", [(2, 1 << 20), (2, 0), (32, 0)])
def test_f1_descents_followed_within_tiles_end_where_pointers_do(spark, monkeypatch, side, small):
    monkeypatch.setattr(tiles, "SIDE", side)
    monkeypatch.setattr(basins.chase, "__defaults__", ("pid", "parent", 40, small))
    pts = _cloud(spark, 600).withColumn("r", F.lit(200).cast("long")).withColumn("f", F.expr("cast(pid * 7919 % 13 as double)"))
    lost = spark.createDataFrame([(0, 9999, None, 5, 5, 0, 900, 200, 1.0)], pts.schema)
    pts = pts.unionByName(lost)
    assert _rows(basins.descend(pts)) == _rows(basins.chase(basins.descent_pointers(pts)))
    both = basins.descend(pts.withColumn("g", -F.col("f")), ("f", "g"), "space", ("cid",), True)
    for k, field in enumerate(("f", "g")):
        best = tiles.steepest(pts.withColumn("g", -F.col("f")), (field,), "space", ("cid",), True).select("pid", "parent")
        want = basins.chase(pts.select("pid").join(best, "pid", "left").select("pid", F.coalesce("parent", "pid").alias("parent")))
        assert _rows(both.select("pid", f"root_{k}")) == _rows(want)


@pytest.mark.parametrize("share", [8, 0])
def test_f9_f10_later_rounds_of_topographic_distance_run_on_touched_tiles(spark, monkeypatch, share):
    """A long descent over many tiles next to a large quiet place: the quiet tiles are not run again."""
    monkeypatch.setattr(tiles, "SIDE", 2)
    line = [(0, i, 100 * i, 0, 0, float(i)) for i in range(40)]
    quiet = [(1, 1000 + 20 * i + j, 1000 * i + 50 * j, 0, 0, float(j)) for i in range(30) for j in range(3)]
    pts = spark.createDataFrame(line + quiet, "area_id int, pid long, x long, y long, z long, f double").withColumn("r", F.lit(150).cast("long"))
    ran, plain = [], tiles.relaxed

    def relaxed(p, metric="plane", only=None):
        ran.append(None if only is None else {tuple(r) for r in only.collect()})
        return plain(p, metric, only)

    monkeypatch.setattr(tiles, "relaxed", relaxed)
    got = {r["pid"]: (r["root"], r["cost"], r["tied"]) for r in basins.topographic(pts, offset=bool(share)).collect()}
    assert len(got) == 130
    assert all(got[i][0] == 0 and abs(got[i][1] - i) < 1e-9 for i in range(40))
    assert all(got[1000 + 20 * i + j][0] == 1000 + 20 * i for i in range(30) for j in range(3))
    assert len(ran) > 5 and ran[0] is None and all(a == 0 for a, _, _ in ran[3])


def test_f6_f7_growing_and_matching_by_area_equal_rounds(spark):
    rng = random.Random(5)
    cells = [(a, x, y, 2000 + rng.randrange(8) * 500) for a in range(2) for x in range(-9, 9) for y in range(-9, 9) if rng.random() < 0.9]
    model = spark.createDataFrame(cells, "area_id int, cx long, cy long, h long")
    seeds = raster.tops(model, 2)
    for how in ({}, {"th_seed": 0.3, "th_crown": 0.45, "max_radius": 4}):
        assert _rows(raster.grow(model, seeds, **how).select("area_id", "cx", "cy", "seed")) == _rows(raster.grow(model, seeds, small=0, **how).select("area_id", "cx", "cy", "seed"))
    cands = spark.createDataFrame([(a, t, s, rng.randrange(6), rng.randrange(3)) for a in range(2) for t in range(12) for s in range(100, 115) if rng.random() < 0.5], "area_id int, tree_id long, seg long, d2 long, dh long")
    assert _rows(evaluate.match(cands)) == _rows(evaluate.match(cands, small=0))
    assert evaluate.match(cands.limit(0)).count() == 0


def test_f6_f7_growing_takes_no_round_of_jobs(spark, monkeypatch):
    def forbidden(*_):
        raise AssertionError("a round was written")

    monkeypatch.setattr(raster, "materialise", forbidden)
    model = spark.createDataFrame([(0, x, 0, 5000 - 10 * x) for x in range(12)], "area_id int, cx long, cy long, h long")
    assert raster.grow(model, raster.tops(model)).count() == 10


@pytest.mark.parametrize("bucket", [100, 8000])
def test_f2_means_from_given_centres_equal_plain_rounds(spark, monkeypatch, bucket):
    monkeypatch.setattr(pointwise, "BUCKET", bucket)
    pts = _cloud(spark, 300)
    starts = [(0, -500, -500, 800), (0, 700, 100, 800), (0, 5000, 5000, 0), (1, 0, 0, 100), (1, 20, 0, 3000)]
    got = {r.pid: r.seg for r in pointwise.kmeans_from(pts, spark.createDataFrame(starts, "area_id int, x long, y long, z long"), 6).collect()}
    rows = pts.collect()
    at = [(a, float(x), float(y), z / 4) for a, x, y, z in starts]

    def nearest(r):
        own = [((r.x - c[1]) ** 2 + (r.y - c[2]) ** 2 + (r.z / 4 - c[3]) ** 2, i) for i, c in enumerate(at) if c[0] == r.area_id]
        return min(own)[1] if own else None

    for _ in range(6):
        seg = {r.pid: nearest(r) for r in rows}
        for i, c in enumerate(at):
            own = [r for r in rows if seg[r.pid] == i]
            if own:
                at[i] = (c[0], *[sum(getattr(r, n) for r in own) / len(own) / f for n, f in (("x", 1), ("y", 1), ("z", 4))])
    assert got == {r.pid: nearest(r) for r in rows}
    assert {got[r.pid] for r in rows if r.area_id == 2} == {None}


@pytest.mark.parametrize("wide,crowd,keep", [(128, 100_000, 1 << 24), (4, 40, 0)])
def test_f3_one_pass_equals_density_descent_and_crossings(spark, monkeypatch, wide, crowd, keep):
    """Lone points, a point without a place, equal distances and equal densities included."""
    for name, value in (("WIDE", wide), ("CROWD", crowd), ("KEEP", keep)):
        monkeypatch.setattr(tiles, name, value)
    pts = _cloud(spark, 500).coalesce(2)
    pts = pts.unionByName(spark.createDataFrame([(0, 9999, None, 5, 5, 0, 900), (1, 9998, 90_000, 90_000, 5, 0, 900)], pts.schema)).cache()
    for metric, small in (("plane", 1 << 20), ("space", 0)):
        field = graph.density(pts, 200, metric).cache()
        want = field.join(basins.descend(field).withColumnRenamed("root_0", "root"), "pid").cache()
        got = basins.Landscape(pts, 200, metric, parents=True, small=small)
        columns = ["pid", "cid", "h", "r", "f", "root"]
        assert _rows(got.rooted().select(columns)) == _rows(want.select(columns))
        assert _rows(got.points.select("pid", "parent")) == _rows(basins.descent_pointers(field))
        columns = ["area_id", "a", "b", "saddle_min", "saddle_max", "n_edges"]
        pairs = _rows(got.crossings().select(columns))
        assert pairs and pairs == _rows(tiles.crossings(want, (("f", "root"),)).select(columns))


def test_f3_phase_one_deals_points_to_tiles_once(spark, monkeypatch):
    dealt, plain = [], tiles._dealt
    monkeypatch.setattr(tiles, "_dealt", lambda *a, **k: dealt.append(1) or plain(*a, **k))
    assert segment.phase1(_cloud(spark, 200), 200).count() == 200
    assert len(dealt) == 1


def test_f3_pointers_followed_by_area_end_where_rounds_do(spark):
    parents = spark.createDataFrame([(i % 3, i, i if i < 6 else i - 3 * (1 + i % 2)) for i in range(300)], "area_id int, pid long, parent long")
    got = basins.chase_by_area(parents)
    assert _rows(got) == _rows(basins.chase(parents, small=0))
