"""The whole method on the fixtures: invariants, planted truth, matching, cleaning, plans."""

import pytest
from pyspark.sql import functions as F

from treebasin.operators import evaluate, pointwise, prep, raster, segment
from treebasin.plans.shared import segmented
from treebasin.session import materialise
from treebasin.sources import fixtures

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def area(spark):
    return materialise(fixtures.forest_points(spark, SF).where("area_id = 0"), "area")


@pytest.fixture(scope="module")
def found(spark, area):
    return materialise(segment.find_trees(area, "top"), "found")


def test_every_point_has_one_label_and_segments_refine_both_sides(area, found):
    assert found.count() == area.count() == found.select("pid").distinct().count()
    for side in ("cid", "up", "down"):
        assert found.groupBy("seg").agg(F.count_distinct(side).alias("n")).where("n > 1").isEmpty()
    per = found.groupBy("cid").agg(*[F.count_distinct(c).alias(c) for c in ("up", "down", "seg")])
    assert per.where("seg < greatest(up, down) or seg > up * down").isEmpty()


def test_planted_trees_are_found(spark, area, found):
    field = fixtures.field_trees(spark, SF).where("area_id = 0")
    big = found.where("not tiny")
    matches = evaluate.match(evaluate.candidates(evaluate.trees(big), field))
    assert evaluate.rate(matches, field).first().rate >= 0.85
    assert matches.select("seg").distinct().count() == matches.count()
    purity = evaluate.point_agreement(big).first()
    assert purity.purity > 0.85 and purity.pair_index > 0.7


def test_results_do_not_depend_on_partitions_or_whole_shifts(area, found):
    keys = {(r.pid, r.seg) for r in found.select("pid", "seg").collect()}
    moved = area.withColumns({"x": F.col("x") + 500 * 40, "y": F.col("y") - 500 * 7}).repartition(3, "z")
    assert {(r.pid, r.seg) for r in segment.find_trees(moved, "top").select("pid", "seg").collect()} == keys


def test_three_bottoms_one_crown(spark):
    """A vase-shaped group: bottoms are told apart, tops are not, the intersection has the trees."""
    s = segment.find_trees(fixtures.forest_points(spark, SF, "vase").where("area_id in (0, 1, 2)"), "bottom").where("not tiny")
    groups = s.groupBy("area_id", "grp").agg(F.count_distinct("tree_id").alias("t"), F.count_distinct("up").alias("u"), F.count_distinct("down").alias("d"), F.count_distinct("seg").alias("s")).collect()
    assert any((r.t, r.u, r.d, r.s) == (3, 3, 1, 3) for r in groups), groups


def test_wrong_side_cuts_trees_to_pieces(found, area):
    wrong = segment.find_trees(area, "bottom")
    assert wrong.select("seg").distinct().count() > 2 * found.select("seg").distinct().count()


def test_small_matching(spark):
    field = spark.createDataFrame([(0, 1, 0, 0, 10_000), (0, 2, 1000, 0, 10_000), (0, 3, 9000, 0, 10_000)], "area_id int, tree_id long, x long, y long, height long")
    trees = spark.createDataFrame([(0, 11, 100, 0, 10_000), (0, 12, 600, 0, 10_000), (0, 13, 9000, 0, 2_000)], "area_id int, seg long, x long, y long, height long")
    cands = evaluate.candidates(trees, field)
    greedy = {(r.tree_id, r.seg) for r in evaluate.match(cands).collect()}
    assert greedy == {(1, 11), (2, 12)}
    assert abs(evaluate.rate(evaluate.match(cands), field).first().rate - 2 / 3) < 1e-12


def test_cleaning_against_classes(spark, sf):
    raw = fixtures.raw_cloud(spark, sf)
    kept = prep.remove_noise(prep.remove_ground(raw))
    n = {r.cls: r["count"] for r in kept.groupBy("cls").count().collect()}
    was = {r.cls: r["count"] for r in raw.groupBy("cls").count().collect()}
    assert n.get(7, 0) < 0.25 * was[7] and n[5] > 0.9 * was[5]


def test_raster_and_point_methods_label_points(spark, area):
    model = materialise(raster.chm(area), "chm")
    seeds = materialise(raster.tops(model), "tops")
    for crowns in (raster.grow(model, seeds), raster.voronoi(model, seeds), raster.watershed(model, tolerance=1000)):
        segs = raster.to_points(area, crowns).where("seg is not null")
        assert segs.count() > 0.5 * area.count() and crowns.groupBy("area_id", "cx", "cy").count().where("count > 1").isEmpty()
    assert pointwise.topdown(area.where("grp = 0")).where("seg is not null").select("seg").distinct().count() >= 2
    assert pointwise.meanshift(area).select("seg").distinct().count() >= 3
    assert pointwise.combined(area, seeds).where("seg is null").count() < 0.05 * area.count()


def _cells(model):
    return {(r.area_id, r.cx, r.cy): r.h for r in model.collect()}


def test_crown_growing_equals_cell_by_cell(spark, area):
    """The rules of a round, applied to a dictionary of cells."""
    model = materialise(raster.chm(area), "chm")
    seeds = raster.tops(model).collect()
    high = _cells(model)
    own = {(r.area_id, r.cx, r.cy): r.seed for r in seeds}
    start = {r.seed: (r.cx, r.cy, r.h) for r in seeds}
    while True:
        heights = {}
        for c, s in own.items():
            heights.setdefault(s, []).append(high[c])
        mean, new = {s: sum(h) / len(h) for s, h in heights.items()}, {}
        for (a, x, y), s in own.items():
            x0, y0, top = start[s]
            for c in ((a, x + 1, y), (a, x - 1, y), (a, x, y + 1), (a, x, y - 1)):
                if c in high and c not in own and max(0.45 * top, 0.55 * mean[s]) <= high[c] <= 1.05 * top and max(abs(c[1] - x0), abs(c[2] - y0)) < 10:
                    new[c] = min(new.get(c, (0, 0)), (-top, s))
        if not new:
            break
        own |= {c: s for c, (_, s) in new.items()}
    got = {(r.area_id, r.cx, r.cy): r.seed for r in raster.grow(model, raster.tops(model)).collect()}
    assert got == own and len(set(own.values())) == len(seeds)


def test_top_down_growing_equals_one_pass_over_the_area(spark, area):
    """All points of the area in one list, without the cut into pieces."""
    pts = area.where("pid % 7 = 0")
    rows = sorted(((r.z, r.pid, r.x, r.y) for r in pts.collect()), key=lambda r: (-r[0], r[1]))
    d = lambda a, b: ((a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2) ** 0.5
    free = [r for r in rows if r[0] >= 2000]
    crest = {r[1]: all(d(r, q) > 2000 for q in free[:i]) for i, r in enumerate(free)}
    want = {r[1]: None for r in rows}
    while free:
        tree, rest = [free[0]], []
        for r in free[1:]:
            mine, other = min(d(r, q) for q in tree), min((d(r, q) for q in rest), default=float("inf"))
            limit = 2000 if r[0] > 15000 else 1500
            out = (mine > limit or mine > other) if crest[r[1]] else mine > other
            (rest if out else tree).append(r)
        want |= {r[1]: tree[0][1] for r in tree}
        free = rest
    assert {r.pid: r.seg for r in pointwise.topdown(pts).select("pid", "seg").collect()} == want


def test_means_of_separate_clumps(spark):
    spots = [(0, 0, 0), (0, 30_000, 0), (0, 0, 30_000), (1, 5_000, 5_000)]
    rows = [(a, 100 * k + i, x + (i * 37) % 300, y + (i * 53) % 300, 5000 + i) for k, (a, x, y) in enumerate(spots) for i in range(40)]
    pts = spark.createDataFrame(rows, "area_id int, pid long, x long, y long, z long")
    for out in (pointwise.kmeans(pts, len(spots)), pointwise.meanshift(pts)):
        segs = {}
        for r in out.select("pid", "seg").collect():
            segs.setdefault(r.seg, set()).add(r.pid // 100)
        assert sorted(map(tuple, segs.values())) == [(0,), (1,), (2,), (3,)]


def test_mean_shift_equals_plain_shifts(spark, area):
    pts = area.where("grp < 2")
    rows = [(r.pid, r.x, r.y) for r in pts.collect()]
    cells = {}
    for p, x, y in rows:
        cells.setdefault((x // 500, y // 500), []).append((p, x, y))
    ends = {}
    for c, inside in cells.items():
        x, y = (sum(q[k] for q in inside) / len(inside) for k in (1, 2))
        while True:
            near = [q for q in rows if (q[1] - x) ** 2 + (q[2] - y) ** 2 <= 1500**2]
            ax, ay, x, y = x, y, *(sum(q[k] for q in near) / len(near) for k in (1, 2))
            if max(abs(x - ax), abs(y - ay)) < 1:
                break
        ends[c] = (int(x + 0.5 // 1), int(y + 0.5 // 1))
    group = {c: c for c in ends}

    def top(c):
        while group[c] != c:
            c = group[c]
        return c

    for a in ends:
        for b in ends:
            if (ends[a][0] - ends[b][0]) ** 2 + (ends[a][1] - ends[b][1]) ** 2 < 499**2:
                group[top(a)] = top(b)
    want = {}
    for c, inside in cells.items():
        want.setdefault(top(c), set()).update(q[0] for q in inside)
    got = {}
    for r in pointwise.meanshift(pts).select("pid", "seg").collect():
        got.setdefault(r.seg, set()).add(r.pid)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


def test_understory(spark):
    """A four-metre tree under the rim of a tall one: what each method makes of it is reported, not fixed."""
    from treebasin.plans.methods import understory

    rows = {r.method: r for r in understory(spark, SF).collect()}
    assert set(rows) == {"two_phase", "grow", "voronoi", "raster_watershed", "topdown"}
    assert all(r.points_of_small == 200 and r.points_of_tall == 300 for r in rows.values())
    assert all(r.regions >= 1 for r in rows.values())


def test_plans_have_no_nested_loops(spark, area):
    from treebasin.operators import graph

    plan = graph.density(area, 500)._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan


def test_empty_cloud(spark):
    none = spark.createDataFrame([], "area_id int, pid long, x long, y long, z long")
    assert segment.find_trees(none, "top", eps=500).count() == 0
