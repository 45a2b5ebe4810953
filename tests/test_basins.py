"""Hand-made clouds with worked values, and agreement between variants."""

import random

import pytest
from pyspark.sql import functions as F

from treebasin.functions.columns import micrometres
from treebasin.operators import basins, graph, persist, segment, tiles, tuning
from treebasin.operators.components import connected_components
from treebasin.operators.grid import brute_pairs, near_pairs

POINT = "area_id int, pid long, x long, y long, z long"


def cloud(spark, rows):
    return spark.createDataFrame([(0, i, x, y, z) for i, x, y, z in rows], POINT)


def path_graph(spark, values):
    """Points on a line, each linked to its next; given values."""
    pts = spark.createDataFrame([(0, i, 100 * i, 0, 1, float(v)) for i, v in enumerate(values)], POINT + ", f double").withColumn("r", F.lit(101).cast("long"))
    return pts, near_pairs(pts, carry=("f",))


def labelled(spark, values, premerge=True, theta=0.5, **how):
    pts, arcs = path_graph(spark, values)
    based = pts.join(basins.chase(basins.descent(pts, arcs)), "pid")
    tops = based.where("pid = root").select("root", "f")
    pairs = persist.crossing(near_pairs(based, carry=("f", "root")))
    scored, tops, moves = persist.premerge(pairs, tops) if premerge else (persist.score(pairs, tops), tops, None)
    return based, scored, tops, moves


def test_two_dips(spark):
    based, scored, tops, _ = labelled(spark, [3, 1, 4, 9, 5, 2, 6])
    assert {r.f for r in tops.collect()} == {1.0, 2.0}
    (pair,) = scored.collect()
    assert pair.saddle_min == 9 and pair.persistence == 7


def test_three_dips_merge_only_the_weak_pair(spark):
    based, scored, tops, moves = labelled(spark, [0, 5, 4, 8, 1])
    assert sorted(r.persistence for r in scored.collect()) == [1.0, 4.0]
    marked = persist.cut(scored, 0.1)
    merged = {r.root: r.label for r in persist.merge(marked.where("passes"), tops).collect()}
    assert merged == {0: 0, 2: 0, 4: 4}
    for mode in ("ordered", "elder"):
        limit = marked.withColumn("limit", F.col("lo") + (F.col("hi") - F.col("lo")) * 0.1)
        assert {r.root: r.label for r in persist.merge_sequential(limit, tops, mode).collect()} == merged


def test_theta_ends(spark):
    _, scored, tops, _ = labelled(spark, [0, 5, 4, 8, 1])
    regions = {r.theta: r.regions for r in persist.sweep(scored, tops, [0.0, 0.1, 1.0]).collect()}
    assert regions == {0.0: 3, 0.1: 2, 1.0: 1}


def test_plateau_is_one_basin(spark):
    based, raw, raw_tops, _ = labelled(spark, [5, 5, 5, 1], premerge=False)
    assert raw_tops.count() == 2 and [r.persistence for r in raw.collect()] == [0.0]
    _, scored, tops, moves = labelled(spark, [5, 5, 5, 1])
    assert tops.count() == 1 and scored.count() == 0 and moves.count() == 2


def test_shelf_joins_one_side_only(spark):
    pts = spark.createDataFrame([(0, pid, 100 * i, 0, 1, float(v)) for i, (pid, v) in enumerate([(3, 0), (4, 5), (1, 5), (5, 5), (6, 1)])], POINT + ", f double").withColumn("r", F.lit(101).cast("long"))
    based = pts.join(basins.chase(basins.descent(pts, near_pairs(pts, carry=("f",)))), "pid")
    scored, tops, _ = persist.premerge(persist.crossing(near_pairs(based, carry=("f", "root"))), based.where("pid = root").select("root", "f"))
    assert {r.root for r in tops.collect()} == {3, 6}
    assert [r.persistence for r in scored.collect()] == [4.0]


def test_tie_is_a_watershed_node(spark):
    pts, arcs = path_graph(spark, [1, 5, 1])
    flags = {r.pid: r.is_watershed for r in basins.watershed_nodes(pts).collect()}
    assert flags == {0: False, 1: True, 2: False}
    exact = {r.pid: r.tied for r in basins.topographic(pts).collect()}
    assert exact == flags


def test_isolated_and_coincident_points(spark):
    pts = cloud(spark, [(1, 0, 0, 1000), (2, 0, 0, 4000), (3, 100, 0, 9000), (4, 99_000, 0, 500)])
    f = {r.pid: r.f for r in graph.density(pts, 500).collect()}
    assert f[1] == f[2] == 50_000.0 and f[4] == 500_000.0
    assert {r.pid: r.deg for r in graph.degree(pts, graph.planar(pts, 500)).collect()} == {1: 2, 2: 2, 3: 2, 4: 0}
    out = {r.pid: r.cid for r in segment.phase1(pts, 500).collect()}
    assert out[4] == 4 and len(set(out.values())) == 2


def test_column_cylinder(spark):
    pts = cloud(spark, [(1, 0, 0, 1000), (2, 0, 0, 4000), (3, 0, 0, 9000)]).withColumns({"cid": F.lit(1), "r": F.lit(500).cast("long"), "h": F.lit(4500).cast("long")})
    assert {(r.p, r.q) for r in graph.cylinder(pts).where("p < q").collect()} == {(1, 2)}


def test_near_pairs_equal_brute_force_also_below_zero(spark):
    random.seed(3)
    pts = cloud(spark, [(i, random.randint(-3000, 3000), random.randint(-3000, 3000), 1) for i in range(300)])
    pts = pts.withColumn("r", F.lit(500).cast("long"))
    for strict in (True, False):
        a = {(r.p, r.q) for r in near_pairs(pts, strict=strict).collect()}
        assert a == {(r.p, r.q) for r in brute_pairs(pts, strict=strict).collect()} and len(a) % 2 == 0


def test_bands_and_walk(spark):
    ladder = lambda *v: spark.createDataFrame([(0, i + 1, float(x)) for i, x in enumerate(v)], "area_id int, rung int, valence double")
    got = lambda *v: tuple(tuning.walk(ladder(*v)).first())[1:4]
    assert got(10, 50, 90, 99) == (500, 50.0, True)
    assert got(10, 150, 290, 399) == (500, 150.0, True)
    assert got(60, 151, 290, 399) == (250, 60.0, True)
    assert got(10, 20, 30, 70) == (1000, 70.0, True)
    assert got(10, 40, 190, 300) == (500, 40.0, False)  # flips; 40 is nearer to 100 than 190
    assert tuning.walk(ladder(1, 2, 3, 4)).first().decided is False


def test_ladder_equals_the_literal_walk(spark, sf):
    from treebasin.sources import fixtures

    pts = fixtures.forest_points(spark, sf).where("area_id < 4")
    a = {r.area_id: (r.eps, round(r.valence, 6)) for r in tuning.pick_epsilon(pts).collect()}
    b = {r.area_id: (r.eps, round(r.valence, 6)) for r in tuning.walk_literally(pts).collect()}
    assert a == b and len(a) > 1


def test_rounds_equal_one_task(spark):
    random.seed(5)
    edges = [(random.randint(0, 400), random.randint(0, 400)) for _ in range(260)]
    df = spark.createDataFrame(edges, "u long, v long")
    small = {r.node: r.component for r in connected_components(df).collect()}
    assert small == {r.node: r.component for r in connected_components(df, small=0).collect()}
    parents = spark.createDataFrame([(i, max(0, i - random.randint(1, 3))) for i in range(200)], "pid long, parent long")
    assert {tuple(r) for r in basins.chase(parents).collect()} == {tuple(r) for r in basins.chase(parents, small=0).collect()}


def _flood(values):
    """Flooding on a path by definition: points in order of height take the basin of the lowest side that is wet."""
    root = {}
    for i in sorted(range(len(values)), key=lambda i: (values[i], i)):
        wet = [j for j in (i - 1, i + 1) if j in root]
        root[i] = root[min(wet, key=lambda j: (values[j], j))] if wet else i
    return root


def test_variants_agree_without_ties(spark):
    random.seed(8)
    values = random.sample(range(1000), 40)
    pts, arcs = path_graph(spark, values)
    down = {r.pid: r.root for r in basins.chase(basins.descent(pts, arcs)).collect()}
    exact = basins.topographic(pts).collect()
    assert {r.pid: r.root for r in exact if not r.tied} == {p: r for p, r in down.items() if p not in {x.pid for x in exact if x.tied}}
    for r in exact:
        assert abs(r.cost - values[r.pid]) < 1e-2  # the cost telescopes to the height
    flood = {r.pid: r.root for r in basins.immersion(pts).collect()}
    assert set(flood.values()) == set(down.values())
    wanted = _flood(values)
    assert sum(flood[p] == wanted[p] for p in flood) == len(flood)


def test_merge_is_free_of_order_and_coarser_with_theta(spark):
    random.seed(9)
    _, scored, tops, _ = labelled(spark, random.sample(range(500), 60))
    last = None
    for theta in (0.1, 0.4, 0.9):
        got = {r.root: r.label for r in persist.merge(persist.cut(scored, theta).where("passes"), tops).collect()}
        again = {r.root: r.label for r in persist.merge(persist.cut(scored.orderBy(F.rand(1)), theta).where("passes"), tops).collect()}
        assert got == again
        if last:
            assert all(got[a] == got[b] for a, b in last.items())
        last = got
    assert scored.where("persistence <= 0").count() == 0


@pytest.mark.parametrize("dominant,expected", [("top", (0.7, 0.1)), ("bottom", (0.1, 0.7))])
def test_thetas(dominant, expected):
    assert tuning.thetas(dominant) == expected


def _plane(rnd, n=150, span=1200):
    """Points of the plane with values that often tie, arcs between those closer than 200, by brute force."""
    pts = {k: (50 * rnd.randrange(span // 50), 50 * rnd.randrange(span // 50), float(rnd.randrange(12))) for k in range(n)}
    near = {a: [b for b in pts if b != a and (pts[a][0] - pts[b][0]) ** 2 + (pts[a][1] - pts[b][1]) ** 2 < 40_000] for a in pts}
    return pts, near


@pytest.mark.parametrize("side", [2, 32])
def test_topographic_distance_and_watershed_nodes_equal_brute_force(spark, monkeypatch, side):
    monkeypatch.setattr(tiles, "SIDE", side)
    rnd = random.Random(side)
    pts, near = _plane(rnd)
    f = {a: v[2] for a, v in pts.items()}
    ln = lambda a, b: 1000 * ((pts[a][0] - pts[b][0]) ** 2 + (pts[a][1] - pts[b][1]) ** 2) ** 0.5
    slope = lambda a, b: (f[a] - f[b]) / ln(a, b) if ln(a, b) else 0.0
    low = {a: [b for b in near[a] if (f[b], b) < (f[a], a)] for a in pts}
    ls = {a: max((slope(a, b) for b in low[a]), default=None) for a in pts}
    df = spark.createDataFrame([(0, k, *map(int, v[:2]), 1, v[2]) for k, v in pts.items()], POINT + ", f double").withColumn("r", F.lit(200).cast("long"))
    ends = {}
    for a in sorted(pts, key=lambda a: (f[a], a)):
        best = [b for b in low[a] if slope(a, b) == ls[a]]
        ends[a] = set().union(*(ends[b] for b in best)) if best else {a}
    got = {r.pid: (r.low_root, r.high_root) for r in basins.watershed_nodes(df).collect()}
    assert got == {a: (min(e), max(e)) for a, e in ends.items()} and any(len(e) > 1 for e in ends.values())
    for offset in (True, False):
        cost = {a: ((f[a] if offset else 0.0), {a}) if ls[a] is None else (float("inf"), set()) for a in pts}
        moved = True
        while moved:
            moved = False
            for a in pts:
                for b in near[a]:
                    if f[b] <= f[a]:
                        c = cost[b][0] + ln(a, b) * (((ls[a] or 0.0) + (ls[b] or 0.0)) / 2 if f[a] == f[b] else ls[a] or 0.0)
                        if c < cost[a][0] - 1e-6:
                            cost[a], moved = (c, set(cost[b][1])), True
                        elif c <= cost[a][0] + 1e-6 and not cost[b][1] <= cost[a][1]:
                            cost[a], moved = (min(c, cost[a][0]), cost[a][1] | cost[b][1]), True
        got = {r.pid: (r.root, r.tied) for r in basins.topographic(df, offset=offset).collect()}
        assert got == {a: (min(e), len(e) > 1) for a, (_, e) in cost.items()}


def test_flooding_equals_one_point_after_another(spark):
    """The lightest dry neighbour of what is wet floods first."""
    pts, near = _plane(random.Random(4))
    f = {a: v[2] + a / 1000 for a, v in pts.items()}  # no ties
    root = {a: a for a in pts if all(f[b] > f[a] for b in near[a])}
    while True:
        edge = [(max(f[a], f[b]), min(f[a], f[b]), min(a, b), max(a, b), a, b) for a in root for b in near[a] if b not in root]
        if not edge:
            break
        a, b = min(edge)[4:]
        root[b] = root[a]
    df = spark.createDataFrame([(0, k, *map(int, v[:2]), 1, f[k]) for k, v in pts.items()], POINT + ", f double").withColumn("r", F.lit(200).cast("long"))
    assert {r.pid: r.root for r in basins.immersion(df).collect()} == root


@pytest.mark.parametrize("side,crowd", [(1, 10**6), (3, 10**6), (32, 10**6), (32, 7)])
def test_tiles_equal_the_equi_join(spark, monkeypatch, side, crowd):
    monkeypatch.setattr(tiles, "SIDE", side)
    monkeypatch.setattr(tiles, "CROWD", crowd)
    rnd = random.Random(side)
    rows = [(k % 2, k, rnd.randrange(-900, 900), rnd.randrange(-900, 900), rnd.randrange(100), k % 3, rnd.randrange(4), float(rnd.randrange(6))) for k in range(400)]
    rows += [(0, 400 + k, 150, -150, 5, 1, k % 2, 2.0) for k in range(3)] + [(1, 500, 90_000, 0, 5, 1, 1, 1.0), (0, 501, None, 0, 5, 1, 1, 1.0)]
    pts = spark.createDataFrame(rows, "area_id int, pid long, x long, y long, z long, cid long, root long, f double").withColumn("r", F.lit(150).cast("long")).withColumn("h", F.lit(40).cast("long"))
    flat, tall = near_pairs(pts, carry=("f", "root")), near_pairs(pts, ("area_id", "cid"), ("f", "root"), strict=False, tall=True)

    def same(a, b):
        got, want = (sorted(map(tuple, d.select(*sorted(b.columns)).collect())) for d in (a, b))
        assert got == want and want

    same(tiles.density_sums(pts), flat.groupBy(F.col("p").alias("pid")).agg((F.sum(micrometres(F.col("d2"))) / F.count(F.lit(1))).alias("f")))
    for arcs, metric, keys, high in ((flat, "plane", (), False), (tall, "space", ("cid",), True)):
        same(tiles.steepest(pts, ("f",), metric, keys, high), basins.descent(pts, arcs, metric).where("slope is not null").withColumn("side", F.lit(0)))
        joined = connected_components(arcs.where("p < q").select("p", "q"), "p", "q")
        same(connected_components(tiles.links(pts, keys, high)), joined)
        same(tiles.crossings(pts, (("f", "root"),), keys, high), persist.crossing(arcs, ("area_id", *keys)).withColumn("side", F.lit(0)))
    rung = (F.floor(F.sqrt(F.col("d2").cast("double")) / 50) + 1).cast("int")
    same(tiles.rungs(pts, 50).groupBy("area_id", "rung").agg(F.sum("c").alias("c")), flat.groupBy("area_id", rung.alias("rung")).agg(F.count(F.lit(1)).alias("c")))
