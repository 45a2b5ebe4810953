"""Queries of the method itself, its variants, the comparison methods and the measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.operators import basins, evaluate, graph, persist, pointwise, prep, raster, segment, tuning
from treebasin.operators.grid import near_pairs
from treebasin.plans import sqltext as S
from treebasin.plans.shared import based, clustered, epsilons, points, register, rounded, rounded_sql, segmented, stage
from treebasin.session import materialise
from treebasin.sources import fixtures

T = F.col
_DIGEST = "count(*) AS n, sum(q)::BIGINT AS sum_q, sum(d2)::BIGINT AS sum_d2"


def _digest(arcs: DataFrame) -> DataFrame:
    """Arcs are never stored: each point's are counted and summed."""
    return arcs.groupBy("area_id", T("p").alias("pid")).agg(F.count(F.lit(1)).alias("n"), F.sum("q").alias("sum_q"), F.sum("d2").alias("sum_d2"))


# --- cleaning ---------------------------------------------------------------------------------------------------
_CELLS = "floor(x / 1000.0) AS cx, floor(y / 1000.0) AS cy"


@register("prep_ground", S.query(S.RAW, f"SELECT area_id, pid, x, y, z, cls FROM (SELECT *, min(z) OVER (PARTITION BY area_id, cx, cy) AS low FROM (SELECT *, {_CELLS} FROM raw)) WHERE z - low > 500"))
def prep_ground(spark, sf):
    return prep.remove_ground(fixtures.raw_cloud(spark, sf)).select("area_id", "pid", "x", "y", "z", "cls")


@register("prep_noise", S.query([*S.RAW, *S.near_in_cells("a", "raw", 1000)], "SELECT area_id, pid, x, y, z, cls FROM raw JOIN (SELECT p FROM a WHERE d2 + dz * dz < 1000000 GROUP BY p HAVING count(*) >= 3) ON p = pid"))
def prep_noise(spark, sf):
    return prep.remove_noise(fixtures.raw_cloud(spark, sf)).select("area_id", "pid", "x", "y", "z", "cls")


@register("prep_noise_stat", S.query([*S.RAW, *S.near_in_cells("a", "raw", 1000),
    ("far", "SELECT area_id, p, avg(sqrt((d2 + dz * dz)::DOUBLE) * 1000) AS m FROM a WHERE d2 + dz * dz < 1000000 GROUP BY ALL"),
    ("st", "SELECT area_id, avg(m) + 2 * stddev_pop(m) AS top FROM far GROUP BY area_id")],
    "SELECT raw.area_id, pid, x, y, z, cls FROM raw JOIN far ON p = pid JOIN st ON st.area_id = far.area_id WHERE m <= top"))
def prep_noise_stat(spark, sf):
    return prep.remove_noise(fixtures.raw_cloud(spark, sf), method="stat").select("area_id", "pid", "x", "y", "z", "cls")


# --- graphs and tuning ------------------------------------------------------------------------------------------
@register("planar_arcs", S.query([*S.base(), S.near("a", "pts", S.EPS)], f"SELECT area_id, p AS pid, {_DIGEST} FROM a GROUP BY ALL"))
def planar_arcs(spark, sf):
    return _digest(graph.planar(points(spark, sf), S.EPS))


@register("valence", S.query(S.density(), "SELECT area_id, count(*) AS n_points, sum(deg)::BIGINT AS arcs2, sum(deg) / count(*) AS valence FROM dens GROUP BY area_id"))
def valence(spark, sf):
    return graph.valence(points(spark, sf), S.EPS)


_LADDER = [*S.base(), S.near("wide", "pts", 1000), ("n", "SELECT area_id, count(*) AS n FROM pts GROUP BY 1"), ("rungs", "SELECT unnest(generate_series(1, 4)) AS rung"),
    ("lad", "SELECT n.area_id, rung::INTEGER AS rung, (rung * 250)::BIGINT AS eps, (SELECT count(*) FROM wide w WHERE w.area_id = n.area_id AND w.d2 < (rung * 250) * (rung * 250)) AS arcs2, n.n FROM n, rungs")]


@register("eps_ladder", S.query(_LADDER, "SELECT area_id, rung, eps, arcs2::BIGINT AS arcs2, arcs2 / n AS valence FROM lad"))
def eps_ladder(spark, sf):
    return tuning.epsilon_ladder(points(spark, sf))


@register("eps_pick", S.query(_LADDER, "SELECT area_id, eps, arcs2 / n AS valence, true AS converged FROM lad WHERE rung = 2 AND arcs2 / n BETWEEN 50 AND 150"))
def eps_pick(spark, sf):
    return tuning.pick_epsilon(points(spark, sf))


@register("eps_walk")
def eps_walk(spark, sf):
    return tuning.walk_literally(points(spark, sf))


@register("eps_densities")
def eps_densities(spark, sf):
    """The walk on thinned and squeezed clouds: up for sparse, down for dense ones."""
    out = None
    for thin, squeeze in ((1, 1), (2, 1), (4, 1), (1, 2)):
        part = epsilons(spark, sf, "cone", thin, squeeze).select(F.lit(thin).alias("thin"), F.lit(squeeze).alias("squeeze"), "area_id", "eps", rounded("valence").alias("valence"), "converged")
        out = part if out is None else out.unionByName(part)
    return out


@register("eps_ladder_anchors")
def eps_ladder_anchors(spark, sf):
    return tuning.epsilon_ladder(points(spark, sf), anchors=5_000)


@register("density_field", S.query(S.density(), "SELECT area_id, pid, f FROM dens"))
def density_field(spark, sf):
    return graph.density(points(spark, sf), S.EPS).select("area_id", "pid", "f")


@register("density_field_space", S.query([*S.base(), S.near("a", "pts", S.EPS), ("fd", "SELECT p AS pid, sum(floor(sqrt((d2 + dz * dz)::DOUBLE) * 1000 + 0.5)::BIGINT) / count(*) AS f FROM a GROUP BY p")], "SELECT area_id, pid, coalesce(f, 500000.0) AS f FROM pts LEFT JOIN fd USING (pid)"))
def density_field_space(spark, sf):
    return graph.density(points(spark, sf), S.EPS, "space").select("area_id", "pid", "f")


# --- watersheds -------------------------------------------------------------------------------------------------
def _field(spark, sf) -> DataFrame:
    return stage(spark, sf, "field", lambda: graph.density(points(spark, sf), S.EPS))


@register("lower_slope", S.query(S.watershed(), "SELECT pid, parent, slope FROM d_par"))
def lower_slope(spark, sf):
    f = _field(spark, sf)
    return basins.descent(f, near_pairs(f, carry=("f",)))


@register("minima", S.query(S.watershed(), "SELECT d.area_id, d.pid, d.f FROM d_par JOIN dens d USING (pid) WHERE parent = d.pid"))
def minima(spark, sf):
    f = _field(spark, sf)
    return basins.minima(f, near_pairs(f, carry=("f",))).select("area_id", "pid", "f")


@register("basins_density", S.query(S.watershed(), "SELECT pid, root FROM rt"))
def basins_density(spark, sf):
    return based(spark, sf).select("pid", "root")


#: All arcs that are steepest up to a cost of a millionth of a micrometre, and the roots that run up them.
_TIES = [*S.watershed(),
    ("tl", f"SELECT p, q, {S.PLANE} AS ln, CASE WHEN {S.PLANE} = 0 THEN 0.0 ELSE (p_f - q_f) / ({S.PLANE}) END AS slope FROM arcs WHERE q_f < p_f OR (q_f = p_f AND q < p)"),
    ("tie", "SELECT p, q FROM (SELECT *, max(slope) OVER (PARTITION BY p) AS top FROM tl) WHERE (top - slope) * ln <= {most}"),
    ("up_walk", "SELECT pid AS n, pid AS r FROM d_par WHERE parent = pid UNION SELECT t.p, w.r FROM up_walk w JOIN tie t ON t.q = w.n"),
    ("span", "SELECT n AS pid, min(r) AS lo, max(r) AS hi FROM up_walk GROUP BY n")]


#: Whole micrometres. Means of up to 150 distances are never near the boundary of this shift, sums of costs end within a millionth of them.
_WHOLE = "floor({} + 0.1234567)"


def _ties(most: str) -> list[tuple[str, str]]:
    return [(n, body.replace("{most}", most)) for n, body in _TIES]


@register("basins_topo", S.query(_ties("1e-6"), f"SELECT pid, lo AS root, {_WHOLE.format('f')}::BIGINT AS cost, lo <> hi AS tied FROM span JOIN dens USING (pid)"))
def basins_topo(spark, sf):
    return basins.topographic(_field(spark, sf)).select("pid", "root", F.expr(_WHOLE.format("cost")).cast("long").alias("cost"), "tied")


@register("basins_topo_bare")
def basins_topo_bare(spark, sf):
    """Distances without the minimum's own value."""
    return basins.topographic(_field(spark, sf), offset=False).select("pid", "root", F.expr(_WHOLE.format("cost")).cast("long").alias("cost"), "tied")


@register("basins_flood")
def basins_flood(spark, sf):
    return basins.immersion(_field(spark, sf))


@register("watershed_nodes", S.query(_ties("0"), "SELECT pid, lo AS low_root, hi AS high_root, lo <> hi AS is_watershed FROM span"))
def watershed_nodes(spark, sf):
    return basins.watershed_nodes(_field(spark, sf))


# --- phase one --------------------------------------------------------------------------------------------------
@register("density_pairs", S.query(S.pairs1(), "SELECT area_id, a, b, smin AS saddle_min, smax AS saddle_max, n_edges FROM pairs"))
def density_pairs(spark, sf):
    return persist.crossing(near_pairs(based(spark, sf), carry=("f", "root")))


@register("density_persistence", S.query([*S.pairs1(), S.scored("sc", "pairs", "tops", "area_id")], "SELECT area_id, a, b, pers AS persistence, pers_max AS persistence_max FROM sc"))
def density_persistence(spark, sf):
    scored, _, _ = segment.cluster_pairs(based(spark, sf), False)
    return scored.select("area_id", "a", "b", "persistence", "persistence_max")


@register("density_cut", S.query(S.clusters(), "SELECT area_id, count(*) AS n_pairs, min(lo) AS lo, min(hi) AS hi, count(*) FILTER (WHERE pers <= cut) AS n_merged FROM one_s JOIN cutoff USING (area_id) GROUP BY area_id"))
def density_cut(spark, sf):
    scored, _, _ = segment.cluster_pairs(based(spark, sf))
    return persist.cut(scored, 0.7).groupBy("area_id").agg(F.count(F.lit(1)).alias("n_pairs"), F.min("lo").alias("lo"), F.min("hi").alias("hi"), F.count_if("passes").alias("n_merged"))


@register("tree_clusters", S.query(S.clusters(), "SELECT area_id, cid, count(*) AS n_points, count(DISTINCT grp) AS n_groups FROM clustered GROUP BY ALL"))
def tree_clusters(spark, sf):
    return clustered(spark, sf).groupBy("area_id", "cid").agg(F.count(F.lit(1)).alias("n_points"), F.count_distinct("grp").alias("n_groups"))


@register("phase1_points", S.query(S.clusters(), "SELECT area_id, pid, x, y, z, cid FROM clustered"))
def phase1_points(spark, sf):
    return clustered(spark, sf).select("area_id", "pid", "x", "y", "z", "cid")


for _mode in ("ordered", "elder"):

    @register(f"clusters_{_mode}")
    def clusters_sequential(spark, sf, mode=_mode):
        scored, tops, moves = segment.cluster_pairs(based(spark, sf))
        marked = persist.cut(scored, 0.7).withColumn("limit", T("lo") + (T("hi") - T("lo")) * 0.7)
        return segment.relabel(based(spark, sf).select("pid", "root"), moves, persist.merge_sequential(marked, tops, mode))


@register("theta_sweep", S.query([*S.pairs1(), *S.premerged("one", "pairs", "tops", "area_id", 1), ("span", "SELECT area_id, min(pers) AS lo, max(pers_max) AS hi FROM one_s GROUP BY 1"),
    ("th", "SELECT unnest([0.0, 0.1, 0.3, 0.5, 0.7, 1.0])::DOUBLE AS theta"),
    ("ok", "SELECT theta, a, b FROM one_s JOIN span USING (area_id), th WHERE theta > 0 AND (theta >= 1 OR pers <= lo + (hi - lo) * theta)"),
    ("und", "SELECT theta, a AS u, b AS v FROM ok UNION SELECT theta, b, a FROM ok"),
    ("c_walk", "SELECT theta, root AS n, root AS m FROM one_t, th UNION SELECT r.theta, e.v, r.m FROM c_walk r JOIN und e ON e.u = r.n AND e.theta = r.theta"),
    ("lowest", "SELECT theta, n, min(m) AS m FROM c_walk GROUP BY ALL")], "SELECT theta, count(DISTINCT m) AS regions FROM lowest GROUP BY theta"))
def theta_sweep(spark, sf):
    scored, tops, _ = segment.cluster_pairs(based(spark, sf))
    return persist.sweep(scored, tops, [0.0, 0.1, 0.3, 0.5, 0.7, 1.0])


# --- phase two --------------------------------------------------------------------------------------------------
@register("cylinder_params", S.query(S.cylinder(), "SELECT area_id, cid, r::BIGINT AS r, h, n_points FROM par2"))
def cylinder_params(spark, sf):
    return tuning.cylinders(clustered(spark, sf))


def _tall(spark, sf) -> DataFrame:
    c = clustered(spark, sf)
    return c.join(tuning.cylinders(c).select("area_id", "cid", "h"), ["area_id", "cid"])


@register("cylinder_arcs", S.query(S.cylinder(), f"SELECT area_id, p AS pid, {_DIGEST} FROM arcs2 GROUP BY ALL"))
def cylinder_arcs(spark, sf):
    return _digest(graph.cylinder(_tall(spark, sf)))


for _name, _f, _theta, _col in (("seg_up", "up", 0.7, "up"), ("seg_down", "down", 0.1, "down"), ("seg_down_neg", "neg", 0.1, "down")):

    @register(_name, S.query([*S.cylinder(), *S.side(_f, _theta)], f"SELECT pid, label FROM {_f}_lab"))
    def seg_side(spark, sf, name=_name, col=_col):
        how = {"inverse": "negate"} if name.endswith("neg") else {}
        return segmented(spark, sf, **how).select("pid", T(col).alias("label"))


@register("height_persistence", S.query([*S.cylinder(), *S.side("up", 0.7), *S.side("down", 0.1)], f"""
SELECT area_id, cid, 0 AS side, a, b, {rounded_sql('pers', 9)} AS persistence FROM s_up_s UNION ALL SELECT area_id, cid, 1, a, b, {rounded_sql('pers', 9)} FROM s_down_s"""))
def height_persistence(spark, sf):
    pairs, tops = segment.side_pairs(stage(spark, sf, "height basins", lambda: segment.height_basins(clustered(spark, sf))))
    scored, _, _ = persist.premerge(pairs, tops, segment.SIDE_KEYS)
    return scored.select("area_id", "cid", "side", F.shiftright("a", 1).alias("a"), F.shiftright("b", 1).alias("b"), rounded("persistence", 9).alias("persistence"))


@register("seg_final", S.query(S.trees("cone", "top"), "SELECT area_id, cid, up, down, seg, count(*) AS n_points, min(z) AS low, max(z) AS high FROM seg GROUP BY ALL"))
def seg_final(spark, sf):
    return segmented(spark, sf).groupBy("area_id", "cid", "up", "down", "seg").agg(F.count(F.lit(1)).alias("n_points"), F.min("z").alias("low"), F.max("z").alias("high"))


for _name, _shape, _dom in (("pipeline_top", "cone", "top"), ("pipeline_bottom", "vase", "bottom"), ("pipeline_cone_bottom", "cone", "bottom"), ("pipeline_vase_top", "vase", "top")):

    @register(_name, S.query(S.trees(_shape, _dom), "SELECT area_id, pid, cid, up, down, seg FROM seg"))
    def pipeline(spark, sf, shape=_shape, dom=_dom):
        return segmented(spark, sf, shape, dom).select("area_id", "pid", "cid", "up", "down", "seg")


_TREES = [*S.trees("cone", "top"), ("found", "SELECT area_id, seg, arg_max(x, (z, -pid)) AS x, arg_max(y, (z, -pid)) AS y, max(z) AS height, count(*) AS n_pts FROM seg GROUP BY ALL")]


def _found(spark, sf) -> DataFrame:
    return stage(spark, sf, "found", lambda: evaluate.trees(segmented(spark, sf)))


def _field_trees(spark, sf, noisy=False) -> DataFrame:
    return fixtures.field_trees(spark, sf, noisy)


@register("tree_list", S.query(_TREES, "SELECT area_id, seg, x, y, height, n_pts FROM found"))
def tree_list(spark, sf):
    return _found(spark, sf)


@register("seg_parts")
def seg_parts(spark, sf):
    return segment.split_parts(segmented(spark, sf)).groupBy("area_id", "seg").agg(F.count_distinct("part").alias("parts"))


# --- ablations --------------------------------------------------------------------------------------------------
def _counts(df: DataFrame) -> DataFrame:
    return df.groupBy("area_id").agg(F.count(F.lit(1)).alias("n_points"), F.count_distinct("cid").alias("clusters"), F.count_distinct("seg").alias("segments"), F.count_distinct(F.when(~T("tiny"), T("seg"))).alias("segments_20"))


for _name, _how in (("abl_no_clusters", {"skip_clusters": True}), ("abl_up_only", {"only": "up"}), ("abl_down_only", {"only": "down"}), ("abl_no_merge", {"simplify": False})):

    @register(_name)
    def ablation(spark, sf, how=_how):
        return _counts(segmented(spark, sf, **how))


@register("abl_none")
def abl_none(spark, sf):
    return _counts(segmented(spark, sf))


# --- raster and point methods -----------------------------------------------------------------------------------
_CHM = [*S.base(), ("c0", "SELECT area_id, floor(x / 500.0)::BIGINT AS cx, floor(y / 500.0)::BIGINT AS cy, max(z) AS h FROM pts GROUP BY ALL"),
    ("off", "SELECT i, j FROM (SELECT unnest([-1, 0, 1]) AS i), (SELECT unnest([-1, 0, 1]) AS j) WHERE i <> 0 OR j <> 0"),
    ("told", "SELECT area_id, cx + i AS cx, cy + j AS cy, floor(avg(h) + 0.5)::BIGINT AS h FROM c0, off GROUP BY area_id, cx + i, cy + j HAVING count(*) >= 3"),
    ("chm", "SELECT * FROM c0 UNION ALL SELECT * FROM told WHERE NOT EXISTS (SELECT 1 FROM c0 WHERE c0.area_id = told.area_id AND c0.cx = told.cx AND c0.cy = told.cy)")]
_ID = "area_id::BIGINT * 281474976710656 + (cx + 8388608) * 16777216 + (cy + 8388608)"
_TOPS = [*_CHM, ("tp", f"SELECT area_id, cx, cy, h, {_ID} AS seed FROM chm a WHERE h >= 2000 AND NOT EXISTS (SELECT 1 FROM chm b WHERE b.area_id = a.area_id AND b.h >= 2000 AND b.cx BETWEEN a.cx - 2 AND a.cx + 2 AND b.cy BETWEEN a.cy - 2 AND a.cy + 2 AND (b.h > a.h OR (b.h = a.h AND (b.cx < a.cx OR (b.cx = a.cx AND b.cy < a.cy)))))")]


def _chm(spark, sf) -> DataFrame:
    return stage(spark, sf, "chm", lambda: raster.chm(points(spark, sf)))


def _tops(spark, sf) -> DataFrame:
    return stage(spark, sf, "tops", lambda: raster.tops(_chm(spark, sf)))


@register("chm", S.query(_CHM, "SELECT * FROM chm"))
def chm(spark, sf):
    return raster.chm(points(spark, sf))


@register("chm_tops", S.query(_TOPS, "SELECT area_id, cx, cy, h, seed::BIGINT AS seed FROM tp"))
def chm_tops(spark, sf):
    return raster.tops(_chm(spark, sf))


@register("base_grow")
def base_grow(spark, sf):
    return raster.grow(_chm(spark, sf), _tops(spark, sf))


@register("base_voronoi", S.query([*_TOPS, ("near", "SELECT c.area_id, c.cx, c.cy, c.h, t.seed, t.h AS top, (c.cx - t.cx) * (c.cx - t.cx) + (c.cy - t.cy) * (c.cy - t.cy) AS d2 FROM chm c JOIN tp t ON t.area_id = c.area_id"),
    ("best", "SELECT * FROM near QUALIFY row_number() OVER (PARTITION BY area_id, cx, cy ORDER BY d2, seed) = 1")],
    "SELECT area_id, cx, cy, seed::BIGINT AS seed FROM best WHERE sqrt(d2::DOUBLE) * 500 <= 0.6 * top AND h >= 0.3 * top"))
def base_voronoi(spark, sf):
    return raster.voronoi(_chm(spark, sf), _tops(spark, sf))


_WS = [*_CHM, ("cells", f"SELECT area_id, cx, cy, h, ({_ID})::BIGINT AS pid, -h::DOUBLE AS f FROM chm WHERE h >= 2000"),
    ("ca", "SELECT a.pid AS p, b.pid AS q, a.f AS p_f, b.f AS q_f, (a.cx - b.cx) * (a.cx - b.cx) + (a.cy - b.cy) * (a.cy - b.cy) AS d2, 0 AS dz FROM cells a JOIN cells b ON a.area_id = b.area_id AND abs(a.cx - b.cx) <= 1 AND abs(a.cy - b.cy) <= 1 AND a.pid <> b.pid"),
    *S.parents("w", "cells", "ca", "f", S.PLANE), *S.roots("wr", "w_par")]


@register("base_raster_ws", S.query(_WS, "SELECT area_id, cx, cy, root AS seed FROM cells JOIN wr USING (pid)"))
def base_raster_ws(spark, sf):
    return raster.watershed(_chm(spark, sf))


@register("base_raster_ws_merged")
def base_raster_ws_merged(spark, sf):
    return raster.watershed(_chm(spark, sf), tolerance=1000)


def _method(spark, sf, name: str) -> DataFrame:
    """Points with seg by any of the compared methods."""
    pts = points(spark, sf)
    make = {
        "two_phase": lambda: segmented(spark, sf).select("area_id", "pid", "x", "y", "z", "tree_id", "seg"),
        "grow": lambda: raster.to_points(pts, raster.grow(_chm(spark, sf), _tops(spark, sf))),
        "voronoi": lambda: raster.to_points(pts, raster.voronoi(_chm(spark, sf), _tops(spark, sf))),
        "raster_watershed": lambda: raster.to_points(pts, raster.watershed(_chm(spark, sf), tolerance=1000)),
        "topdown": lambda: pointwise.topdown(pts),
        "raster_watershed_plain": lambda: raster.to_points(pts, raster.watershed(_chm(spark, sf))),
        "combined": lambda: pointwise.combined(pts, _tops(spark, sf)),
    }[name]
    return stage(spark, sf, f"method {name}", lambda: make().select("area_id", "pid", "x", "y", "z", "tree_id", "seg"))


METHODS = ("two_phase", "grow", "voronoi", "raster_watershed", "topdown")


@register("base_topdown")
def base_topdown(spark, sf):
    return _method(spark, sf, "topdown").select("area_id", "pid", "seg")


@register("base_kmeans")
def base_kmeans(spark, sf):
    """As many centres as the raster has tops, started there."""
    half = raster.CELL // 2
    start = _tops(spark, sf).select("area_id", (T("cx") * raster.CELL + half).alias("x"), (T("cy") * raster.CELL + half).alias("y"), T("h").alias("z"))
    return pointwise.kmeans_from(points(spark, sf), start).groupBy("area_id", "seg").agg(F.count(F.lit(1)).alias("n_points"))


@register("base_meanshift")
def base_meanshift(spark, sf):
    return pointwise.meanshift(points(spark, sf)).groupBy("area_id", "seg").agg(F.count(F.lit(1)).alias("n_points"))


@register("base_combined", S.query([*_TOPS, ("near", "SELECT p.area_id, p.pid, t.seed, (p.x - (t.cx * 500 + 250)) * (p.x - (t.cx * 500 + 250)) + (p.y - (t.cy * 500 + 250)) * (p.y - (t.cy * 500 + 250)) AS d2 FROM pts p JOIN tp t ON t.area_id = p.area_id"),
    ("best", "SELECT pid, seed FROM near WHERE d2 <= 16000000 QUALIFY row_number() OVER (PARTITION BY pid ORDER BY d2, seed) = 1")], "SELECT area_id, pid, seed::BIGINT AS seg FROM pts LEFT JOIN best USING (pid)"))
def base_combined(spark, sf):
    return pointwise.combined(points(spark, sf), _tops(spark, sf)).select("area_id", "pid", "seg")


# --- measures ---------------------------------------------------------------------------------------------------
_CANDS = [*_TREES, ("cands", "SELECT f.area_id, tree_id, seg, (f.x - t.x) * (f.x - t.x) + (f.y - t.y) * (f.y - t.y) AS d2, abs(f.height - t.height) AS dh FROM field f JOIN found t ON t.area_id = f.area_id WHERE d2 <= 2250000 AND abs(f.height - t.height) <= 3000")]
_MUTUAL = [*_CANDS, ("mutual", """SELECT * FROM cands QUALIFY row_number() OVER (PARTITION BY area_id, tree_id ORDER BY d2, dh, tree_id, seg) = 1 AND row_number() OVER (PARTITION BY area_id, seg ORDER BY d2, dh, tree_id, seg) = 1""")]
_RATE = [*_MUTUAL, ("rates", "SELECT area_id, count(*) AS n_field, count(m.seg) AS n_matched, count(m.seg)::DOUBLE / count(*) AS rate FROM field LEFT JOIN mutual m USING (area_id, tree_id) GROUP BY area_id")]


def _cands(spark, sf) -> DataFrame:
    return stage(spark, sf, "cands", lambda: evaluate.candidates(_found(spark, sf), _field_trees(spark, sf)))


def _mutual(spark, sf) -> DataFrame:
    return stage(spark, sf, "mutual", lambda: evaluate.match(_cands(spark, sf), "mutual"))


@register("match_candidates", S.query(_CANDS, "SELECT area_id, tree_id, seg, d2, dh FROM cands"))
def match_candidates(spark, sf):
    return _cands(spark, sf)


@register("match_mutual", S.query(_MUTUAL, "SELECT area_id, tree_id, seg, d2, dh FROM mutual"))
def match_mutual(spark, sf):
    return evaluate.match(_cands(spark, sf), "mutual")


@register("match_greedy")
def match_greedy(spark, sf):
    return evaluate.match(_cands(spark, sf))


@register("matching_rate", S.query(_RATE, "SELECT area_id, n_field, n_matched, rate FROM rates"))
def matching_rate(spark, sf):
    return evaluate.rate(_mutual(spark, sf), _field_trees(spark, sf))


@register("matching_rate_avg", S.query(_RATE, f"SELECT {rounded_sql('avg(rate)')} AS mean_rate, {rounded_sql('sum(n_matched) / sum(n_field)')} AS pooled_rate, count(*) AS n_areas FROM rates"))
def matching_rate_avg(spark, sf):
    return evaluate.average(matching_rate(spark, sf)).select(rounded("mean_rate").alias("mean_rate"), rounded("pooled_rate").alias("pooled_rate"), "n_areas")


@register("match_report", S.query([*_RATE, ("nf", "SELECT area_id, count(*) AS n_found FROM found GROUP BY 1"), ("er", "SELECT area_id, sqrt(avg(d2)) AS ex, sqrt(avg(dh * dh)) AS eh FROM mutual GROUP BY 1")], f"""
SELECT area_id, n_field, n_found, n_matched, rate, n_matched::DOUBLE / n_found AS precision, n_found - n_matched AS commission, n_field - n_matched AS omission,
       {rounded_sql('2.0 * n_matched / (n_field + n_found)')} AS f1, {rounded_sql('ex', 3)} AS rmse_xy, {rounded_sql('eh', 3)} AS rmse_h FROM rates LEFT JOIN nf USING (area_id) LEFT JOIN er USING (area_id)"""))
def match_report(spark, sf):
    r = evaluate.report(_mutual(spark, sf), _field_trees(spark, sf), _found(spark, sf))
    return r.withColumns({"f1": rounded("f1"), "rmse_xy": rounded("rmse_xy", 3), "rmse_h": rounded("rmse_h", 3)})


_NOISY = [*_TREES, ("given", """SELECT false AS noisy, area_id, tree_id, x, y, height FROM field UNION ALL
    SELECT true, area_id, tree_id, CASE WHEN tree_id % 10 = 0 THEN x + 5000 ELSE x END, y, CASE WHEN tree_id % 10 = 1 THEN height + 6000 ELSE height END FROM field WHERE tree_id % 10 <> 2"""),
    ("nc", "SELECT noisy, g.area_id, tree_id, seg, (g.x - t.x) * (g.x - t.x) + (g.y - t.y) * (g.y - t.y) AS d2, abs(g.height - t.height) AS dh FROM given g JOIN found t ON t.area_id = g.area_id WHERE d2 <= 2250000 AND abs(g.height - t.height) <= 3000"),
    ("nm", "SELECT noisy, area_id, tree_id, seg FROM nc QUALIFY row_number() OVER (PARTITION BY noisy, area_id, tree_id ORDER BY d2, dh, tree_id, seg) = 1 AND row_number() OVER (PARTITION BY noisy, area_id, seg ORDER BY d2, dh, tree_id, seg) = 1")]


@register("rate_noisy", S.query(_NOISY, "SELECT area_id, count(*) AS n_field, count(seg) AS n_matched, count(seg)::DOUBLE / count(*) AS rate, noisy FROM given LEFT JOIN nm USING (noisy, area_id, tree_id) GROUP BY area_id, noisy"))
def rate_noisy(spark, sf):
    """Clean against corrupted inventory."""
    out = None
    for noisy in (False, True):
        field = _field_trees(spark, sf, noisy)
        r = evaluate.rate(evaluate.match(evaluate.candidates(_found(spark, sf), field), "mutual"), field).withColumn("noisy", F.lit(noisy))
        out = r if out is None else out.unionByName(r)
    return out


_DENS = [*S.base(), ("ce", "SELECT area_id, floor(x / 1000.0) AS cx, floor(y / 1000.0) AS cy, count(*) AS n FROM pts GROUP BY ALL"), ("ad", "SELECT area_id, sum(n)::BIGINT AS n_points, count(*) AS n_cells, sum(n)::BIGINT / count(*) AS density FROM ce GROUP BY 1")]


@register("area_density", S.query(_DENS, f"SELECT area_id, n_points, n_cells, {rounded_sql('density')} AS density, CASE WHEN density >= (SELECT quantile_cont(density, 0.5) FROM ad) THEN 'high' ELSE 'low' END AS density_class FROM ad"))
def area_density(spark, sf):
    return evaluate.area_density(points(spark, sf)).withColumn("density", rounded("density"))


@register("point_purity", S.query([*S.trees("cone", "top"), ("c", "SELECT area_id, seg, tree_id, count(*) AS n FROM seg GROUP BY ALL"), ("s", "SELECT area_id, seg, max(n) AS top, sum(n)::BIGINT AS s FROM c GROUP BY ALL")], f"SELECT area_id, sum(s)::BIGINT AS n, {rounded_sql('sum(top) / sum(s)')} AS purity FROM s GROUP BY 1"))
def point_purity(spark, sf):
    return evaluate.point_agreement(segmented(spark, sf)).select("area_id", "n", rounded("purity").alias("purity"))


@register("point_pair_index")
def point_pair_index(spark, sf):
    return evaluate.point_agreement(segmented(spark, sf)).select("area_id", "n", rounded("pair_index").alias("pair_index"))


# --- methods that SQL can follow, side by side ------------------------------------------------------------------
_N = len(S.base())
_XY = "p.area_id = c.area_id AND c.cx = floor(p.x / 500.0) AND c.cy = floor(p.y / 500.0)"
_RATES = [*S.trees("cone", "top"), *_TOPS[_N:],
    ("near_v", "SELECT c.area_id, c.cx, c.cy, c.h, t.seed, t.h AS top, (c.cx - t.cx) * (c.cx - t.cx) + (c.cy - t.cy) * (c.cy - t.cy) AS d2 FROM chm c JOIN tp t ON t.area_id = c.area_id"),
    ("crown_v", "SELECT * FROM (SELECT * FROM near_v QUALIFY row_number() OVER (PARTITION BY area_id, cx, cy ORDER BY d2, seed) = 1) WHERE sqrt(d2::DOUBLE) * 500 <= 0.6 * top AND h >= 0.3 * top"),
    *_WS[len(_CHM):],
    ("crown_w", "SELECT area_id, cx, cy, root AS seed FROM cells JOIN wr USING (pid)"),
    ("near_c", "SELECT p.pid, t.seed, (p.x - (t.cx * 500 + 250)) * (p.x - (t.cx * 500 + 250)) + (p.y - (t.cy * 500 + 250)) * (p.y - (t.cy * 500 + 250)) AS d2 FROM pts p JOIN tp t ON t.area_id = p.area_id"),
    ("seed_c", "SELECT pid, seed FROM near_c WHERE d2 <= 16000000 QUALIFY row_number() OVER (PARTITION BY pid ORDER BY d2, seed) = 1"),
    ("lab", f"""SELECT 'two_phase' AS method, area_id, pid, x, y, z, seg FROM seg
     UNION ALL SELECT 'voronoi', p.area_id, p.pid, x, y, z, c.seed FROM pts p JOIN crown_v c ON {_XY}
     UNION ALL SELECT 'raster_watershed_plain', p.area_id, p.pid, x, y, z, c.seed FROM pts p JOIN crown_w c ON {_XY}
     UNION ALL SELECT 'combined', p.area_id, p.pid, x, y, z, c.seed FROM pts p JOIN seed_c c USING (pid)"""),
    ("mfound", "SELECT method, area_id, seg, arg_max(x, (z, -pid)) AS x, arg_max(y, (z, -pid)) AS y, max(z) AS height FROM lab GROUP BY ALL"),
    ("mc", "SELECT t.method, f.area_id, tree_id, seg, (f.x - t.x) * (f.x - t.x) + (f.y - t.y) * (f.y - t.y) AS d2, abs(f.height - t.height) AS dh FROM field f JOIN mfound t ON t.area_id = f.area_id WHERE d2 <= 2250000 AND abs(f.height - t.height) <= 3000"),
    ("mm", "SELECT method, area_id, tree_id, seg FROM mc QUALIFY row_number() OVER (PARTITION BY method, area_id, tree_id ORDER BY d2, dh, tree_id, seg) = 1 AND row_number() OVER (PARTITION BY method, area_id, seg ORDER BY d2, dh, tree_id, seg) = 1"),
    *_DENS[_N:],
    ("dc", "SELECT area_id, CASE WHEN density >= (SELECT quantile_cont(density, 0.5) FROM ad) THEN 'high' ELSE 'low' END AS density_class FROM ad"),
    ("mr", """SELECT method, area_id, n_field, coalesce(n_matched, 0) AS n_matched, n_found, coalesce(n_matched, 0)::DOUBLE / n_field AS rate, density_class FROM
      (SELECT area_id, count(*) AS n_field FROM field GROUP BY 1) JOIN (SELECT method, area_id, count(*) AS n_found FROM mfound GROUP BY ALL) USING (area_id)
      LEFT JOIN (SELECT method, area_id, count(*) AS n_matched FROM mm GROUP BY ALL) USING (method, area_id) JOIN dc USING (area_id)""")]
RATED = ("two_phase", "voronoi", "raster_watershed_plain", "combined")


def _rates(spark, sf, methods, mode: str, cloud: DataFrame, labelled, at: str = "top") -> DataFrame:
    field, out = materialise(_field_trees(spark, sf), "field"), None
    for m in methods:
        found = materialise(evaluate.trees(labelled(m), at), "found")
        r = evaluate.rate(evaluate.match(evaluate.candidates(found, field), mode), field).join(found.groupBy("area_id").agg(F.count(F.lit(1)).alias("n_found")), "area_id").withColumn("method", F.lit(m))
        out = r if out is None else out.unionByName(r)
    return out.join(evaluate.area_density(cloud).select("area_id", "density_class"), "area_id").select("method", "area_id", "n_field", "n_matched", "n_found", "rate", "density_class")


@register("rates_by_method", S.query(_RATES, "SELECT * FROM mr"))
def rates_by_method(spark, sf):
    """Rates of the methods that SQL can follow, matched by mutual best."""
    return stage(spark, sf, "rates", lambda: _rates(spark, sf, RATED, "mutual", points(spark, sf), lambda m: _method(spark, sf, m)))


@register("method_wins", S.query(_RATES, "SELECT method, count(*) FILTER (WHERE k = 1) AS wins FROM (SELECT method, rank() OVER (PARTITION BY area_id ORDER BY rate DESC) AS k FROM mr) GROUP BY method"))
def method_wins(spark, sf):
    return evaluate.wins(rates_by_method(spark, sf))


@register("ratio_next_best", S.query([*_RATES, ("m", "SELECT density_class, method, avg(rate) AS m FROM mr GROUP BY ALL")],
    f"SELECT density_class, {rounded_sql('max(m) FILTER (WHERE method = $$two_phase$$)')} AS own, {rounded_sql('max(m) FILTER (WHERE method <> $$two_phase$$)')} AS next_best, {rounded_sql('max(m) FILTER (WHERE method = $$two_phase$$) / max(m) FILTER (WHERE method <> $$two_phase$$)')} AS ratio FROM m GROUP BY 1"))
def ratio_next_best(spark, sf):
    r = evaluate.ratio_to_next(rates_by_method(spark, sf), "two_phase")
    return r.select("density_class", *[rounded(c).alias(c) for c in ("own", "next_best", "ratio")])


# --- the five compared methods ----------------------------------------------------------------------------------
#: Settings tried for the raster methods; the point method keeps published values, the two-phase method tunes itself.
GRIDS = {
    "grow": [{"th_seed": a, "th_crown": b} for a, b in ((0.45, 0.55), (0.3, 0.45), (0.6, 0.7))],
    "voronoi": [{"crown_factor": a, "exclusion": b} for a, b in ((0.6, 0.3), (0.4, 0.3), (0.2, 0.5))],
    "raster_watershed": [{"tolerance": t} for t in (500, 1000, 3000)],
}


def _raster(name: str, pts: DataFrame, model: DataFrame, seeds: DataFrame, **how) -> DataFrame:
    crowns = {"grow": lambda: raster.grow(model, seeds, **how), "voronoi": lambda: raster.voronoi(model, seeds, **how), "raster_watershed": lambda: raster.watershed(model, **how)}[name]()
    return raster.to_points(pts, crowns)


def compared(spark, sf, shape: str = "cone", dominant: str = "top", thin: int = 1) -> tuple[DataFrame, DataFrame]:
    """(rates, times) of the five methods on one forest: raster methods by the best of ``GRIDS``, whose search is their tuning time.

    Trees of all methods are placed at their top or bottom, whichever is the reliable side. Settings are tried on the tops or bottoms of cells, which give the same trees as all points.
    """

    def make() -> tuple[DataFrame, DataFrame]:
        pts, field, rows = points(spark, sf, shape), materialise(_field_trees(spark, sf), "field"), []
        if thin > 1:  # cut from the written cloud
            pts = stage(spark, sf, f"points {shape} {thin} 1", lambda whole=pts: fixtures.thinned(whole, thin))
        labels: dict[str, DataFrame] = {}

        def run(name: str, tuning_s: float, params: int, plan) -> None:
            planned, ran = evaluate.timed(lambda: labels.setdefault(name, materialise(plan().select("area_id", "pid", "x", "y", "z", "seg"), "labels")))
            rows.append((name, planned + ran, tuning_s, params))

        began = time.perf_counter()
        eps = materialise(tuning.pick_epsilon(pts).select("area_id", "eps"), "eps")
        run("two_phase", time.perf_counter() - began, 1, lambda: segment.find_trees(pts, dominant, eps))
        model = materialise(raster.chm(pts), "chm")
        seeds = materialise(raster.tops(model), "tops")
        crests = materialise(raster.folded(pts, dominant), "crests")
        for name, grid in GRIDS.items():
            best, _, spent = evaluate.grid_search(lambda name=name, **how: _raster(name, crests, model, seeds, **how), grid, field, dominant)
            run(name, spent, len(best) + 2, lambda name=name, best=best: _raster(name, pts, materialise(raster.chm(pts), "chm"), seeds, **best))
        run("topdown", 0.0, 5, lambda: pointwise.topdown(pts))
        rates = _rates(spark, sf, METHODS, "greedy", pts, labels.__getitem__, dominant)
        times = spark.createDataFrame(rows, "method string, seconds double, tuning_seconds double, user_parameters int")
        return materialise(rates, "rates"), materialise(times, "times")

    key = (spark.sparkContext.applicationId, sf, shape, dominant, thin)
    if key not in _COMPARED:
        _COMPARED[key] = make()
    return _COMPARED[key]


_COMPARED: dict[tuple, tuple[DataFrame, DataFrame]] = {}


@register("compare_methods")
def compare_methods(spark, sf):
    return compared(spark, sf)[0]


@register("compare_vase")
def compare_vase(spark, sf):
    """Crowns that join: bottoms are the reliable side."""
    return compared(spark, sf, "vase", "bottom")[0]


@register("compare_sparse")
def compare_sparse(spark, sf):
    """A quarter of the returns."""
    return compared(spark, sf, "vase", "bottom", 4)[0]


@register("compare_wins")
def compare_wins(spark, sf):
    """In how many areas each of the five is best, on three forests."""
    out = None
    for name, how in (("cone", {}), ("vase", {"shape": "vase", "dominant": "bottom"}), ("sparse vase", {"shape": "vase", "dominant": "bottom", "thin": 4})):
        rates = compared(spark, sf, **how)[0]
        part = evaluate.wins(rates).join(rates.groupBy("method").agg(rounded(F.avg("rate")).alias("mean_rate"), rounded(F.sum("n_matched") / F.sum("n_found")).alias("precision")), "method").select(F.lit(name).alias("forest"), "*")
        out = part if out is None else out.unionByName(part)
    return out


@register("compare_times")
def compare_times(spark, sf):
    """Seconds of each method over all areas; of tuning apart, and how many parameters a user sets."""
    return compared(spark, sf)[1]


@register("cost_counters")
def cost_counters(spark, sf):
    """Arcs, basins, pairs and clusters of each area: what the method's passes are made of."""
    b = based(spark, sf)
    arcs = near_pairs(b).groupBy("area_id").agg((F.count(F.lit(1)) / 2).cast("long").alias("arcs"))
    n = b.groupBy("area_id").agg(F.count(F.lit(1)).alias("points"), F.count_if(T("pid") == T("root")).alias("basins"))
    pairs = persist.crossing(near_pairs(b, carry=("f", "root"))).groupBy("area_id").agg(F.count(F.lit(1)).alias("pairs"))
    return n.join(arcs, "area_id").join(pairs, "area_id").join(clustered(spark, sf).groupBy("area_id").agg(F.count_distinct("cid").alias("clusters")), "area_id")


@register("understory")
def understory(spark, sf):
    """A four-metre tree under the rim of a tall one, by each method: regions, and whether some region is mostly the small tree's and holds most of it."""
    tall = [(0, i, (i % 7) * 150 + (i * 37) % 50 - 600, (i % 5) * 150 - 300, 8000 + 40 * i, 1) for i in range(300)]
    low = [(0, 1000 + i, 1500 + (i * 53) % 400, (i * 29) % 400 - 200, 600 + 17 * i, 2) for i in range(200)]
    pts = materialise(spark.createDataFrame(tall + low, "area_id int, pid long, x long, y long, z long, tree_id long"), "understory")
    model = materialise(raster.chm(pts), "chm")
    seeds = materialise(raster.tops(model), "tops")
    out = None
    for name in METHODS:
        lab = segment.find_trees(pts, "top", eps=500) if name == "two_phase" else pointwise.topdown(pts) if name == "topdown" else _raster(name, pts, model, seeds, **GRIDS[name][0])
        small, n = F.count_if((T("tree_id") == 2) & T("seg").isNotNull()), F.count_if(T("seg").isNotNull())
        seg = lab.groupBy("seg").agg(small.alias("small"), n.alias("n"))
        one = seg.agg(F.count_if(T("n") >= 20).alias("regions"), F.coalesce(F.max((T("small") * 2 > T("n")) & (T("small") > 100)), F.lit(False)).alias("small_apart"))
        part = one.select(F.lit(name).alias("method"), "*", F.lit(len(low)).alias("points_of_small"), F.lit(len(tall)).alias("points_of_tall"))
        out = part if out is None else out.unionByName(part)
    return out


@register("scaling")
def scaling(spark, sf):
    """Seconds of phase one on an eighth, a quarter, half and all of the returns, the radius scaled to the same mean degree; and of the pointer rounds beside one task an area."""
    rows, whole = [], points(spark, sf)
    for thin in (8, 4, 2, 1):
        pts = whole if thin == 1 else stage(spark, sf, f"points cone {thin} 1", lambda thin=thin: fixtures.thinned(whole, thin))
        n, radius = pts.count(), int(S.EPS * thin**0.5)
        planned, ran = evaluate.timed(lambda pts=pts, radius=radius: segment.phase1(pts, radius))
        rows.append((f"phase one, 1/{thin}", n, planned + ran))
    parents = materialise(basins.Landscape(whole, epsilons(spark, sf), pairs=False, parents=True).points.select("area_id", "pid", "parent"), "parents")
    n = parents.count()
    for name, chase in (("pointers in one task an area", basins.chase_by_area), ("pointers in rounds", lambda p: basins.chase(p, small=0))):
        planned, ran = evaluate.timed(lambda chase=chase: chase(parents))
        rows.append((name, n, planned + ran))
    return spark.createDataFrame(rows, "what string, n long, seconds double")


@register("three_trees")
def three_trees(spark, sf):
    """How many regions each side and their intersection have, per planting group of the vase-shaped forest: three bottoms, one crown, three trees."""
    s = segmented(spark, sf, "vase", "bottom").where("not tiny")
    return s.groupBy("area_id", "grp").agg(F.count_distinct("tree_id").alias("true_trees"), F.count_distinct("up").alias("up"), F.count_distinct("down").alias("down"), F.count_distinct("seg").alias("final"))


@register("dominant_choice")
def dominant_choice(spark, sf):
    """Two shapes by two choices: regions, rate and precision."""
    out, field = None, _field_trees(spark, sf)
    for shape in ("cone", "vase"):
        for dom in ("top", "bottom"):
            found = evaluate.trees(segmented(spark, sf, shape, dom), dom)
            m = evaluate.match(evaluate.candidates(found, field), "mutual")
            part = evaluate.report(m, field, found).agg(F.sum("n_found").alias("regions"), F.sum("n_matched").alias("matched"), rounded(F.avg("rate")).alias("mean_rate"), rounded(F.sum("n_matched") / F.sum("n_found")).alias("precision")).select(F.lit(shape).alias("shape"), F.lit(dom).alias("dominant"), "*")
            out = part if out is None else out.unionByName(part)
    return out


for _name, _make in (("sparse_parts", fixtures.part_forest), ("sparse_customers", fixtures.customer_forest)):

    @register(_name)
    def sparse(spark, sf, name=_name, make=_make):
        """The whole method on forests of many small trees, where the walk has to climb."""
        pts = stage(spark, sf, name, lambda: make(spark, sf))
        eps = stage(spark, sf, f"{name} eps", lambda: tuning.pick_epsilon(pts))
        found = stage(spark, sf, f"{name} trees", lambda: segment.find_trees(pts, "top", eps.select("area_id", "eps")))
        n = found.groupBy("area_id").agg(F.count(F.lit(1)).alias("n_points"), F.count_distinct("cid").alias("clusters"), F.count_distinct("seg").alias("segments"))
        return eps.select("area_id", "eps", rounded("valence").alias("valence"), "converged").join(n, "area_id")


for _name, _make in (("cloud_orders", fixtures.orders_cloud), ("cloud_events", fixtures.events_cloud), ("cloud_embeddings", fixtures.embedding_cloud)):

    @register(_name)
    def other_cloud(spark, sf, make=_make, name=_name):
        """Clouds that are no forests, through the whole method with a radius from the walk."""
        pts = stage(spark, sf, name, lambda: make(spark, sf).select("area_id", "pid", "x", "y", "z"))
        return segment.find_trees(pts, "top").groupBy("seg").agg(F.count(F.lit(1)).alias("n"))
