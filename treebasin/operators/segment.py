"""The two phases: clusters in the plane, then single trees by intersecting two height segmentations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.operators import basins, persist, tiles, tuning
from treebasin.session import materialise


def relabel(labels: DataFrame, moves: DataFrame | None, merged: DataFrame) -> DataFrame:
    """(pid, label): root, then where flat places moved it, then what it was merged into."""
    if moves is not None:
        labels = labels.join(moves, "root").select("pid", F.col("to").alias("root"))
    return labels.join(merged, "root").select("pid", "label")


def density_basins(pts: DataFrame, eps: int | DataFrame, metric: str = "plane") -> DataFrame:
    """Points with r, f and root: the watershed of the density field."""
    return materialise(basins.Landscape(pts, eps, metric, pairs=False).rooted(), "basins")


def cluster_pairs(based: DataFrame, merge_flat: bool = True) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """Scored basin pairs of phase one, the minima, and moves of flat places."""
    tops = materialise(based.where("pid = root").select("root", "f"), "minima")
    return score_pairs(tiles.crossings(based, (("f", "root"),)).drop("side"), tops, merge_flat)


def score_pairs(pairs: DataFrame, tops: DataFrame, merge_flat: bool = True) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """The same of basin pairs and minima that are at hand."""
    if not merge_flat:
        return materialise(persist.score(pairs, tops), "pairs"), tops, None
    return persist.premerge(pairs, tops)


def phase1(pts: DataFrame, eps: int | DataFrame, theta: float = tuning.THETA_CLUSTER, mode: str = "threshold", literal: bool = False, metric: str = "plane") -> DataFrame:
    """Points with r and cid, the cluster's surviving minimum; all of the cloud's columns come back, the height too."""
    field = basins.Landscape(pts, eps, metric)
    minima = materialise(field.minima(), "minima")
    scored, tops, moves = score_pairs(field.crossings(), minima, not literal)
    marked = persist.cut(scored, theta, literal=literal)
    if mode == "threshold":
        merged = persist.merge(marked.where("passes"), tops)
    else:
        limit = F.col("lo") + (F.col("hi") - F.col("lo")) * theta
        merged = persist.merge_sequential(marked.withColumn("limit", limit), tops, mode)
    labels = relabel(minima.select(F.col("root").alias("pid"), "root"), moves, merged)
    return field.labelled(materialise(labels.withColumnRenamed("pid", "root"), "labels"), "cid")


def connected_clusters(pts: DataFrame, eps: int | DataFrame) -> DataFrame:
    """Phase one left out: clusters are what the planar graph connects."""
    from treebasin.operators.components import connected_components
    from treebasin.operators.graph import with_radius

    pts = with_radius(pts, eps)
    comps = connected_components(tiles.links(pts))
    return pts.join(comps, pts["pid"] == comps["node"], "left").withColumn("cid", F.coalesce("component", "pid")).drop("node", "component")


def side_fields(inverse: str = "reciprocal") -> tuple:
    """The two height fields: low at bottoms, low at tops."""
    z = F.col("z").cast("double")
    return z, (F.try_divide(F.lit(1.0), z) if inverse == "reciprocal" else -z)


def descend_both(pts: DataFrame) -> DataFrame:
    """(pid, up_root, down_root) from one neighbour search; node numbers are 2 pid for bottoms, 2 pid + 1 for tops."""
    roots = basins.descend(pts, ("up", "down"), "space", ("cid",), True)
    return roots.select("pid", (F.col("root_0") * 2).alias("up_root"), (F.col("root_1") * 2 + 1).alias("down_root"))


def height_fields(clustered: DataFrame, inverse: str = "reciprocal") -> DataFrame:
    """Points of clusters with h and both fields."""
    params = tuning.cylinders(clustered).select("area_id", "cid", "h")
    up, down = side_fields(inverse)
    return materialise(clustered.join(params, ["area_id", "cid"]).withColumn("up", up).withColumn("down", down), "fields")


def height_basins(clustered: DataFrame, inverse: str = "reciprocal") -> DataFrame:
    """Points of clusters with h, both fields and both roots (node numbers)."""
    pts = height_fields(clustered, inverse)
    return materialise(pts.join(descend_both(pts), "pid"), "height-basins")


SIDE_KEYS = ("area_id", "cid", "side")


def side_pairs(based: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Crossing pairs of both sides from one neighbour search, and the minima of both."""
    tops = based.select("pid", F.inline(F.array(*[F.struct(F.lit(k).alias("side"), F.col(f"{side}_root").alias("root"), F.col(side).alias("f")) for k, side in enumerate(("up", "down"))]))).where("root = 2 * pid + side").select("root", "f")
    pairs = tiles.crossings(based, (("up", "up_root"), ("down", "down_root")), ("cid",), True)
    return pairs, materialise(tops, "minima")


def sides(clustered: DataFrame, theta_up: float, theta_down: float, inverse: str = "reciprocal", norm: str = "minmax", literal: bool = False) -> DataFrame:
    """Points with labels up and down: the two simplified segmentations of each cluster, in the same jobs."""
    field = basins.Heights(height_fields(clustered, inverse))
    minima = materialise(field.minima(), "minima")
    pairs = field.crossings()
    scored, tops, moves = (materialise(persist.score(pairs, minima), "pairs"), minima, None) if literal else persist.premerge(pairs, minima, SIDE_KEYS)
    theta = F.when(F.col("side") == 0, F.lit(float(theta_up))).otherwise(F.lit(float(theta_down)))
    marked = persist.cut(scored.withColumn("theta", theta), "theta", SIDE_KEYS, "pairs", True, norm, literal)
    merged = persist.merge(marked.where("passes"), tops)
    labels = relabel(minima.select(F.col("root").alias("pid"), "root"), moves, merged)
    return field.labelled(materialise(labels.withColumnRenamed("pid", "root"), "labels"))


def intersect(labelled: DataFrame) -> DataFrame:
    """Adds seg: points with the same pair of labels form one tree, named by its smallest point."""
    keys = ["area_id", "cid", "up", "down"]
    first = labelled.groupBy(*keys).agg(F.min("pid").alias("seg"), F.count(F.lit(1)).alias("seg_points"))
    return labelled.join(first, keys)


def split_parts(segmented: DataFrame) -> DataFrame:
    """Adds part: the connected pieces of each segment, for those who want segments connected in space."""
    from treebasin.operators.components import connected_components

    comps = connected_components(tiles.links(segmented, ("seg",), True))
    return segmented.join(comps, F.col("pid") == F.col("node"), "left").withColumn("part", F.coalesce("component", "pid")).drop("node", "component")


def find_trees(
    pts: DataFrame, dominant: str = "top", eps: int | DataFrame | None = None, theta_cluster: float = tuning.THETA_CLUSTER, mode: str = "threshold", inverse: str = "reciprocal",
    skip_clusters: bool = False, only: str | None = None, simplify: bool = True, min_points: int = 20,
) -> DataFrame:
    """The whole method: one label per point, for all areas in the same jobs.

    The one choice of the user is ``dominant``: whether tops or bottoms tell trees apart. All else follows from the
    data unless given. Points at or below the ground are left out. ``skip_clusters``, ``only`` ('up' or
    'down') and ``simplify=False`` switch parts off for comparison. Adds r, cid, up, down, seg, seg_points and tiny (fewer than ``min_points``; never dropped).
    """
    pts = pts.where("z > 0")
    eps = tuning.pick_epsilon(pts).select("area_id", "eps") if eps is None else eps
    clustered = connected_clusters(pts, eps) if skip_clusters else phase1(pts, eps, theta_cluster, mode)
    up, down = tuning.thetas(dominant) if simplify else (0.0, 0.0)
    if only == "up":
        down = 1.0
    elif only == "down":
        up = 1.0
    out = intersect(sides(materialise(clustered, "clusters"), up, down, inverse))
    return out.withColumn("tiny", F.col("seg_points") < min_points)
