"""Parameters from the data: the neighbourhood radius, the cylinders, the two thetas."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from treebasin.operators import tiles
from treebasin.operators.graph import planar, valence
from treebasin.operators.grid import near_pairs

#: First radius and step in millimetres, accepted mean degrees, and the two thetas.
START, STEP, LOW, HIGH = 500, 250, 50.0, 150.0
THETA_DOMINANT, THETA_OTHER, THETA_CLUSTER = 0.1, 0.7, 0.7


def epsilon_ladder(pts: DataFrame, rungs: int = 4, step: int = STEP, anchors: int | None = None) -> DataFrame:
    """(area_id, rung, eps, arcs2, valence) for all radii of the walk from one neighbour search at the largest.

    A pair's distance names the first rung that has it; counts per rung are summed up the ladder. With ``anchors``, only
    about so many points, chosen by a hash, look for neighbours among all: the mean degree stays unbiased.
    """
    n = pts.groupBy("area_id").agg(F.count(F.lit(1)).alias("n"))
    wide = pts.select("area_id", "pid", "x", "y", "z").withColumn("r", F.lit(rungs * step).cast("long"))
    if anchors is not None:
        share = anchors / max(1, pts.count())
        chosen = F.pmod(F.xxhash64("pid", F.lit(5)), F.lit(1 << 20)) < int(share * (1 << 20)) + 1
        pairs = near_pairs(wide.withColumn("anchor", chosen), carry=("anchor",)).where("p_anchor")
        n = pts.where(chosen).groupBy("area_id").agg(F.count(F.lit(1)).alias("n"))
        rung = (F.floor(F.sqrt(F.col("d2").cast("double")) / step) + 1).cast("int")
        counts = pairs.groupBy("area_id", rung.alias("rung")).agg(F.count(F.lit(1)).alias("c"))
    else:
        counts = tiles.rungs(wide, step).groupBy("area_id", "rung").agg(F.sum("c").alias("c"))
    grid = n.withColumn("rung", F.explode(F.sequence(F.lit(1), F.lit(rungs))))
    order = W.partitionBy("area_id").orderBy("rung").rowsBetween(W.unboundedPreceding, 0)
    full = grid.join(counts, ["area_id", "rung"], "left").withColumn("arcs2", F.sum(F.coalesce("c", F.lit(0))).over(order).cast("long"))
    return full.select("area_id", "rung", (F.col("rung") * step).cast("long").alias("eps"), "arcs2", (F.col("arcs2") / F.col("n")).alias("valence"))


def walk(ladder: DataFrame, start: int = START, step: int = STEP, lo: float = LOW, hi: float = HIGH) -> DataFrame:
    """(area_id, eps, valence, converged, decided): where the walk from ``start`` ends on a ladder.

    Mean degrees do not fall with the radius, so going up ends at the first rung of at least ``lo``, going down at the last of
    at most ``hi``. If that rung lies beyond the band, the walk would flip: the nearer of the two rungs to the band's
    middle is taken and not called converged. Undecided: the ladder ends too low.
    """
    s = start // step
    mid = (lo + hi) / 2
    steps = ladder.groupBy("area_id").agg(F.map_from_entries(F.collect_list(F.struct("rung", "valence"))).alias("v"), F.min(F.when((F.col("rung") > s) & (F.col("valence") >= lo), F.col("rung"))).alias("up"), F.max(F.when((F.col("rung") < s) & (F.col("valence") <= hi), F.col("rung"))).alias("down"))
    at = lambda c: F.element_at("v", c)
    here = at(F.lit(s))
    nearer = lambda a, b: F.when(F.abs(at(a) - mid) <= F.abs(at(b) - mid), a).otherwise(b)
    up, down = F.col("up"), F.col("down")
    rung = (
        F.when(here.between(lo, hi), F.lit(s))
        .when(here > hi, F.when(down.isNull(), F.lit(1)).when(at(down) >= lo, down).otherwise(nearer(down, down + 1)))
        .otherwise(F.when(up.isNull(), F.lit(None)).when(at(up) <= hi, up).otherwise(nearer(up - 1, up)))
    )
    out = steps.withColumn("rung", rung.cast("int")).withColumn("valence", at(F.col("rung")))
    return out.select("area_id", (F.col("rung") * step).cast("long").alias("eps"), "valence", F.coalesce(F.col("valence").between(lo, hi), F.lit(False)).alias("converged"), F.col("rung").isNotNull().alias("decided"))


def pick_epsilon(pts: DataFrame, rungs: int = 4, **band) -> DataFrame:
    """(area_id, eps, valence, converged). Areas whose ladder ends too low get one twice as long, they alone.

    An area with too few points for the band never gets there: its ladder ends where the radius spans the area, not converged.
    """
    from treebasin.session import materialise

    out, left = None, pts
    wide = F.greatest(F.max("x") - F.min("x"), F.max("y") - F.min("y"))
    while True:
        ladder = materialise(epsilon_ladder(left, rungs), "ladder")
        spans = left.groupBy("area_id").agg((wide * 2 < rungs * STEP).alias("whole"))
        got = materialise(walk(ladder, **band).join(spans, "area_id"), "eps")
        ends = ladder.where(F.col("rung") == rungs).select("area_id", F.col("eps").alias("last"), F.col("valence").alias("most"))
        part = got.where("decided or whole").join(ends, "area_id").select("area_id", F.when(F.col("decided"), F.col("eps")).otherwise(F.col("last")).alias("eps"), F.when(F.col("decided"), F.col("valence")).otherwise(F.col("most")).alias("valence"), (F.col("decided") & F.col("converged")).alias("converged"))
        out = part if out is None else out.unionByName(part)
        open_ = got.where("not decided and not whole").select("area_id")
        if open_.isEmpty():
            return out
        left, rungs = left.join(F.broadcast(open_), "area_id"), rungs * 2


def walk_literally(pts: DataFrame, start: int = START, step: int = STEP, lo: float = LOW, hi: float = HIGH, max_steps: int = 20) -> DataFrame:
    """(area_id, eps, valence, converged, steps) by building the graph anew at each radius, as a check on the ladder."""
    spark = pts.sparkSession
    at = {r[0]: start for r in pts.select("area_id").distinct().collect()}  # areas, not points
    seen: dict[int, dict[int, float]] = {a: {} for a in at}
    done: dict[int, tuple] = {}
    for k in range(max_steps):
        todo = {a: e for a, e in at.items() if a not in done}
        if not todo:
            break
        eps = spark.createDataFrame(list(todo.items()), "area_id int, eps long")
        for r in valence(pts.join(F.broadcast(eps.select("area_id")), "area_id"), eps).collect():
            a, e, v = r["area_id"], todo[r["area_id"]], r["valence"]
            seen[a][e] = v
            to = e if lo <= v <= hi else e - step if v > hi else e + step
            if to == e or to < step:
                done[a] = (a, e, v, lo <= v <= hi, k + 1)
            elif to in seen[a]:
                best = min((to, e), key=lambda x: (abs(seen[a][x] - (lo + hi) / 2), x))
                done[a] = (a, best, seen[a][best], False, k + 1)
            at[a] = to
    done |= {a: (a, e, seen[a].get(e), False, max_steps) for a, e in at.items() if a not in done}
    return spark.createDataFrame([tuple(x) for x in done.values()], "area_id int, eps long, valence double, converged boolean, steps int")


def cylinders(pts: DataFrame) -> DataFrame:
    """(area_id, cid, r, h): radius as in phase one, height half of the cluster's highest point."""
    return pts.groupBy("area_id", "cid").agg(F.max("r").alias("r"), F.expr("max(z) div 2").alias("h"), F.count(F.lit(1)).alias("n_points"))


def thetas(dominant: str) -> tuple[float, float]:
    """(theta of the bottoms' segmentation, theta of the tops'): light for the dominant one, strong for the other."""
    if dominant not in ("top", "bottom"):
        raise ValueError("dominant is 'top' or 'bottom'")
    return (THETA_OTHER, THETA_DOMINANT) if dominant == "top" else (THETA_DOMINANT, THETA_OTHER)


__all__ = ["cylinders", "epsilon_ladder", "pick_epsilon", "planar", "thetas", "walk", "walk_literally"]
