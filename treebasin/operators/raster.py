"""Raster methods: the canopy height model and three ways to cut it into crowns."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.functions.columns import cell
from treebasin.operators import basins, persist
from treebasin.operators.nearest import nearest
from treebasin.operators.segment import relabel
from treebasin.operators.unions import SMALL, Union
from treebasin.session import discard, materialise

CELL = 500
#: Number of a cell: 24 bits for each coordinate, so map coordinates of thousands of kilometres fit.
CELL_ID = "(area_id * 281474976710656L + (cx + 8388608L) * 16777216L + (cy + 8388608L))"


def _offsets(n: int, centre: bool = False):
    return F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in range(-n, n + 1) for j in range(-n, n + 1) if centre or i or j])


def _around(cells: DataFrame, n: int, centre: bool = False) -> DataFrame:
    """Each cell's height told to the cells around it: (area_id, cx, cy, h) by the receiving cell."""
    spread = cells.select("area_id", F.col("cx").alias("sx"), F.col("cy").alias("sy"), F.col("h").alias("sh"), F.explode(_offsets(n, centre)).alias("o"))
    return spread.select("area_id", (F.col("sx") + F.col("o.i")).alias("cx"), (F.col("sy") + F.col("o.j")).alias("cy"), "sx", "sy", "sh")


def chm(pts: DataFrame, side: int = CELL, fill: bool = True, smooth: int = 0) -> DataFrame:
    """(area_id, cx, cy, h): highest return per cell; gaps with three known neighbours or more take their mean, optional means of 3 x 3."""
    base = pts.groupBy("area_id", cell("x", F.lit(side)).alias("cx"), cell("y", F.lit(side)).alias("cy")).agg(F.max("z").alias("h"))
    if fill:
        told = _around(base, 1).groupBy("area_id", "cx", "cy").agg(F.floor(F.avg("sh") + 0.5).cast("long").alias("h"), F.count(F.lit(1)).alias("n")).where("n >= 3")
        base = base.unionByName(told.join(base, ["area_id", "cx", "cy"], "left_anti").select("area_id", "cx", "cy", "h"))
    for _ in range(smooth):
        base = _around(base, 1, True).join(base.select("area_id", "cx", "cy"), ["area_id", "cx", "cy"]).groupBy("area_id", "cx", "cy").agg(F.floor(F.avg("sh") + 0.5).cast("long").alias("h"))
    return base


def tops(model: DataFrame, window: int = 2, min_h: int = 2000) -> DataFrame:
    """(area_id, cx, cy, h, seed): cells that are the highest within ``window`` cells and high enough; equals go to the smaller cell."""
    high = model.where(F.col("h") >= min_h)
    beaten = _around(high, window).join(high, ["area_id", "cx", "cy"]).where("sh > h OR (sh = h AND (sx < cx OR (sx = cx AND sy < cy)))").select("area_id", "cx", "cy").distinct()
    return high.join(beaten, ["area_id", "cx", "cy"], "left_anti").withColumn("seed", F.expr(CELL_ID))


_PLACED = "area_id is not null AND cx is not null AND cy is not null"
#: Cells with their crown.
_CROWNS = pa.schema([("area_id", pa.int32()), *[(n, pa.int64()) for n in ("cx", "cy", "seed")]])


def _most(model: DataFrame) -> int:
    """Cells of the largest area."""
    return model.groupBy("area_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0


def _longs(df: DataFrame, *names: str) -> DataFrame:
    return df.select(F.col("area_id").cast("int").alias("area_id"), *[F.col(n).cast("long").alias(n) for n in names])


def _crowned(area: int, cx: np.ndarray, cy: np.ndarray, seed: np.ndarray) -> pa.Table:
    return pa.table([pa.array(np.full(len(cx), area), pa.int32()), *map(pa.array, (cx, cy, seed))], schema=_CROWNS)


def _grow_area(th_seed: float, th_crown: float, max_radius: int):
    """All rounds of :func:`grow` on one area's cells and seeds."""

    def run(key: tuple, cells: pa.Table, seeds: pa.Table) -> pa.Table:
        if not seeds.num_rows:
            return _CROWNS.empty_table()
        sx, sy, top, seed = (seeds[n].to_numpy() for n in ("cx", "cy", "h", "seed"))
        cx, cy, h = (np.concatenate((s, cells[n].to_numpy())) for n, s in (("cx", sx), ("cy", sy), ("h", top)))
        wide = int(cy.max() - cy.min()) + 3
        code = (cx - cx.min() + 1) * wide + cy - cy.min() + 1
        code, first = np.unique(code, return_index=True)  # a seed stands before the model's cell
        cx, cy, h, own = cx[first], cy[first], h[first], np.where(first < len(sx), first, -1)
        edges = []
        for step in (1, -1, wide, -wide):
            at = np.minimum(np.searchsorted(code, code + step), len(code) - 1)
            here = np.flatnonzero(code[at] == code + step)
            edges.append((here, at[here]))
        src, dst = (np.concatenate(e) for e in zip(*edges, strict=True))
        while True:
            has = np.flatnonzero(own >= 0)
            mean = np.bincount(own[has], h[has], len(seed)) / np.bincount(own[has], minlength=len(seed))
            open_ = np.flatnonzero((own[src] >= 0) & (own[dst] < 0))
            k, c = own[src[open_]], dst[open_]
            ok = (h[c] >= th_seed * top[k]) & (h[c] >= th_crown * mean[k]) & (h[c] <= 1.05 * top[k]) & (np.maximum(np.abs(cx[c] - sx[k]), np.abs(cy[c] - sy[k])) < max_radius)
            k, c = k[ok], c[ok]
            if not len(c):
                break
            order = np.lexsort((seed[k], -top[k], c))
            c, at = np.unique(c[order], return_index=True)
            own[c] = k[order][at]
        return _crowned(key[0].as_py(), cx[has], cy[has], seed[own[has]])

    return run


def grow(model: DataFrame, seeds: DataFrame, th_seed: float = 0.45, th_crown: float = 0.55, max_radius: int = 10, small: int = SMALL) -> DataFrame:
    """(area_id, cx, cy, seed): crowns grown from seeds over 4-neighbours.

    A cell joins if it is higher than a share of the seed and of the crown's mean, not above the seed by more than a twentieth,
    and near enough. Contested cells go to the higher seed. The crown's mean is renewed once a round. If no area has more than ``small`` cells, by
    count, each is worked off by one task, with the same result.
    """
    if _most(model) <= small:
        pair = _longs(model, "cx", "cy", "h").groupBy("area_id").cogroup(_longs(seeds, "cx", "cy", "h", "seed").groupBy("area_id"))
        return pair.applyInArrow(_grow_area(th_seed, th_crown, max_radius), "area_id int, cx long, cy long, seed long")
    grown = materialise(seeds.select("area_id", "cx", "cy", "h", "seed", F.col("h").alias("top"), F.col("cx").alias("x0"), F.col("cy").alias("y0")), "crowns")
    steps = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i, j in ((1, 0), (-1, 0), (0, 1), (0, -1))])
    for _ in range((2 * max_radius) ** 2):  # a crown has fewer cells than that, and grows by one at least each round
        mean = grown.groupBy("seed").agg(F.avg("h").alias("mean"))
        edge = grown.join(mean, "seed").select("area_id", "seed", "top", "x0", "y0", "mean", "cx", "cy", F.explode(steps).alias("o"))
        edge = edge.withColumn("cx", F.col("cx") + F.col("o.i")).withColumn("cy", F.col("cy") + F.col("o.j")).drop("o")
        met = edge.join(model, ["area_id", "cx", "cy"]).join(grown.select("area_id", "cx", "cy"), ["area_id", "cx", "cy"], "left_anti")
        ok = met.where((F.col("h") >= th_seed * F.col("top")) & (F.col("h") >= th_crown * F.col("mean")) & (F.col("h") <= 1.05 * F.col("top")) & (F.greatest(F.abs(F.col("cx") - F.col("x0")), F.abs(F.col("cy") - F.col("y0"))) < max_radius))
        new = ok.groupBy("area_id", "cx", "cy").agg(F.min(F.struct((-F.col("top")).alias("t"), "seed", "h", "top", "x0", "y0")).alias("m")).select("area_id", "cx", "cy", *[F.col(f"m.{c}").alias(c) for c in ("h", "seed", "top", "x0", "y0")])
        new = materialise(new, "grown")
        if new.isEmpty():
            return grown.select("area_id", "cx", "cy", "seed")
        after = materialise(grown.unionByName(new), "crowns")
        discard(grown)
        grown = after
    raise RuntimeError("crowns did not stop growing")


def _voronoi_area(crown_factor: float, exclusion: float, side: int):
    """:func:`voronoi` on one area's cells and seeds."""

    def run(key: tuple, cells: pa.Table, seeds: pa.Table) -> pa.Table:
        if not seeds.num_rows or not cells.num_rows:
            return _CROWNS.empty_table()
        sx, sy, top, seed = (c.to_numpy() for c in seeds.sort_by("seed").select(["cx", "cy", "h", "seed"]).columns)
        cx, cy, h = (cells[n].to_numpy() for n in ("cx", "cy", "h"))
        p, q, d2 = nearest(cx, cy, sx, sy, 8, int(crown_factor * int(top.max())) // side + 1)
        first = np.flatnonzero(np.append(True, p[1:] != p[:-1])) if len(p) else p  # of equally near seeds the smallest
        p, q, d2 = p[first], q[first], d2[first]
        ok = (np.sqrt(d2.astype("float64")) * side <= crown_factor * top[q]) & (h[p] >= exclusion * top[q])
        return _crowned(key[0].as_py(), cx[p[ok]], cy[p[ok]], seed[q[ok]])

    return run


def voronoi(model: DataFrame, seeds: DataFrame, crown_factor: float = 0.6, exclusion: float = 0.3, side: int = CELL, small: int = SMALL) -> DataFrame:
    """(area_id, cx, cy, seed): each cell to its nearest seed, if within a share of the seed's height and not too low.

    If no area has more than ``small`` cells, by count, each is worked off by one task. Otherwise seeds are met within 3 x 3 buckets of cells, as wide as the crown of
    the highest seed may reach, with the same result.
    """
    if _most(model) <= small:
        pair = _longs(model.where(_PLACED), "cx", "cy", "h").groupBy("area_id").cogroup(_longs(seeds, "cx", "cy", "h", "seed").groupBy("area_id"))
        return pair.applyInArrow(_voronoi_area(crown_factor, exclusion, side), "area_id int, cx long, cy long, seed long")
    highest = seeds.agg(F.max("h")).first()[0] or 0
    bucket = int(crown_factor * highest) // side + 1
    s = seeds.select("area_id", F.col("cx").alias("x0"), F.col("cy").alias("y0"), F.col("h").alias("top"), "seed", F.expr(f"floor(cx / {bucket})").alias("bx"), F.expr(f"floor(cy / {bucket})").alias("by"), F.explode(_offsets(1, True)).alias("o"))
    s = s.withColumn("bx", F.col("bx") + F.col("o.i")).withColumn("by", F.col("by") + F.col("o.j")).drop("o")
    m = model.withColumn("bx", F.expr(f"floor(cx / {bucket})")).withColumn("by", F.expr(f"floor(cy / {bucket})"))
    d2 = F.expr("(cx - x0) * (cx - x0) + (cy - y0) * (cy - y0)")
    best = m.join(s, ["area_id", "bx", "by"]).groupBy("area_id", "cx", "cy", "h").agg(F.min(F.struct(d2.alias("d2"), "seed", "top")).alias("n"))
    near = (F.sqrt(F.col("n.d2").cast("double")) * side <= crown_factor * F.col("n.top")) & (F.col("h") >= exclusion * F.col("n.top"))
    return best.where(near).select("area_id", "cx", "cy", F.col("n.seed").alias("seed"))


def _lowest(a: np.ndarray, b: np.ndarray, saddle: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Basin pairs a < b of n basins, each once, with their lowest edge."""
    apart = a != b
    code = (np.minimum(a, b) * n + np.maximum(a, b))[apart]
    code, at = np.unique(code, return_inverse=True)
    low = np.full(len(code), np.inf)
    np.minimum.at(low, at, saddle[apart])
    return code // n, code % n, low


def _watershed_area(tolerance: int | None):
    """:func:`watershed` on one area's cells: descent, false minima of flat places, shallow basins, each as in the joins."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        cx, cy, h = (table[n].to_numpy() for n in ("cx", "cy", "h"))
        order = np.lexsort((cy, cx))  # by the cells' numbers
        cx, cy, f = cx[order], cy[order], -h[order].astype("float64")
        wide = int(cy.max() - cy.min()) + 3
        code = (cx - cx.min() + 1) * wide + cy - cy.min() + 1
        to, slope, arcs = np.arange(len(code)), np.full(len(code), -1.0), []
        for i, j in ((-1, -1), (-1, 0), (-1, 1), (0, -1), (0, 1), (1, -1), (1, 0), (1, 1)):
            step = i * wide + j
            q = np.minimum(np.searchsorted(code, code + step), len(code) - 1)
            p = np.flatnonzero(code[q] == code + step)
            q = q[p]
            if step > 0:
                arcs.append((p, q))
            low = (f[q] < f[p]) | ((f[q] == f[p]) & (q < p))
            p, q = p[low], q[low]
            s = (f[p] - f[q]) / (np.sqrt(float(i * i + j * j)) * 1000)
            old = to[p]
            ok = (s > slope[p]) | ((s == slope[p]) & ((f[q] < f[old]) | ((f[q] == f[old]) & (q < old))))
            to[p[ok]], slope[p[ok]] = q[ok], s[ok]
        while not np.array_equal(after := to[to], to):
            to = after
        root = to
        if tolerance is not None:
            minima = np.flatnonzero(root == np.arange(len(root)))
            minima = minima[np.lexsort((minima, f[minima]))]  # the lowest first
            n, depth = len(minima), f[minima]
            place = np.empty(len(root), "int64")
            place[minima] = np.arange(n)
            basin = place[root]
            p, q = (np.concatenate(c) for c in zip(*arcs, strict=True))
            a, b, saddle = _lowest(basin[p], basin[q], np.maximum(f[p], f[q]), n)
            moves = np.arange(n)
            while (zero := saddle == depth[b]).any():  # of a pair, b is the higher minimum
                up = np.arange(n)
                np.minimum.at(up, b[zero], a[zero])
                while not np.array_equal(after := up[up], up):
                    up = after
                moves = up[moves]
                a, b, saddle = _lowest(up[a], up[b], saddle, n)
            sets, shallow = Union(n), saddle - depth[b] < tolerance
            sets.link(a[shallow], b[shallow])
            root = minima[sets.parent[moves[basin]]]
        area = key[0].as_py()
        return _crowned(area, cx, cy, (area << 48) + ((cx[root] + 8388608) << 24) + (cy[root] + 8388608))

    return run


def watershed(model: DataFrame, min_h: int = 2000, tolerance: int | None = None, small: int = SMALL) -> DataFrame:
    """(area_id, cx, cy, seed): watershed of the turned-over model on 8-neighbours; basins less deep than ``tolerance`` join.

    If no area has more than ``small`` cells, by count, each is worked off by one task instead of joins and rounds, with the same result.
    """
    if _most(model) <= small:
        high = _longs(model.where(F.col("h") >= min_h).where(_PLACED), "cx", "cy", "h")
        return high.groupBy("area_id").applyInArrow(_watershed_area(tolerance), "area_id int, cx long, cy long, seed long")
    cells = materialise(model.where(F.col("h") >= min_h).withColumn("pid", F.expr(CELL_ID)).withColumn("f", (-F.col("h")).cast("double")), "cells")
    told = _around(cells, 1)

    def arcs(nodes: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
        keep = ["area_id", "cx", "cy", "pid", "f", *extra]
        a = nodes.select("area_id", "cx", "cy", *[F.col(c).alias(f"p_{c}") for c in ("f", *extra)], F.col("pid").alias("p"))
        b = told.join(nodes.select(*keep).withColumnsRenamed({"cx": "sx", "cy": "sy"}), ["area_id", "sx", "sy"])
        b = b.select("area_id", "cx", "cy", "sx", "sy", *[F.col(c).alias(f"q_{c}") for c in ("f", *extra)], F.col("pid").alias("q"))
        met = a.join(b, ["area_id", "cx", "cy"])
        return met.withColumn("d2", F.expr("(cx - sx) * (cx - sx) + (cy - sy) * (cy - sy)")).withColumn("dz", F.lit(0))

    roots = basins.chase(basins.descent(cells, arcs(cells)))
    based = materialise(cells.join(roots, "pid"), "cell-basins")
    if tolerance is None:
        return based.select("area_id", "cx", "cy", F.col("root").alias("seed"))
    minima = based.where("pid = root").select("root", "f")
    scored, minima, moves = persist.premerge(persist.crossing(arcs(based, ("root",))), minima)
    merged = persist.merge(scored.where(F.col("persistence") < tolerance), minima)
    return based.select("area_id", "cx", "cy", "pid").join(relabel(based.select("pid", "root"), moves, merged), "pid").select("area_id", "cx", "cy", F.col("label").alias("seed"))


def folded(pts: DataFrame, at: str = "top", side: int = CELL) -> DataFrame:
    """(area_id, pid, x, y, z, high, n): of each cell the point that is its top or bottom, the height of the top, and the number of points.

    Crowns consist of whole cells, so trees of these rows are those of all points (:func:`treebasin.operators.evaluate.trees`).
    """
    one, pid = F.struct("pid", "x", "y", "z"), F.col("pid")
    pick = {"top": lambda: F.max_by(one, F.struct("z", -pid)), "bottom": lambda: F.min_by(one, F.struct("z", pid))}[at]()
    cells = pts.groupBy("area_id", cell("x", F.lit(side)).alias("cx"), cell("y", F.lit(side)).alias("cy")).agg(pick.alias("one"), F.max("z").alias("high"), F.count(F.lit(1)).alias("n"))
    return cells.select("area_id", "one.*", "high", "n")


def to_points(pts: DataFrame, crowns: DataFrame, side: int = CELL) -> DataFrame:
    """Points with the seg of their cell (null outside crowns)."""
    celled = pts.withColumn("cx", cell("x", F.lit(side))).withColumn("cy", cell("y", F.lit(side)))
    return celled.join(crowns.withColumnRenamed("seed", "seg"), ["area_id", "cx", "cy"], "left").drop("cx", "cy")
