"""Neighbour search within a radius as an equi-join on grid cells."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.functions.columns import cell, near_cells


def near_pairs(pts: DataFrame, keys: Sequence[str] = ("area_id",), carry: Sequence[str] = (), strict: bool = True, tall: bool = False) -> DataFrame:
    """Ordered pairs (p, q), p <> q, of points of one key group whose distance in the plane is below the radius.

    ``pts`` has pid, x, y, z, the radius ``r`` (the same within a key group) and with ``tall`` a height ``h``; then
    ``abs(dz) <= h`` is asked too. Not ``strict``: the radius itself counts. Each point is met in its own cell of side r by
    the points of the nine cells around, so candidates are about three times the hits. Returns keys, p, q, d2,
    dz, r and p_*, q_* of the carried columns. Pairs are meant to be aggregated at once, never stored.
    """
    keys = list(keys)
    tall_cols = ["h"] if tall else []
    left = pts.select(*keys, "r", *tall_cols, F.col("pid").alias("p"), F.col("x").alias("px"), F.col("y").alias("py"), F.col("z").alias("pz"), cell("x", "r").alias("cx"), cell("y", "r").alias("cy"), *[F.col(c).alias(f"p_{c}") for c in carry])
    right = pts.select(*keys, F.col("pid").alias("q"), F.col("x").alias("qx"), F.col("y").alias("qy"), F.col("z").alias("qz"), cell("x", "r").alias("ox"), cell("y", "r").alias("oy"), *[F.col(c).alias(f"q_{c}") for c in carry], F.explode(near_cells()).alias("o"))
    right = right.withColumn("cx", F.col("ox") + F.col("o.i")).withColumn("cy", F.col("oy") + F.col("o.j")).drop("ox", "oy", "o")
    d2 = F.expr("(px - qx) * (px - qx) + (py - qy) * (py - qy)")
    rr = F.col("r") * F.col("r")
    met = left.join(right, [*keys, "cx", "cy"]).where((F.col("p") != F.col("q")) & (d2 < rr if strict else d2 <= rr))
    if tall:
        met = met.where(F.abs(F.col("pz") - F.col("qz")) <= F.col("h"))
    return met.select(*keys, "p", "q", d2.alias("d2"), (F.col("pz") - F.col("qz")).alias("dz"), "r", *[f"p_{c}" for c in carry], *[f"q_{c}" for c in carry])


def brute_pairs(pts: DataFrame, keys: Sequence[str] = ("area_id",), strict: bool = True) -> DataFrame:
    """The same pairs by comparing every two points of a key group; for small fixtures."""
    a = pts.select(*keys, "r", F.col("pid").alias("p"), F.col("x").alias("px"), F.col("y").alias("py"))
    b = pts.select(*keys, F.col("pid").alias("q"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    d2 = F.expr("(px - qx) * (px - qx) + (py - qy) * (py - qy)")
    rr = F.col("r") * F.col("r")
    return a.join(b, list(keys)).where((F.col("p") != F.col("q")) & (d2 < rr if strict else d2 <= rr)).select(*keys, "p", "q", d2.alias("d2"))


def brute_digest(pts: DataFrame, band: int = 4) -> DataFrame:
    """(area_id, pid, n, sum_q, sum_d2) of the points with neighbours: :func:`brute_pairs`, counted and summed, for large clouds.

    Every two points of a band of ``band`` radii in y, with a radius more on both sides, are compared in blocks, with neither cells nor sorting. Pairs stay
    in the band. A band runs across its whole area, so the work grows with an area's length and with the square of its width.
    """
    high = F.col("r") * band
    strip = lambda by: F.floor((F.col("y") + by) / high).cast("long")
    longs = [F.col(c).cast("long").alias(c) for c in ("pid", "x", "y", "r")]
    dealt = pts.where("area_id is not null and x is not null and y is not null").select("area_id", *longs).withColumn("_b", F.explode(F.sequence(strip(-F.col("r")), strip(F.col("r"))))).withColumn("home", strip(F.lit(0)) == F.col("_b"))
    names = ("area_id", "pid", "n", "sum_q", "sum_d2")
    fields = pa.schema([("area_id", pa.int32()), *[(n, pa.int64()) for n in names[1:]]])

    def run(key: tuple, table: pa.Table) -> pa.Table:
        pid, x, y, home = (table[n].to_numpy() for n in ("pid", "x", "y", "home"))
        rr = int(table["r"][0].as_py()) ** 2
        x, y = x - x.min(), y - y.min()
        if max(x.max(), y.max()) < 1 << 15:  # the sum of two squares fits
            x, y = x.astype("int32"), y.astype("int32")
        home, got, step = np.flatnonzero(home), [], max(1, (1 << 17) // len(x))
        for k in range(0, len(home), step):
            p = home[k : k + step]
            d2 = x[p][:, None] - x
            d2 *= d2
            dy = y[p][:, None] - y
            dy *= dy
            d2 += dy
            at = np.flatnonzero((d2 < rr).ravel())
            row, q = np.divmod(at, len(x))
            apart = pid[p[row]] != pid[q]
            row, q, d2 = row[apart], q[apart], d2.ravel()[at[apart]].astype("int64")
            if len(row):
                first = np.flatnonzero(np.diff(row, prepend=-1))
                got.append((pid[p[row[first]]], np.diff(np.append(first, len(row))), np.add.reduceat(pid[q], first), np.add.reduceat(d2, first)))
        if not got:
            return fields.empty_table()
        columns = [np.concatenate(c) for c in zip(*got, strict=True)]
        return pa.table([pa.array(np.full(len(columns[0]), key[0].as_py()), pa.int32()), *columns], schema=fields)

    return dealt.groupBy("area_id", "_b").applyInArrow(run, ", ".join(["area_id int", *[f"{n} long" for n in names[1:]]]))
