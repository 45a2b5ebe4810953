"""Neighbour passes on square tiles with a halo: pairs are met and folded inside one tile and never leave it.

Same pairs as :func:`treebasin.operators.grid.near_pairs`, which sends each point to nine cells and makes a row of each
pair. A tile's side is ``SIDE`` radii, so a point goes to (1 + 2 / SIDE)^2 = 1.13 tiles on average, and what comes out has
one row a point (:func:`density_sums`, :func:`steepest`), one a basin pair and tile (:func:`crossings`) or one a rung and
tile (:func:`rungs`). Within a tile, candidates are taken in blocks of about ``BLOCK``. A tuned radius has at most 150
neighbours on average, which makes about 50,000 points a tile of even density. Tiles with more than ``CROWD`` points are counted
first and cut into sub-tiles with halos of their own, down to ``SIDE / 16`` radii.
Points with a null coordinate have no neighbours.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, GroupedData
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, IntegerType, LongType, StructField, StructType

#: Side of a tile in radii, and candidates worked on at once.
SIDE, BLOCK = 32, 1 << 16
#: Points from which a tile is cut further. There are at most as many such tiles as points divided by this, which bounds the broadcast.
CROWD = 100_000
#: Side in radii of the tiles of passes that meet every pair once, and candidates up to which their pairs are kept instead of found again.
WIDE, KEEP = 128, 1 << 24
#: Costs of topographic distance that count as equal, in micrometres.
NEAR = 1e-6


class Tile:
    """The points of one tile, sorted by grid cell; ``home`` marks those that are not halo."""

    def __init__(self, table: pa.Table) -> None:
        self.columns = {n: table[n].to_numpy() for n in table.column_names}
        self.r = int(self.columns["r"][0])
        cx, cy = self.columns["x"] // self.r, self.columns["y"] // self.r
        cx, cy = cx - cx.min() + 1, cy - cy.min() + 1
        self.wide = int(cy.max()) + 2
        code = cx * self.wide + cy
        order = np.argsort(code, kind="stable")
        self.columns = {n: c[order] for n, c in self.columns.items()}
        self.code = code[order]
        self.home = np.flatnonzero(self.columns["home"])

    def __getitem__(self, name: str) -> np.ndarray:
        return self.columns[name]

    def pairs(self, strict: bool, same: Sequence[str], tall: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(p, q, d2) in blocks: positions of home points, ascending, and of their neighbours. A point's pairs share a block."""
        row = np.arange(-1, 2) * self.wide
        at = self.code[self.home][:, None] + row
        lo, hi = np.searchsorted(self.code, at - 1), np.searchsorted(self.code, at + 1, side="right")
        width = (hi - lo).sum(axis=1)
        total = np.cumsum(width)
        x, y = self["x"] - self["x"].min(), self["y"] - self["y"].min()
        # candidates are less than two radii apart in each direction, so their squares fit the shorter type
        if self.r < 1 << 14 and max(x.max(), y.max()) < 1 << 31:
            x, y = x.astype("int32"), y.astype("int32")
        rr, first = self.r * self.r, 0
        while first < len(self.home):
            done = total[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(total, done + BLOCK, side="right")))
            n = (hi[first:last] - lo[first:last]).ravel()
            q = np.repeat(lo[first:last].ravel() - (np.cumsum(n) - n), n)
            q += np.arange(len(q))
            here, wide = self.home[first:last], width[first:last]
            d2 = np.repeat(x[here], wide)
            d2 -= x[q]
            d2 *= d2
            dy = np.repeat(y[here], wide)
            dy -= y[q]
            dy *= dy
            d2 += dy
            ok = np.flatnonzero(d2 < rr if strict else d2 <= rr)
            p, q, d2 = np.repeat(here, wide)[ok], q[ok], d2[ok]
            ok = p != q
            for name in same:
                ok &= self[name][p] == self[name][q]
            if tall:
                ok &= np.abs(self["z"][p] - self["z"][q]) <= self["h"][p]
            yield p[ok], q[ok], d2[ok].astype("int64")
            first = last

    def length(self, p: np.ndarray, q: np.ndarray, d2: np.ndarray, metric: str) -> np.ndarray:
        """Arc length in millimetres, in the plane or in space."""
        return np.sqrt((d2 if metric == "plane" else d2 + (self["z"][p] - self["z"][q]) ** 2).astype("float64"))


def _starts(*sorted_keys: np.ndarray) -> np.ndarray:
    """Where a new group begins in rows that are sorted by the keys."""
    new = np.zeros(len(sorted_keys[0]), dtype=bool)
    new[:1] = True
    for k in sorted_keys:
        new[1:] |= k[1:] != k[:-1]
    return np.flatnonzero(new)


class Bands:
    """Points sorted by bands half a radius high and along them, so that every pair is met once; ``order`` sorts columns alike."""

    def __init__(self, x: np.ndarray, y: np.ndarray, r: int) -> None:
        x, y = x - x.min() + r, y - y.min()
        high, self.r = (r + 1) // 2, r
        span = int(x.max()) + r + 1
        band = y // high
        key = band * span + x
        self.order = np.argsort(key, kind="stable")
        x, y, band, key = x[self.order], y[self.order], band[self.order], key[self.order]
        lo, hi = [np.arange(1, len(x) + 1)], [np.searchsorted(key, key + r, side="right")]
        for up in (1, 2):
            gap = (band + up) * high - y
            reach = np.minimum(r, np.sqrt(np.maximum(r * r - gap * gap, 0).astype("float64")).astype("int64") + 1)
            lo.append(np.searchsorted(key, key + up * span - reach))
            hi.append(np.searchsorted(key, key + up * span + reach, side="right"))
        self.lo, self.n = np.stack(lo, axis=1), np.stack(hi, axis=1) - np.stack(lo, axis=1)
        self.total = np.cumsum(self.n.sum(axis=1))
        # candidates are less than two radii apart in each direction, so their squares fit the shorter type
        small = r < 1 << 14 and max(x.max(), y.max()) < 1 << 31
        self.x, self.y = (c.astype("int32") if small else c for c in (x, y))

    def _found(self, strict: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        rr, first = self.r * self.r, 0
        while first < len(self.x):
            done = self.total[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(self.total, done + BLOCK, side="right")))
            n = self.n[first:last].ravel()
            q = np.repeat(self.lo[first:last].ravel() - (np.cumsum(n) - n), n)
            q += np.arange(len(q))
            wide = self.n[first:last].sum(axis=1)
            d2 = np.repeat(self.x[first:last], wide)
            d2 -= self.x[q]
            d2 *= d2
            dy = np.repeat(self.y[first:last], wide)
            dy -= self.y[q]
            dy *= dy
            d2 += dy
            ok = np.flatnonzero(d2 < rr if strict else d2 <= rr)
            if len(ok):
                yield np.repeat(np.arange(first, last), wide)[ok], q[ok], d2[ok]
            first = last

    def pairs(self, strict: bool = True, only: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None) -> Callable[[], Iterable[tuple[np.ndarray, np.ndarray, np.ndarray]]]:
        """Gives (p, q, d2) in blocks, positions in sorted order, each time it is called; those that ``only`` tells."""

        def found() -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
            for p, q, d2 in self._found(strict):
                if only is not None:
                    ok = np.flatnonzero(only(p, q))
                    p, q, d2 = p[ok], q[ok], d2[ok]
                yield p, q, d2

        if len(self.total) and self.total[-1] > KEEP:
            return found
        kept = list(found())
        return lambda: kept


def _tile(c: Column, wide: int | None = None) -> Column:
    """Number of the tile at a coordinate."""
    side = F.col("r") * (wide or SIDE)
    return ((c - F.pmod(c, side)) / side).cast("long")


def _span(c: str, wide: int | None = None, halo: int = 1) -> Column:
    """Numbers of the tiles that hold a point, as its own or in their halo."""
    return F.explode(F.sequence(_tile(F.col(c) - F.col("r") * halo, wide), _tile(F.col(c) + F.col("r") * halo, wide)))


def touched(pts: DataFrame) -> DataFrame:
    """(area_id, _tx, _ty): tiles that hold any of the points."""
    return pts.select("area_id", "r", "y", _span("x").alias("_tx")).select("area_id", "_tx", _span("y").alias("_ty")).distinct()


def _dealt(pts: DataFrame, carry: Sequence[str], only: DataFrame | None = None, wide: int | None = None, halo: int = 1) -> GroupedData:
    """``pts`` (area_id, pid, x, y, z, r, the same within an area, and the carried columns) dealt to tiles or those of ``only``, with a halo of so many radii.

    ``home``: 1 for the tile's own points. ``ring``: 1 for those that are within one radius of it, so that all neighbours' neighbours are there with a halo of three.
    """
    side = wide or SIDE
    longs = [F.col(c).cast("long").alias(c) for c in ("pid", "x", "y", "z", "r")]
    here = pts.where("area_id is not null and x is not null and y is not null")
    dealt = here.select("area_id", *longs, *carry, _tile(F.col("x"), wide).alias("_hx"), _tile(F.col("y"), wide).alias("_hy"))
    dealt = dealt.withColumn("_tx", _span("x", wide, halo)).withColumn("_ty", _span("y", wide, halo))
    if only is not None:
        dealt = dealt.join(only, ["area_id", "_tx", "_ty"], "left_semi")
    most = max(1, side // 2)
    crowded = here.groupBy("area_id", _tile(F.col("x"), wide).alias("_tx"), _tile(F.col("y"), wide).alias("_ty")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > CROWD)
    crowded = crowded.select("area_id", "_tx", "_ty", F.least(F.ceil(F.sqrt(F.col("n") / CROWD)), F.lit(most)).alias("_k"))
    dealt = dealt.join(F.broadcast(crowded), ["area_id", "_tx", "_ty"], "left").withColumn("_k", F.coalesce("_k", F.lit(1)))

    def sub(c: str, t: str, by: str = "0") -> Column:
        return F.expr(f"greatest(0L, least(_k - 1L, cast(floor(({c} + {by} - {t} * r * {side}) * _k / (r * {side})) as long)))")

    for c, t, own, cut in (("x", "_tx", "_ox", "_sx"), ("y", "_ty", "_oy", "_sy")):
        dealt = dealt.withColumn(own, sub(c, t)).withColumn(cut, F.explode(F.sequence(sub(c, t, f"-{halo} * r"), sub(c, t, f"{halo} * r"))))
    dealt = dealt.withColumn("home", F.expr("_tx = _hx AND _ty = _hy AND _sx = _ox AND _sy = _oy").cast("byte"))
    if halo > 1:
        near = [F.col(t).between(_tile(F.col(c) - F.col("r"), wide), _tile(F.col(c) + F.col("r"), wide)) & F.col(cut).between(sub(c, t, "-r"), sub(c, t, "r")) for c, t, cut in (("x", "_tx", "_sx"), ("y", "_ty", "_sy"))]
        dealt = dealt.withColumn("ring", (near[0] & near[1]).cast("byte"))
    return dealt.drop("_hx", "_hy", "_ox", "_oy", "_k").groupBy("area_id", "_tx", "_ty", "_sx", "_sy")


def _on_tiles(pts: DataFrame, carry: Sequence[str], work: Callable[[Tile], Iterator[dict]], schema: str, only: DataFrame | None = None) -> DataFrame:
    """Deals ``pts`` (area_id, pid, x, y, z, r, the same within an area, and the carried columns) to tiles and runs ``work`` on each, or on those of ``only``."""
    fields = pa.schema([(n, {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "boolean": pa.bool_()}[t]) for n, t in (f.split() for f in schema.split(", "))])

    def run(key: tuple, table: pa.Table) -> pa.Table:
        area = key[0].as_py()
        got = []
        for part in work(Tile(table.drop_columns(["area_id", "_tx", "_ty", "_sx", "_sy"]))):
            n = len(next(iter(part.values())))
            part = {"area_id": np.full(n, area)} | part
            got.append(pa.table([pa.array(part[f.name], f.type) for f in fields], schema=fields))
        return pa.concat_tables(got) if got else fields.empty_table()

    return _dealt(pts, carry, only).applyInArrow(run, schema)


def rungs(pts: DataFrame, step: int) -> DataFrame:
    """(area_id, rung, c): ordered pairs below the radius by the first rung of the ladder that has them, partial by tile."""
    fields = pa.schema([("area_id", pa.int32()), ("rung", pa.int32()), ("c", pa.int64())])

    def run(key: tuple, table: pa.Table) -> pa.Table:
        bands = Bands(table["x"].to_numpy(), table["y"].to_numpy(), table["r"][0].as_py())
        home = table["home"].to_numpy()[bands.order]
        count = np.zeros(0)
        for p, q, d2 in bands.pairs()():
            more = np.bincount((np.sqrt(d2.astype("float64")) / step).astype("int64") + 1, home[p] + home[q], len(count))
            more[: len(count)] += count
            count = more
        at = np.flatnonzero(count)
        return pa.table([pa.array(np.full(len(at), key[0].as_py()), pa.int32()), pa.array(at, pa.int32()), pa.array(count[at].astype("int64"))], schema=fields)

    return _dealt(pts, (), None, WIDE).applyInArrow(run, "area_id int, rung int, c long")


def _aggregated(code: np.ndarray, low: np.ndarray, high: np.ndarray, n: np.ndarray) -> tuple:
    """Rows of equal codes as one: least ``low``, largest ``high``, sum of ``n``."""
    order = np.argsort(code, kind="stable")
    code = code[order]
    at = _starts(code)
    if not len(at):
        return code, low, high, n
    return code[at], np.minimum.reduceat(low[order], at), np.maximum.reduceat(high[order], at), np.add.reduceat(n[order], at)


def _steepest_of(pairs: Iterable[tuple], f: np.ndarray, pid: np.ndarray, length: Callable) -> np.ndarray:
    """Position of each point's steepest lower neighbour, or its own; every pair is met once."""
    best, tied = np.full(len(pid), -np.inf), []
    for p, q, d2 in pairs:
        fp, fq = f[p], f[q]
        up = fp < fq
        equal = np.flatnonzero(fp == fq)
        up[equal] = pid[p[equal]] < pid[q[equal]]
        hi, lo = np.where(up, q, p), np.where(up, p, q)
        ln = length(p, q, d2)
        flat = np.flatnonzero(ln == 0)
        ln[flat] = 1.0
        slope = np.abs(fp - fq) / ln
        slope[flat] = 0.0
        np.maximum.at(best, hi, slope)
        k = np.flatnonzero(slope >= best[hi])
        tied.append((hi[k], lo[k], slope[k]))
    parent = np.arange(len(pid))
    if tied:
        hi, lo, slope = (np.concatenate(c) for c in zip(*tied, strict=True))
        k = slope == best[hi]
        hi, lo = hi[k], lo[k]
        order = np.lexsort((pid[lo], f[lo], hi))
        at = order[_starts(hi[order])]
        parent[hi[at]] = lo[at]
    return parent


def _end_of(parent: np.ndarray, sure: np.ndarray) -> np.ndarray:
    """Where descents lead, up to the first point that is not ``sure``."""
    end = np.where(sure, parent, np.arange(len(parent)))
    while not np.array_equal(after := end[end], end):
        end = after
    return end


def _edges_of(pairs: Iterable[tuple], end: np.ndarray, f: np.ndarray, pid: np.ndarray, home: np.ndarray, sure: np.ndarray) -> tuple:
    """(a, b, a_done, b_done, saddle_min, saddle_max, n_edges) between different ends, of the pairs whose smaller point is at home; empty if there are none."""
    parts, n = [], len(pid)
    for p, q, _ in pairs:
        cross = np.flatnonzero(end[p] != end[q])
        p, q = p[cross], q[cross]
        once = home[np.where(pid[p] < pid[q], p, q)]
        p, q = p[once], q[once]
        e = np.maximum(f[p], f[q])
        parts.append(_aggregated(np.minimum(end[p], end[q]) * n + np.maximum(end[p], end[q]), e, e, np.ones(len(p), dtype="int64")))
    if not parts:
        return ()
    code, low, high, edges = _aggregated(*(np.concatenate(c) for c in zip(*parts, strict=True)))
    a, b = code // n, code % n
    return pid[a], pid[b], sure[a], sure[b], low, high, edges


def _stacked(parts: list[pa.Table], schema: pa.Schema, names: Sequence[str], more: Sequence[tuple]) -> pa.Table:
    """Tables below each other, with nulls for the columns that one has not."""
    types = {IntegerType(): pa.int32(), LongType(): pa.int64(), DoubleType(): pa.float64(), BooleanType(): pa.bool_()}
    target = pa.schema([*[schema.field(c).with_nullable(True) for c in names], *[pa.field(c, types[t]) for c, t in more]])
    return pa.concat_tables([pa.table([t[c.name].cast(c.type) if c.name in t.column_names else pa.nulls(t.num_rows, c.type) for c in target], schema=target) for t in parts])


def landscape(pts: DataFrame, metric: str = "plane", pairs: bool = True, parents: bool = False) -> DataFrame:
    """Density, steepest descent and edges between basins from one pass: rows of points, and rows of edges (``a`` is not null).

    A point has all its columns, f (mean distance to its neighbours in micrometres by ``metric``; a lone point gets r), and ``to``, where steepest descent in the plane leads as far as
    this tile knows: with ``done`` a minimum, otherwise a point whose own row leads on. With ``parents``, its steepest lower neighbour or itself too. Edges (area_id, a, b,
    a_done, b_done, saddle_min, saddle_max, n_edges) are between such ends and partial by tile; two ends may still lead to one minimum.
    The halo is three radii wide: neighbours of the tile's points descend right if their neighbours' densities are.
    """
    own = [f for f in pts.schema if f.name not in ("area_id", "pid", "x", "y", "z", "r")]
    plain = [StructField("area_id", pts.schema["area_id"].dataType), *[StructField(n, LongType()) for n in ("pid", "x", "y", "z", "r")], *[StructField(f.name, f.dataType) for f in own]]
    found = [("f", DoubleType()), ("to", LongType()), ("done", BooleanType()), *([("parent", LongType())] if parents else [])]
    edge = [("a", LongType()), ("b", LongType()), ("a_done", BooleanType()), ("b_done", BooleanType()), ("saddle_min", DoubleType()), ("saddle_max", DoubleType()), ("n_edges", LongType())]
    schema = StructType([*plain, *[StructField(n, t) for n, t in (*found, *edge)]])
    names = [f.name for f in plain]

    def run(key: tuple, table: pa.Table) -> pa.Table:
        column = lambda n: table[n].to_numpy()[bands.order]
        r = table["r"][0].as_py()
        bands = Bands(table["x"].to_numpy(), table["y"].to_numpy(), r)
        met = bands.pairs()
        pid, z, home, sure = column("pid"), column("z") if metric != "plane" else None, column("home") == 1, column("ring") == 1
        n = len(pid)

        total, count = np.zeros(n), np.zeros(n, dtype="int64")
        for p, q, d2 in met():
            um = np.floor(np.sqrt((d2 if metric == "plane" else d2 + (z[p] - z[q]) ** 2).astype("float64")) * 1000 + 0.5)
            for c in (p, q):
                total += np.bincount(c, um, n)
                count += np.bincount(c, minlength=n)
        f = np.where(count > 0, total / np.maximum(count, 1), r * 1000.0)

        parent = _steepest_of(met(), f, pid, lambda p, q, d2: np.sqrt(d2.astype("float64")) * 1000)
        end = _end_of(parent, sure)

        mine = np.flatnonzero(home)
        rows = table.select(names).take(pa.array(bands.order[mine]))
        more = {"f": f[mine], "to": pid[end[mine]], "done": sure[end[mine]]} | ({"parent": pid[parent[mine]]} if parents else {})
        out = [pa.table([*rows.columns, *map(pa.array, more.values())], names=[*names, *more])]
        got = _edges_of(met() if pairs else (), end, f, pid, home, sure)
        if got:
            area = pa.array(np.full(len(got[0]), key[0].as_py()), table["area_id"].type)
            out.append(pa.table([area, *map(pa.array, got)], names=["area_id", *[c for c, _ in edge]]))
        return _stacked(out, table.schema, names, (*found, *edge))

    return _dealt(pts, [f.name for f in own], None, WIDE, 3).applyInArrow(run, schema)


def height_landscape(pts: DataFrame, fields: Sequence[str]) -> DataFrame:
    """Steepest descent by each field and edges between basins in the cylinder graph from one pass: rows of points, and rows of edges (``a`` is not null).

    ``pts`` has cid, h and the fields. A point has all its columns and, for each field, ``to_k`` and ``done_k`` as in :func:`landscape`. Edges (area_id, cid, side, a, b, a_done, b_done,
    saddle_min, saddle_max, n_edges) are between such ends. Fields are known beforehand, so a halo of two radii is enough.
    """
    own = [f for f in pts.schema if f.name not in ("area_id", "pid", "x", "y", "z", "r")]
    plain = [StructField("area_id", pts.schema["area_id"].dataType), *[StructField(n, LongType()) for n in ("pid", "x", "y", "z", "r")], *[StructField(f.name, f.dataType) for f in own]]
    found = [c for k in range(len(fields)) for c in ((f"to_{k}", LongType()), (f"done_{k}", BooleanType()))]
    edge = [("side", IntegerType()), ("a", LongType()), ("b", LongType()), ("a_done", BooleanType()), ("b_done", BooleanType()), ("saddle_min", DoubleType()), ("saddle_max", DoubleType()), ("n_edges", LongType())]
    schema = StructType([*plain, *[StructField(n, t) for n, t in (*found, *edge)]])
    names = [f.name for f in plain]

    def run(key: tuple, table: pa.Table) -> pa.Table:
        column = lambda n: table[n].to_numpy()[bands.order]
        bands = Bands(table["x"].to_numpy(), table["y"].to_numpy(), table["r"][0].as_py())
        pid, z, cid, h, home, sure = column("pid"), column("z"), column("cid"), column("h"), column("home") == 1, column("ring") == 1
        met = bands.pairs(False, lambda p, q: (cid[p] == cid[q]) & (np.abs(z[p] - z[q]) <= h[p]))
        mine, more, edges, by_pid = np.flatnonzero(home), {}, [], np.argsort(pid)
        for k, name in enumerate(fields):
            f = column(name)
            end = _end_of(_steepest_of(met(), f, pid, lambda p, q, d2: np.sqrt((d2 + (z[p] - z[q]) ** 2).astype("float64")) * 1000), sure)
            more |= {f"to_{k}": pid[end[mine]], f"done_{k}": sure[end[mine]]}
            got = _edges_of(met(), end, f, pid, home, sure)
            if got:
                n = len(got[0])
                at = np.searchsorted(pid[by_pid], got[0])
                head = [pa.array(np.full(n, key[0].as_py()), table["area_id"].type), pa.array(cid[by_pid[at]], table["cid"].type), pa.array(np.full(n, k), pa.int32())]
                edges.append(pa.table([*head, *map(pa.array, got)], names=["area_id", "cid", *[c for c, _ in edge]]))
        rows = table.select(names).take(pa.array(bands.order[mine]))
        rows = pa.table([*rows.columns, *map(pa.array, more.values())], names=[*names, *more])
        return _stacked([rows, *edges], table.schema, names, (*found, *edge))

    return _dealt(pts, [f.name for f in own], None, WIDE, 2).applyInArrow(run, schema)


def both_graphs(pts: DataFrame, eps: int) -> DataFrame:
    """(area_id, shared, n, s): pairs p < q closer than ``eps`` in the plane, their number and sum of p, partial by tile; ``shared`` (0 or 1): also in each other's cylinder.

    ``pts`` has cid, h, and the cylinders' radius as r, the same within an area. A pair is known by its two points, so set operations on the two graphs' pairs are counts here.
    """
    reach = pts.withColumn("near", F.col("r").cast("long")).withColumn("r", F.greatest(F.col("r"), F.lit(eps)).cast("long"))

    def work(t: Tile):
        pid, got = t["pid"], np.zeros((2, 2), dtype="int64")
        near = int(t["near"][0])
        for p, q, d2 in t.pairs(False, (), False):
            once = (d2 < eps * eps) & (pid[p] < pid[q])
            p, q, d2 = p[once], q[once], d2[once]
            both = (d2 <= near * near) & (t["cid"][p] == t["cid"][q]) & (np.abs(t["z"][p] - t["z"][q]) <= t["h"][p])
            for k, some in enumerate((~both, both)):
                got[k] += (np.count_nonzero(some), pid[p[some]].sum())
        at = np.flatnonzero(got[:, 0])
        yield {"shared": at, "n": got[at, 0], "s": got[at, 1]}

    return _on_tiles(reach, ("cid", "h", "near"), work, "area_id int, shared int, n long, s long")


def density_sums(pts: DataFrame, metric: str = "plane") -> DataFrame:
    """(pid, f) of points with neighbours: mean distance to them in micrometres."""

    def work(t: Tile):
        for p, q, d2 in t.pairs(True, (), False):
            if len(p):
                um = np.floor(t.length(p, q, d2, metric) * 1000 + 0.5).astype("int64")
                at = _starts(p)
                yield {"pid": t["pid"][p[at]], "f": np.add.reduceat(um, at) / np.diff(np.append(at, len(p)))}

    return _on_tiles(pts, (), work, "pid long, f double")


def _reduce(left: dict, by: str, keys: Sequence[tuple[str, Callable]]) -> dict:
    """Of the rows of each group (sorted by ``by``), those with the best first key, of these the best second, and so on."""
    for key, best in keys:
        at = _starts(left[by])
        if len(at) == len(left[by]):
            break
        keep = left[key] == np.repeat(best.reduceat(left[key], at), np.diff(np.append(at, len(left[by]))))
        left = {n: c[keep] for n, c in left.items()}
    return left


def _falling(t: Tile, p: np.ndarray, q: np.ndarray, d2: np.ndarray, field: str, metric: str) -> dict:
    """Arcs to lower neighbours with their slope; points are in a strict order by (field, id)."""
    pid, f = t["pid"], t[field]
    fp, fq = f[p], f[q]
    low, tie = fq < fp, np.flatnonzero(fq == fp)
    low[tie] = pid[q[tie]] < pid[p[tie]]
    low = np.flatnonzero(low)
    p, q = p[low], q[low]
    ln = t.length(p, q, d2[low], metric) * 1000
    flat = np.flatnonzero(ln == 0)
    ln[flat] = 1.0
    slope = (fp[low] - fq[low]) / ln
    slope[flat] = 0.0
    return {"p": p, "slope": slope, "f": fq[low], "q": pid[q], "at": q}


def steepest(pts: DataFrame, fields: Sequence[str], metric: str, same: Sequence[str] = (), tall: bool = False) -> DataFrame:
    """(pid, side, parent, slope) of points with a lower neighbour, for each of the fields.

    Points are in a strict order by (field, id). Ties of the slope go to the lower, then the smaller neighbour.
    """

    def work(t: Tile):
        for p, q, d2 in t.pairs(not tall, same, tall):
            for side, field in enumerate(fields):
                left = _falling(t, p, q, d2, field, metric)
                if len(left["p"]):
                    left = _reduce(left, "p", (("slope", np.maximum), ("f", np.minimum), ("q", np.minimum)))
                    yield {"pid": t["pid"][left["p"]], "side": np.full(len(left["p"]), side), "parent": left["q"], "slope": left["slope"]}

    carry = [*fields, *same, *(["h"] if tall else [])]
    return _on_tiles(pts, carry, work, "pid long, side int, parent long, slope double")


def descents(pts: DataFrame, fields: Sequence[str], metric: str, same: Sequence[str] = (), tall: bool = False) -> DataFrame:
    """(pid, to_0, done_0, to_1, ...) of all points: where steepest descent by each field leads within the tile.

    Arcs as in :func:`steepest`. ``done``: the end is a minimum; otherwise it is the first point on the way that another tile owns.
    """

    def work(t: Tile):
        pid, here = t["pid"], np.zeros(len(t["pid"]), dtype=bool)
        here[t.home] = True
        ends = [np.arange(len(pid)) for _ in fields]
        for p, q, d2 in t.pairs(not tall, same, tall):
            for end, field in zip(ends, fields, strict=True):
                left = _falling(t, p, q, d2, field, metric)
                if len(left["p"]):
                    left = _reduce(left, "p", (("slope", np.maximum), ("f", np.minimum), ("q", np.minimum)))
                    end[left["p"]] = left["at"]
        out = {"pid": pid[t.home]}
        for k, end in enumerate(ends):
            while not np.array_equal(after := end[end], end):
                end = after
            out |= {f"to_{k}": pid[end[t.home]], f"done_{k}": here[end[t.home]]}
        yield out

    carry = [*fields, *same, *(["h"] if tall else [])]
    return _on_tiles(pts, carry, work, ", ".join(["pid long", *[f"to_{k} long, done_{k} boolean" for k in range(len(fields))]]))


def crossings(pts: DataFrame, sides: Sequence[tuple[str, str]], same: Sequence[str] = (), tall: bool = False) -> DataFrame:
    """(area_id, [cid,] side, a, b, saddle_min, saddle_max, n_edges) over edges between basins, for each (field, root)."""
    group = ["area_id", *same, "side", "a", "b"]

    def work(t: Tile):
        pid = t["pid"]
        for p, q, _ in t.pairs(not tall, same, tall):
            once = pid[p] < pid[q]
            p, q = p[once], q[once]
            for side, (field, root) in enumerate(sides):
                cross = t[root][p] != t[root][q]
                u, v = p[cross], q[cross]
                if not len(u):
                    continue
                e = np.maximum(t[field][u], t[field][v])
                a, b = np.minimum(t[root][u], t[root][v]), np.maximum(t[root][u], t[root][v])
                order = np.lexsort((b, a, *(t[n][u] for n in same)))
                a, b, e, u = a[order], b[order], e[order], u[order]
                at = _starts(a, b, *(t[n][u] for n in same))
                yield {n: t[n][u[at]] for n in same} | {
                    "side": np.full(len(at), side), "a": a[at], "b": b[at], "saddle_min": np.minimum.reduceat(e, at),
                    "saddle_max": np.maximum.reduceat(e, at), "n_edges": np.diff(np.append(at, len(a))),
                }

    schema = ", ".join(["area_id int", *[f"{n} long" for n in same], "side int, a long, b long, saddle_min double, saddle_max double, n_edges long"])
    carry = [*dict.fromkeys(c for pair in sides for c in pair), *same, *(["h"] if tall else [])]
    parts = _on_tiles(pts, carry, work, schema)
    return parts.groupBy(*group).agg(F.min("saddle_min").alias("saddle_min"), F.max("saddle_max").alias("saddle_max"), F.sum("n_edges").alias("n_edges"))


def steepest_ties(pts: DataFrame, metric: str = "plane") -> DataFrame:
    """(pid, parent): all steepest arcs of the points with a lower neighbour, equal ones too."""

    def work(t: Tile):
        for p, q, d2 in t.pairs(True, (), False):
            left = _falling(t, p, q, d2, "f", metric)
            if len(left["p"]):
                left = _reduce(left, "p", (("slope", np.maximum),))
                yield {"pid": t["pid"][left["p"]], "parent": left["q"]}

    return _on_tiles(pts, ("f",), work, "pid long, parent long")


def relaxed(pts: DataFrame, metric: str = "plane", only: DataFrame | None = None) -> DataFrame:
    """(pid, cost, root, high, changed) after one exchange between tiles, or those of ``only``; ``pts`` has f, ls and what is known of cost, root and high.

    Within a tile, costs run down to the end over its own arcs; what comes from points of other tiles is as it was at the
    start. A point that is not reached has a root of -1.
    """

    def work(t: Tile):
        parts = []
        for p, q, d2 in t.pairs(True, (), False):
            low = t["f"][q] <= t["f"][p]
            p, q, d2 = p[low], q[low], d2[low]
            flat = t["f"][q] == t["f"][p]
            parts.append((p, q, np.where(flat, (t["ls"][p] + t["ls"][q]) / 2, t["ls"][p]) * t.length(p, q, d2, metric) * 1000))
        p, q, pay = (np.concatenate(c) for c in zip(*parts, strict=True)) if parts else (np.empty(0, "int64"), np.empty(0, "int64"), np.empty(0))
        known = t["root"] >= 0
        none = np.iinfo("int64")
        cost, root, high = np.where(known, t["cost"], np.inf), np.where(known, t["root"], none.max), np.where(known, t["high"], none.min)
        start = (cost.copy(), root.copy(), high.copy())
        at = _starts(p)
        heads, n = p[at], np.diff(np.append(at, len(p)))
        while len(p):
            via = cost[q] + pay
            best = np.minimum(np.minimum.reduceat(via, at), cost[heads])
            near = via <= np.repeat(best, n) + NEAR
            stays = cost[heads] <= best + NEAR
            to = np.minimum(np.minimum.reduceat(np.where(near, root[q], none.max), at), np.where(stays, root[heads], none.max))
            top = np.maximum(np.maximum.reduceat(np.where(near, high[q], none.min), at), np.where(stays, high[heads], none.min))
            open_ = np.isinf(best)
            to, top = np.where(open_, none.max, to), np.where(open_, none.min, top)
            if not ((best < cost[heads] - NEAR) | (to != root[heads]) | (top != high[heads])).any():
                break
            cost[heads], root[heads], high[heads] = best, to, top
        h = t.home
        same = (root[h] == start[1][h]) & (high[h] == start[2][h]) & ~(cost[h] < start[0][h] - NEAR)
        got = np.isfinite(cost[h])
        yield {"pid": t["pid"][h], "cost": np.where(got, cost[h], 0.0), "root": np.where(got, root[h], -1), "high": np.where(got, high[h], -1), "changed": ~same}

    return _on_tiles(pts, ("f", "ls", "cost", "root", "high"), work, "pid long, cost double, root long, high long, changed boolean", only)


def lightest(pts: DataFrame) -> DataFrame:
    """(g, w, v, p, q, to): for every group of points without a minimum, its lightest arc to another group, partial by tile.

    ``pts`` has f, the group ``g`` and ``rooted`` (0 or 1). An arc weighs as much as its higher end; equal ones go by the lower end, then by the smaller and larger point.
    """

    def work(t: Tile):
        pid = t["pid"]
        for p, q, _ in t.pairs(True, (), False):
            out = (t["rooted"][p] == 0) & (t["g"][p] != t["g"][q])
            p, q = p[out], q[out]
            if not len(p):
                continue
            order = np.argsort(t["g"][p], kind="stable")
            p, q = p[order], q[order]
            fp, fq = t["f"][p], t["f"][q]
            left = {"g": t["g"][p], "w": np.maximum(fp, fq), "v": np.minimum(fp, fq), "p": np.minimum(pid[p], pid[q]), "q": np.maximum(pid[p], pid[q]), "to": t["g"][q]}
            yield _reduce(left, "g", tuple((k, np.minimum) for k in ("w", "v", "p", "q")))

    return _on_tiles(pts, ("f", "g", "rooted"), work, "g long, w double, v double, p long, q long, to long")


def links(pts: DataFrame, same: Sequence[str] = (), tall: bool = False) -> DataFrame:
    """(u, v): links that connect all neighbours, at most one a point and tile."""
    from treebasin.operators.unions import Union

    def work(t: Tile):
        sets = Union(len(t["pid"]))
        for p, q, _ in t.pairs(not tall, same, tall):
            sets.link(p, q)
        moved = np.flatnonzero(sets.parent != np.arange(len(sets.parent)))
        yield {"u": t["pid"][moved], "v": t["pid"][sets.parent[moved]]}

    return _on_tiles(pts, [*same, *(["h"] if tall else [])], work, "u long, v long")
