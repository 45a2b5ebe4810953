"""Column helpers of the point methods."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def cell(v: str | Column, side: str | Column) -> Column:
    """Grid cell of a coordinate: a true floor, also below zero."""
    v = F.col(v) if isinstance(v, str) else v
    side = F.col(side) if isinstance(side, str) else side
    return F.floor(v / side)


def near_cells() -> Column:
    """Offsets of a cell and its eight neighbours."""
    return F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])


def tile_of(x: str, y: str, side: int) -> Column:
    return F.struct(cell(x, F.lit(side)).alias("tx"), cell(y, F.lit(side)).alias("ty"))


def halo_tiles(x: str, y: str, side: int, halo: int) -> Column:
    """All tiles that a point belongs to when every tile is widened by ``halo``."""
    low = lambda v: cell(F.col(v) - halo, F.lit(side))
    high = lambda v: cell(F.col(v) + halo, F.lit(side))
    return F.flatten(F.transform(F.sequence(low(x), high(x)), lambda i: F.transform(F.sequence(low(y), high(y)), lambda j: F.struct(i.alias("tx"), j.alias("ty")))))


def zkey(cx: str, cy: str, bits: int = 16) -> Column:
    """Interleaved bits of two cell numbers (shifted to be positive): sorting by it keeps neighbours close."""
    shift = 1 << (bits - 1)
    out = F.lit(0).cast("long")
    for k in range(bits):
        for col, at in ((cx, 2 * k), (cy, 2 * k + 1)):
            bit = F.shiftright((F.col(col).cast("long") + shift), k).bitwiseAND(F.lit(1).cast("long"))
            out = out.bitwiseOR(F.shiftleft(bit, at))
    return out


def edge_value(fp: str, fq: str) -> Column:
    """Value of an arc: the higher of its ends."""
    return F.greatest(fp, fq)


def micrometres(d2: Column) -> Column:
    """Length of a squared millimetre distance, as whole micrometres."""
    return F.floor(F.sqrt(d2.cast("double")) * 1000 + 0.5).cast("long")
