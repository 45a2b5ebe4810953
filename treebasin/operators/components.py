"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.operators.unions import SMALL, Union
from treebasin.session import discard, materialise


def _large_star(edges: DataFrame) -> DataFrame:
    """Every neighbour above ``u`` is tied to the smallest member of ``u``'s neighbourhood."""
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.min(F.least("u", "v")).alias("m"))
    return both.join(low, "u").where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Edges point downwards; a node and its lower neighbours are tied to the lowest of them."""
    low = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(low.select("u", F.col("m").alias("v"))).distinct()


def _mark(edges: DataFrame) -> tuple:
    """Order-free digest of an edge table, one row to the driver."""
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return tuple(row)


def _in_one_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    batches = list(batches)
    if not batches:
        return
    got = pa.Table.from_batches(batches)
    u, v = got["u"].to_numpy(), got["v"].to_numpy()
    nodes, at = np.unique(np.concatenate((u, v)), return_inverse=True)
    sets = Union(len(nodes))
    sets.link(at[: len(u)], at[len(u) :])
    yield pa.record_batch([pa.array(nodes), pa.array(nodes[sets.parent])], ["node", "component"])


def connected_components(edges: DataFrame, src: str = "u", dst: str = "v", max_rounds: int = 60, small: int = SMALL) -> DataFrame:
    """(node, component) for every node that has an edge; the component is its smallest node.

    Logarithmic rounds over an edge table that never grows; each round is written to the shared
    scratch area. An edge table of at most ``small`` rows, by count, is worked off by one task instead, with the
    same result. Null ends and loops are ignored. Nodes without edges are not returned.
    """
    work = (
        edges.select(F.greatest(src, dst).alias("u"), F.least(src, dst).alias("v"))
        .where("u is not null and v is not null and u <> v")
        .distinct()
    )
    work = materialise(work, "edges")
    mark = _mark(work)
    if mark[0] <= small:
        longs = work.select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"))
        return longs.coalesce(1).mapInArrow(_in_one_task, "node long, component long")
    for _ in range(max_rounds):
        if mark[0] == 0:
            break
        after = materialise(_small_star(_large_star(work)), "edges")
        now = _mark(after)
        discard(work)
        work = after
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = work.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return work.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
