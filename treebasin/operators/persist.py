"""Persistence of basin pairs, cuts, and the three ways to merge basins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.operators.basins import chase
from treebasin.operators.components import connected_components
from treebasin.session import discard, materialise


def crossing(arcs: DataFrame, keys: tuple[str, ...] = ("area_id",)) -> DataFrame:
    """Basin pairs: keys, a < b, lowest and highest crossing edge, number of edges.

    ``arcs`` carries f and root; the value of an edge is its higher end. Both directions of an arc count as one edge.
    """
    e = F.greatest("p_f", "q_f")
    return arcs.where("p < q AND p_root <> q_root").groupBy(*keys, F.least("p_root", "q_root").alias("a"), F.greatest("p_root", "q_root").alias("b")).agg(
        F.min(e).alias("saddle_min"), F.max(e).alias("saddle_max"), F.count(F.lit(1)).alias("n_edges")
    )


def score(pairs: DataFrame, tops: DataFrame) -> DataFrame:
    """Adds fa, fb (values of the minima) and persistence: how far an edge lies above the higher minimum.

    ``tops``: (root, f). As no edge is below its minima, this equals the smaller of the two differences and of the two
    absolute differences. persistence: of the lowest edge; persistence_max: of the highest.
    """
    a = tops.select(F.col("root").alias("a"), F.col("f").alias("fa"))
    b = tops.select(F.col("root").alias("b"), F.col("f").alias("fb"))
    high = F.greatest("fa", "fb")
    return pairs.join(a, "a").join(b, "b").withColumn("persistence", F.col("saddle_min") - high).withColumn("persistence_max", F.col("saddle_max") - high)


def premerge(pairs: DataFrame, tops: DataFrame, keys: tuple[str, ...] = ("area_id",), max_rounds: int = 20) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """Joins false minima of flat places to their partner: returns (scored pairs, minima left, (root, to) or None).

    The strict order by (f, id) gives a flat place several minima; the extra ones have a crossing edge at their own
    height, persistence exactly zero. Each points to the lowest such partner; repeated until no zero pair is left.
    """
    scored, moves = materialise(score(pairs, tops), "pairs"), None
    for _ in range(max_rounds):
        zero = scored.where("persistence = 0")
        if zero.isEmpty():
            return scored, tops, moves
        up = F.expr("struct(fa AS f, a AS id) > struct(fb AS f, b AS id)")
        point = zero.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("root"), F.when(up, F.struct(F.col("fb").alias("f"), F.col("b").alias("id"))).otherwise(F.struct(F.col("fa").alias("f"), F.col("a").alias("id"))).alias("low"))
        best = point.groupBy("root").agg(F.min("low").alias("low")).select("root", F.col("low.id").alias("to"))
        step = chase(tops.select("root").join(best, "root", "left").select(F.col("root").alias("n"), F.coalesce("to", "root").alias("t")), "n", "t").select(F.col("n").alias("root"), F.col("root").alias("to"))
        step = materialise(step, "moves")
        tops = materialise(tops.join(step.select(F.col("to").alias("root")).distinct(), "root", "left_semi"), "minima")
        moves = step if moves is None else materialise(moves.join(step.select(F.col("root").alias("to"), F.col("to").alias("next")), "to").select("root", F.col("next").alias("to")), "moves")
        a, b = (step.select(F.col("root").alias(n), F.col("to").alias(f"{n}2")) for n in "ab")
        moved = scored.select(*keys, "a", "b", "saddle_min", "saddle_max", "n_edges").join(a, "a").join(b, "b").where("a2 <> b2")
        again = moved.groupBy(*keys, F.least("a2", "b2").alias("a"), F.greatest("a2", "b2").alias("b")).agg(F.min("saddle_min").alias("saddle_min"), F.max("saddle_max").alias("saddle_max"), F.sum("n_edges").alias("n_edges"))
        after = materialise(score(again, tops), "pairs")
        discard(scored)
        scored = after
    raise RuntimeError("flat places did not settle")


def cut(scored: DataFrame, theta: float | str, keys: tuple[str, ...] = ("area_id",), scope: str = "edges", strict: bool = False, norm: str = "minmax", literal: bool = False) -> DataFrame:
    """Adds lo, hi, and ``passes``: whether a pair is merged at ``theta`` (a number, or the name of a column).

    ``edges``: the range runs over all crossing edges and a pair passes up to and including lo + (hi - lo) theta.
    ``pairs`` with ``strict``: the range runs over the pairs' lowest edges and the normalised value must be below theta;
    ``norm='max'`` divides by hi instead. A range of one value normalises to zero. Unless ``literal``, theta 0 merges
    nothing and theta 1 all.
    """
    top = "persistence_max" if scope == "edges" else "persistence"
    span = scored.groupBy(*keys).agg(F.min("persistence").alias("lo"), F.max(top).alias("hi"))
    t = F.col(theta) if isinstance(theta, str) else F.lit(float(theta))
    out = scored.join(F.broadcast(span) if keys == ("area_id",) else span, list(keys))
    value = F.try_divide(F.col("persistence"), F.nullif("hi", F.lit(0.0))) if norm == "max" else F.try_divide(F.col("persistence") - F.col("lo"), F.nullif(F.col("hi") - F.col("lo"), F.lit(0.0)))
    value = F.coalesce(value, F.lit(0.0))
    passes = value < t if strict else F.col("persistence") <= F.col("lo") + (F.col("hi") - F.col("lo")) * t
    if not literal:
        passes = F.when(t <= 0, False).when(t >= 1, True).otherwise(passes)
    return out.withColumn("norm", value).withColumn("passes", passes)


def merge(passing: DataFrame, tops: DataFrame) -> DataFrame:
    """(root, label) for all minima: components of the passing pairs, named by their lowest minimum. Order plays no part."""
    comps = connected_components(passing.select("a", "b"), "a", "b")
    named = tops.join(comps, F.col("root") == F.col("node"), "left").select("root", "f", F.coalesce("component", "root").alias("component"))
    first = named.groupBy("component").agg(F.min(F.struct("f", "root")).alias("m"))
    return named.join(first, "component").select("root", F.col("m.root").alias("label"))


def _kernel(mode: str):
    """Sequential merging of one component of basins."""

    def run(pdf):
        import pandas as pd

        parent: dict[int, int] = {}
        value: dict[int, float] = {}
        for r in pdf.itertuples():
            value[r.a], value[r.b] = r.fa, r.fb

        def find(n: int) -> int:
            while parent.get(n, n) != n:
                n = parent[n]
            return n

        by = ["persistence", "a", "b"] if mode == "ordered" else ["saddle_min", "a", "b"]
        for r in pdf.sort_values(by).itertuples():
            a, b = sorted((find(r.a), find(r.b)), key=lambda n: (value[n], n))
            if a == b:
                continue
            if r.saddle_min - value[b] <= r.limit:  # b is the higher minimum
                parent[b] = a
        rows = [(n, find(n)) for n in value]
        return pd.DataFrame(rows, columns=["root", "label"])

    return run


def merge_sequential(scored: DataFrame, tops: DataFrame, mode: str) -> DataFrame:
    """(root, label) by visiting pairs one after another within each component of basins.

    ``ordered``: by ascending persistence, read again from the minima that survive at that time. ``elder``: by ascending
    saddle, the higher minimum dies where it passes. ``scored`` has ``limit``, the most persistence that is merged. Components bound the groups; within one the work is sequential by nature.
    """
    comps = connected_components(scored.select("a", "b"), "a", "b")
    grouped = scored.join(comps, F.col("a") == F.col("node")).select("component", "a", "b", "fa", "fb", "saddle_min", "persistence", "limit")
    labels = grouped.groupBy("component").applyInPandas(_kernel(mode), "root long, label long")
    return tops.select("root").join(labels, "root", "left").select("root", F.coalesce("label", "root").alias("label"))


def sweep(scored: DataFrame, tops: DataFrame, thetas: list[float], **how) -> DataFrame:
    """(theta, regions): how many regions are left at each theta. Nodes of all thetas are told apart by their rank."""
    spark = scored.sparkSession
    steps = F.broadcast(spark.createDataFrame([(i, float(t)) for i, t in enumerate(thetas)], "i int, theta double"))
    keys = how.pop("keys", ("area_id",))
    marked = cut(scored.crossJoin(steps), "theta", (*keys, "i"), **how).where("passes")
    node = lambda c: F.col(c) * len(thetas) + F.col("i")
    comps = connected_components(marked.select(node("a").alias("u"), node("b").alias("v")))
    gone = comps.where("node <> component").groupBy(F.pmod("node", F.lit(len(thetas))).cast("int").alias("i")).agg(F.count(F.lit(1)).alias("gone"))
    total = tops.agg(F.count(F.lit(1)).alias("n"))
    return steps.join(gone, "i", "left").crossJoin(F.broadcast(total)).select("theta", (F.col("n") - F.coalesce("gone", F.lit(0))).alias("regions"))
