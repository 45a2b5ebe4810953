"""Watersheds on a neighbourhood graph: steepest descent, exact topographic distance, and immersion."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.operators import tiles
from treebasin.operators.graph import length, with_radius
from treebasin.operators.unions import SMALL, jump
from treebasin.session import discard, materialise


def _lower() -> str:
    """Points are in a strict order by (f, id)."""
    return "(q_f < p_f OR (q_f = p_f AND q < p))"


def slopes(arcs: DataFrame, metric: str = "plane") -> DataFrame:
    """Arcs to lower neighbours with their slope; coincident points have equal values and slope zero by rule."""
    ln = length(metric)
    slope = F.when(ln == 0, F.lit(0.0)).otherwise((F.col("p_f") - F.col("q_f")) / F.when(ln == 0, F.lit(1.0)).otherwise(ln))
    return arcs.where(_lower()).withColumn("slope", slope)


def descent(pts: DataFrame, arcs: DataFrame, metric: str = "plane") -> DataFrame:
    """(pid, parent, slope): the steepest lower neighbour; a minimum is its own parent with a null slope.

    ``arcs`` carries f. Ties go to the lower, then the smaller neighbour.
    """
    best = slopes(arcs, metric).groupBy(F.col("p").alias("pid")).agg(F.max(F.struct("slope", (-F.col("q_f")).alias("nf"), (-F.col("q")).alias("nq"))).alias("b"))
    return pts.select("pid").join(best, "pid", "left").select("pid", F.coalesce(-F.col("b.nq"), F.col("pid")).alias("parent"), F.col("b.slope").alias("slope"))


def descent_pointers(pts: DataFrame, metric: str = "plane") -> DataFrame:
    """(pid, parent) as :func:`descent`, found on tiles; ``pts`` has r and f."""
    best = tiles.steepest(pts, ("f",), metric).select("pid", "parent")
    return pts.select("pid").join(best, "pid", "left").select("pid", F.coalesce("parent", "pid").alias("parent"))


def minima(pts: DataFrame, arcs: DataFrame) -> DataFrame:
    """Points without a lower neighbour."""
    return pts.join(arcs.where(_lower()).select(F.col("p").alias("pid")).distinct(), "pid", "left_anti")


def _jump_in_one_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    batches = list(batches)
    if not batches:
        return
    got = pa.Table.from_batches(batches)
    n, t = got["n"].to_numpy(), got["t"].to_numpy()
    yield pa.record_batch([pa.array(n), pa.array(jump(n, t))], ["n", "root"])


def chase(parents: DataFrame, node: str = "pid", to: str = "parent", max_rounds: int = 40, small: int = SMALL) -> DataFrame:
    """(node, root): follows pointers to their ends by jumping, two jumps a round.

    A table of at most ``small`` rows, by count, is worked off by one task instead, with the same result. Otherwise only rows that have not arrived are joined; a round's table is written to the scratch area and the one before
    goes. Rounds: half the binary logarithm of the longest descent.
    """
    work = materialise(parents.select(F.col(node).alias("n"), F.col(to).alias("t"), (F.col(node) == F.col(to)).alias("done")), "pointers")
    if work.count() <= small:
        longs = work.select(F.col("n").cast("long").alias("n"), F.col("t").cast("long").alias("t"))
        return longs.coalesce(1).mapInArrow(_jump_in_one_task, "n long, root long").withColumnRenamed("n", node)
    for _ in range(max_rounds):
        if work.where("not done").isEmpty():
            return work.select(F.col("n").alias(node), F.col("t").alias("root"))
        hop = work.select(F.col("n").alias("m"), F.col("t").alias("u"), F.col("done").alias("d"))
        left = work.where("not done").select("n", "t")
        for _ in range(2):
            left = left.join(hop, F.col("t") == F.col("m")).select("n", F.col("u").alias("t"), F.col("d").alias("done"))
        after = materialise(work.where("done").unionByName(left), "pointers")
        discard(work)
        work = after
    raise RuntimeError("pointers do not end: is there a cycle?")


def chase_by_area(parents: DataFrame) -> DataFrame:
    """(pid, root) of (area_id, pid, parent): pointers stay within an area, so one task an area follows them to their ends."""

    def run(table: pa.Table) -> pa.Table:
        n, t = table["pid"].to_numpy(), table["parent"].to_numpy()
        return pa.table([pa.array(n), pa.array(jump(n, t))], ["pid", "root"])

    longs = parents.select("area_id", F.col("pid").cast("long").alias("pid"), F.col("parent").cast("long").alias("parent"))
    return longs.groupBy("area_id").applyInArrow(run, "pid long, root long")


def descend(pts: DataFrame, fields: Sequence[str] = ("f",), metric: str = "plane", same: Sequence[str] = (), tall: bool = False) -> DataFrame:
    """(pid, root_0, root_1, ...): the minima that steepest descent by each field ends in.

    Descents are followed to their end within tiles; only points at which one enters another tile are chased, and only descents that leave their tile are joined.
    """
    ends = materialise(tiles.descents(pts, fields, metric, same, tall), "descents")
    n, sides = len(fields), range(len(fields))
    node = lambda c, k: (F.col(c) * n + k).alias("n" if c == "pid" else "t")
    left = ends.where(" OR ".join(f"NOT done_{k}" for k in sides))
    entries = left.select(F.inline(F.array(*[F.struct(node(f"to_{k}", k), F.col(f"done_{k}").alias("done")) for k in sides]))).where("NOT done").select(F.col("t").alias("n")).distinct()
    hops = ends.select(F.inline(F.array(*[F.struct(node("pid", k), node(f"to_{k}", k), F.col(f"done_{k}").alias("done")) for k in sides]))).join(entries, "n", "left_semi")
    hops = materialise(hops, "entries")
    known = chase(hops.select("n", "t").unionByName(hops.where("done").select(F.col("t").alias("n"), "t")).distinct(), "n", "t")
    for k in sides:
        far = known.where(F.pmod("n", F.lit(n)) == k).select(F.expr(f"(n - {k}) div {n}").alias(f"to_{k}"), F.expr(f"(root - {k}) div {n}").alias(f"root_{k}"))
        left = left.join(far, f"to_{k}", "left").withColumn(f"root_{k}", F.when(F.col(f"done_{k}"), F.col(f"to_{k}")).otherwise(F.col(f"root_{k}")))
    out = ends.where(" AND ".join(f"done_{k}" for k in sides)).select("pid", *[F.col(f"to_{k}").alias(f"root_{k}") for k in sides])
    out = out.unionByName(left.select("pid", *[f"root_{k}" for k in sides]))
    return out.unionByName(pts.where("area_id is null or x is null or y is null").select("pid", *[F.col("pid").alias(f"root_{k}") for k in sides]))


class Landscape:
    """The density field of a cloud with its watershed, from one pass over tiles (:func:`treebasin.operators.tiles.landscape`).

    ``points``: all columns of the cloud, r, f and ``to``, a minimum or a point whose own descent was known by another tile only; :attr:`known` (to, root) tells
    the minima of the latter. ``small`` as in :func:`chase`.
    """

    def __init__(self, pts: DataFrame, eps: int | DataFrame, metric: str = "plane", pairs: bool = True, parents: bool = False, small: int = SMALL) -> None:
        pts = with_radius(pts, eps)
        self.rows = materialise(tiles.landscape(pts, metric, pairs, parents), "landscape")
        edge = ["a", "b", "a_done", "b_done", "saddle_min", "saddle_max", "n_edges"]
        met = self.rows.where("a is null").drop(*edge)
        last = {"f": (F.col("r") * 1000).cast("double"), "to": F.col("pid"), "done": F.lit(True), "parent": F.col("pid")}
        lost = pts.where("area_id is null or x is null or y is null")
        self.points = met.unionByName(lost.select(*[last.get(c, F.col(c)).cast(met.schema[c].dataType).alias(c) for c in met.columns]))
        self.edges = self.rows.where("a is not null").select("area_id", *edge)
        entries = met.where("not done").select(F.col("to").alias("n"))
        for c in "ab":
            entries = entries.unionByName(self.edges.where(f"not {c}_done").select(F.col(c).alias("n")))
        hops = materialise(met.select(F.col("pid").alias("n"), F.col("to").alias("t"), "done").join(entries.distinct(), "n", "left_semi"), "entries")
        ends = hops.where("done").select(F.col("t").alias("n"), "t")
        roots = chase(hops.select("n", "t").unionByName(ends).distinct(), "n", "t", small=small)
        self.known = materialise(roots.select(F.col("n").alias("to"), "root"), "known")

    def minima(self) -> DataFrame:
        """(root, f)."""
        return self.points.where("done and to = pid").select(F.col("pid").alias("root"), "f")

    def rooted(self) -> DataFrame:
        """Points with r, f and root."""
        far = self.points.join(self.known, "to", "left")
        return far.select(*[c for c in self.points.columns if c not in ("to", "done")], F.when(F.col("done"), F.col("to")).otherwise(F.col("root")).alias("root"))

    def crossings(self) -> DataFrame:
        """(area_id, a, b, saddle_min, saddle_max, n_edges) over edges between basins."""
        out = self.edges
        for c in "ab":
            far = self.known.select(F.col("to").alias(c), F.col("root").alias(f"_{c}"))
            out = out.join(far, c, "left").withColumn(f"_{c}", F.when(F.col(f"{c}_done"), F.col(c)).otherwise(F.col(f"_{c}")))
        out = out.where("_a <> _b").groupBy("area_id", F.least("_a", "_b").alias("a"), F.greatest("_a", "_b").alias("b"))
        return out.agg(F.min("saddle_min").alias("saddle_min"), F.max("saddle_max").alias("saddle_max"), F.sum("n_edges").alias("n_edges"))

    def labelled(self, labels: DataFrame, name: str) -> DataFrame:
        """Points without f, with the label that ``labels`` (root, label) has for their minimum. Ends are labelled first, so points are joined once."""
        ends = labels.select(F.col("root").alias("to"), F.col("label").alias(name))
        far = self.known.where("to <> root").join(labels, "root").select("to", F.col("label").alias(name))
        return self.points.join(ends.unionByName(far), "to").drop("to", "done", "f", "parent")


class Heights:
    """Both height fields of clustered points (cid, h, up, down) with their watersheds, from one pass over tiles (:func:`treebasin.operators.tiles.height_landscape`).

    Node numbers are 2 pid for bottoms, 2 pid + 1 for tops. ``points``: all columns, to_k and done_k of both sides; :attr:`known` (to, root), in node numbers, tells the minima of
    ends that are not done. ``small`` as in :func:`chase`.
    """

    FIELDS = ("up", "down")

    def __init__(self, pts: DataFrame, small: int = SMALL) -> None:
        edge = ["side", "a", "b", "a_done", "b_done", "saddle_min", "saddle_max", "n_edges"]
        self.rows = materialise(tiles.height_landscape(pts, self.FIELDS), "heights")
        met = self.rows.where("a is null").drop(*edge)
        last = {c: v for k in (0, 1) for c, v in ((f"to_{k}", F.col("pid")), (f"done_{k}", F.lit(True)))}
        lost = pts.where("area_id is null or x is null or y is null")
        self.points = met.unionByName(lost.select(*[last.get(c, F.col(c)).cast(met.schema[c].dataType).alias(c) for c in met.columns]))
        ends = [(F.col(c) * 2 + F.col("side")).alias(c) for c in "ab"]
        self.edges = self.rows.where("a is not null").select("area_id", "cid", "side", *ends, *edge[3:])
        hops = met.select(F.inline(F.array(*[F.struct((F.col("pid") * 2 + k).alias("n"), (F.col(f"to_{k}") * 2 + k).alias("t"), F.col(f"done_{k}").alias("done")) for k in (0, 1)])))
        entries = hops.where("not done").select(F.col("t").alias("n"))
        for c in "ab":
            entries = entries.unionByName(self.edges.where(f"not {c}_done").select(F.col(c).alias("n")))
        hops = materialise(hops.join(entries.distinct(), "n", "left_semi"), "entries")
        roots = chase(hops.select("n", "t").unionByName(hops.where("done").select(F.col("t").alias("n"), "t")).distinct(), "n", "t", small=small)
        self.known = materialise(roots.select(F.col("n").alias("to"), "root"), "known")

    def minima(self) -> DataFrame:
        """(root, f)."""
        sides = [F.struct((F.col("pid") * 2 + k).alias("root"), F.col(f).alias("f"), (F.col(f"done_{k}") & (F.col(f"to_{k}") == F.col("pid"))).alias("is_root")) for k, f in enumerate(self.FIELDS)]
        return self.points.select(F.inline(F.array(*sides))).where("is_root").select("root", "f")

    def crossings(self) -> DataFrame:
        """(area_id, cid, side, a, b, saddle_min, saddle_max, n_edges) over edges between basins."""
        out = self.edges
        for c in "ab":
            far = self.known.select(F.col("to").alias(c), F.col("root").alias(f"_{c}"))
            out = out.join(far, c, "left").withColumn(f"_{c}", F.when(F.col(f"{c}_done"), F.col(c)).otherwise(F.col(f"_{c}")))
        out = out.where("_a <> _b").groupBy("area_id", "cid", "side", F.least("_a", "_b").alias("a"), F.greatest("_a", "_b").alias("b"))
        return out.agg(F.min("saddle_min").alias("saddle_min"), F.max("saddle_max").alias("saddle_max"), F.sum("n_edges").alias("n_edges"))

    def labelled(self, labels: DataFrame) -> DataFrame:
        """Points with up and down, the points that ``labels`` (root, label) has for their minima. Ends are labelled first, so points are joined once a side."""
        far = self.known.where("to <> root").join(labels, "root").select("to", "label")
        ends = labels.select(F.col("root").alias("to"), "label").unionByName(far)
        out = self.points.drop(*self.FIELDS, "done_0", "done_1")
        for k, name in enumerate(self.FIELDS):
            side = ends.where(F.pmod("to", F.lit(2)) == k).select(F.shiftright("to", 1).alias(f"to_{k}"), F.shiftright("label", 1).alias(name))
            out = out.join(side, f"to_{k}").drop(f"to_{k}")
        return out


def _minima(pts: DataFrame, metric: str) -> tuple[DataFrame, DataFrame]:
    """Points with ls (null at minima), and (pid, ls) as found by the tiles."""
    ls = tiles.steepest(pts, ("f",), metric).select("pid", F.col("slope").alias("ls"))
    return materialise(pts.drop("ls").join(ls, "pid", "left"), "slopes"), ls


def topographic(pts: DataFrame, metric: str = "plane", offset: bool = True) -> DataFrame:
    """(pid, root, cost, tied) by exact topographic distance; ``pts`` has r and f. All areas in the same jobs, no arcs are stored.

    Going down an arc costs the upper end's lower slope times the length; a flat arc the mean of both ends'. A point
    belongs to the minimum with the least ``f(m) + T`` (with ``offset``) or least T; among equal ones the smallest id, and
    ``tied`` tells a watershed node. Costs run to their end within a tile; rounds exchange them between tiles until nothing
    changes, so their number is that of tiles along a descent. A round runs on the tiles that hold a point which the round before changed; once changes are few,
    they are kept beside the table of all points.
    """
    nodes, _ = _minima(pts, metric)
    start = F.when(F.col("ls").isNull(), F.col("pid"))
    state = ("root", "high", "cost")
    base = nodes.select(
        "area_id", "pid", "x", "y", "z", "r", "f", F.coalesce("ls", F.lit(0.0)).alias("ls"), F.coalesce(start, F.lit(-1)).alias("root"), F.coalesce(start, F.lit(-1)).alias("high"),
        F.when(F.col("ls").isNull() & F.lit(offset), F.col("f")).otherwise(0.0).alias("cost"),
    )
    n, late, only = base.count(), None, None

    def renewed(old: DataFrame, new: DataFrame) -> DataFrame:
        news = new.select("pid", *[F.col(c).alias(f"_{c}") for c in state])
        return old.join(news, "pid", "left").select(*[c for c in old.columns if c not in state], *[F.coalesce(f"_{c}", c).alias(c) for c in state])

    while True:
        after = materialise(tiles.relaxed(base if late is None else renewed(base, late), metric, only), "reached")
        changed = after.where("changed").drop("changed")
        k = changed.count()
        if k == 0:
            done = base if late is None else renewed(base, late)
            return done.select("pid", "root", "cost", (F.col("root") != F.col("high")).alias("tied"))
        if k * 8 > n:
            base, late = materialise(renewed(base if late is None else renewed(base, late), changed), "points"), None
        else:
            late = materialise(changed if late is None else changed.unionByName(late.join(changed.select("pid"), "pid", "left_anti")), "late")
        only = materialise(tiles.touched(base.join(changed.select("pid"), "pid", "left_semi")), "touched")


def watershed_nodes(pts: DataFrame, metric: str = "plane") -> DataFrame:
    """(pid, low_root, high_root, is_watershed): all steepest arcs are kept, smallest and largest root run up them.

    Points with one steepest arc are chased by pointer jumping to where arcs part or a minimum is; rounds run over
    the few points where arcs part, until nothing changes.
    """
    ties = materialise(tiles.steepest_ties(pts, metric), "steepest")
    ways = ties.groupBy("pid").agg(F.count(F.lit(1)).alias("n"), F.min("parent").alias("to"))
    to = F.when(F.col("n") == 1, F.col("to")).otherwise(F.col("pid"))
    ends = materialise(chase(pts.select("pid").join(ways, "pid", "left").select("pid", to.alias("parent"))), "ends")
    parting = ways.where("n > 1").select("pid")
    hops = materialise(ties.join(parting, "pid", "left_semi").join(ends.select(F.col("pid").alias("parent"), F.col("root").alias("end")), "parent").select("pid", "end").distinct(), "partings")
    low = ends.where("pid = root").join(parting, "pid", "left_anti").select("pid", F.col("pid").alias("lo"), F.col("pid").alias("hi"))
    state = materialise(low, "roots")
    while True:
        got = hops.join(state.withColumnRenamed("pid", "end"), "end").select("pid", "lo", "hi").unionByName(state)
        after = materialise(got.groupBy("pid").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")), "roots")
        same = after.exceptAll(state).isEmpty()
        discard(state)
        state = after
        if same:
            break
    out = ends.join(state.withColumnRenamed("pid", "root"), "root")
    return out.select("pid", F.col("lo").alias("low_root"), F.col("hi").alias("high_root"), (F.col("lo") != F.col("hi")).alias("is_watershed"))


def immersion(pts: DataFrame, max_rounds: int = 64) -> DataFrame:
    """(pid, root): flooding from the minima, in parallel; ``pts`` has r and f. No arcs are stored.

    Flooding joins a point to the basin whose water reaches it first: the minimum spanning forest rooted in the minima,
    under the weight of an arc's higher end. Each round every group without a minimum takes its lightest outgoing arc;
    groups with a minimum wait. Ties go by the arc's ends, so the forest is unique. Every round at least halves the groups that wait for one.
    """
    nodes, _ = _minima(pts, "plane")
    state = materialise(nodes.select("pid", F.col("pid").alias("g"), F.col("ls").isNull().cast("int").alias("rooted")), "floods")
    nodes = nodes.select("area_id", "pid", "x", "y", "z", "r", "f")
    for _ in range(max_rounds):
        if state.where("rooted = 0").isEmpty():
            return state.select("pid", F.col("g").alias("root"))
        out = tiles.lightest(nodes.join(state, "pid"))
        best = out.groupBy("g").agg(F.min(F.struct("w", "v", "p", "q", "to")).alias("e"))
        pick = materialise(best.select("g", F.col("e.to").alias("to")), "lightest")
        # two groups may pick the same arc: the smaller of them stays
        back = pick.select(F.col("g").alias("to"), F.col("to").alias("g2"))
        links = pick.join(back, "to", "left").withColumn("to", F.when((F.col("g2") == F.col("g")) & (F.col("g") < F.col("to")), F.col("g")).otherwise(F.col("to"))).select("g", "to")
        known = state.groupBy("g").agg(F.max("rooted").alias("r"))
        heads = chase(known.join(links, "g", "left").select("g", F.coalesce("to", "g").alias("to")), "g", "to")
        after = materialise(state.select("pid", "g").join(heads, "g").join(known.select(F.col("g").alias("root"), F.col("r").alias("rooted")), "root").select("pid", F.col("root").alias("g"), "rooted"), "floods")
        discard(state)
        state = after
    raise RuntimeError(f"flooding did not end in {max_rounds} rounds")
