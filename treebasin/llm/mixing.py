"""Mixing sources to target weights: budgets over a domain-language-source tree, then seeded epochs of each leaf."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from treebasin.llm.common import SPACE, fresh
from treebasin.session import materialise

SEED = 7
LEVELS = ("domain", "lang", "source")


def weight(level: str, weights: dict[str, int]) -> Column:
    """Integer weight of a node by its name; nodes not named weigh 1."""
    out = F.lit(1)
    for name, w in sorted(weights.items()):
        out = F.when(F.col(level) == name, w).otherwise(out)
    return out.cast("long")


def fill(children: DataFrame, parent: list[str], name: str) -> DataFrame:
    """Shares each parent's ``budget`` among its children by ``w``, none above its ``cap``; adds ``share``.

    What a full child leaves goes to its siblings by weight. In the order of cap per weight the full ones come first,
    so running sums find them without a loop. Whole tokens that are left over by rounding go to the first names.
    """
    order = W.partitionBy(*parent).orderBy(F.try_divide("cap", "w").asc_nulls_last(), name)
    before = F.coalesce(F.sum("cap").over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    heavy = F.sum("w").over(order.rowsBetween(0, W.unboundedFollowing))
    every = W.partitionBy(*parent)
    marked = children.withColumn("_full", F.col("cap") * heavy <= (F.col("budget") - before) * F.col("w"))
    rest = F.col("budget") - F.coalesce(F.sum(F.when(F.col("_full"), F.col("cap"))).over(every), F.lit(0))
    open_w = F.sum(F.when(~F.col("_full"), F.col("w"))).over(every)
    marked = marked.withColumn("_rest", rest).withColumn("_open", open_w)
    marked = marked.withColumn("_base", F.expr("CASE WHEN _full THEN cap WHEN w = 0 THEN 0L ELSE (_rest * w) div _open END"))
    short = F.col("_rest") - F.coalesce(F.sum(F.when(~F.col("_full"), F.col("_base"))).over(every), F.lit(0))
    takes = (~F.col("_full") & (F.col("w") > 0)).cast("int")
    turn = F.sum(takes).over(W.partitionBy(*parent).orderBy(name).rowsBetween(W.unboundedPreceding, 0))
    extra = F.when((takes == 1) & (turn <= short), 1).otherwise(0)
    return marked.withColumn("share", (F.col("_base") + extra).cast("long")).drop("_full", "_rest", "_open", "_base")


def leaf_budgets(leaves: DataFrame, total: int, weights: dict[str, dict[str, int]], max_epochs: int = 1) -> DataFrame:
    """``leaves`` (domain, lang, source, tokens) with their ``budget``.

    A node can take what its leaves hold in ``max_epochs``. From the root down each node's budget is shared among its
    children up to that, so a shortage is made up by siblings first and reaches an ancestor's siblings only
    when all below that ancestor are full.
    """
    leaf = leaves.select(*LEVELS, "tokens", weight("source", weights.get("source", {})).alias("w"))
    leaf = leaf.withColumn("cap", F.when(F.col("w") > 0, F.col("tokens") * max_epochs).otherwise(0).cast("long"))

    def above(below: DataFrame, keys: list[str]) -> DataFrame:
        level = keys[-1]
        return below.groupBy(*keys).agg(F.sum("cap").cast("long").alias("cap")).withColumn("w", weight(level, weights.get(level, {}))).withColumn("cap", F.when(F.col("w") > 0, F.col("cap")).otherwise(0).cast("long"))

    langs = above(leaf, ["domain", "lang"])
    domains = above(langs, ["domain"])
    top = domains.withColumn("root", F.lit(0)).withColumn("budget", F.least(F.lit(total).cast("long"), F.sum("cap").over(W.partitionBy("root")).cast("long")))
    top = fill(top, ["root"], "domain").select("domain", F.col("share").alias("budget"))
    mid = fill(langs.join(top, "domain"), ["domain"], "lang").select("domain", "lang", F.col("share").alias("budget"))
    low = fill(leaf.join(mid, ["domain", "lang"]), ["domain", "lang"], "source")
    return low.select(*LEVELS, "tokens", F.col("share").alias("budget"))


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE), "")


def mix(
    docs: DataFrame, domain: Column, share: float | None = None, total: int | None = None, weights: dict[str, dict[str, int]] | None = None,
    max_epochs: int = 1, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """One row per input row: id, domain, lang, source, tokens, copies, part_tokens.

    Tokens are words parted by ASCII white space. The target is ``total`` tokens, or ``share`` of all there are. A leaf
    with budget T and A tokens is taken T div A times in whole (``copies``); of one more epoch, in an order seeded by the
    epoch's number, the first T mod A tokens are taken: ``part_tokens`` of a row, all but the last row whole.

    The order's running sums are taken over 4,096 hash ranges of each leaf first; only the range in which a leaf's
    prefix ends is ordered row by row, so a leaf with a third of all rows is never in one task. Null domain, language
    or source is a node named ''. Rows without tokens are never part of an epoch's prefix. Ties in the order go by id.
    """
    weights = weights or {}
    name = lambda c: F.coalesce(c.cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("id"), name(domain).alias("domain"), name(F.col("lang")).alias("lang"), name(F.col("source")).alias("source"), F.size(words_of(F.col(text_col))).cast("long").alias("tokens"))
    rows = materialise(rows, "tokens")
    leaves = rows.groupBy(*LEVELS).agg(F.sum("tokens").cast("long").alias("tokens"))
    if total is None:
        total = int((leaves.agg(F.coalesce(F.sum("tokens"), F.lit(0))).first()[0]) * (1.0 if share is None else share))
    plan = materialise(leaf_budgets(leaves, total, weights, max_epochs).select(
        *LEVELS,
        F.expr("CASE WHEN tokens = 0 THEN 0L ELSE budget div tokens END").alias("copies"),
        F.expr("CASE WHEN tokens = 0 THEN 0L ELSE budget % tokens END").alias("left_over"),
    ), "budgets")
    planned = rows.join(plan, list(LEVELS)).withColumn("h", F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("copies").cast("string"), F.col("id").cast("string"))))
    planned = planned.withColumn("range", F.substring("h", 1, 3))
    sums = planned.groupBy(*LEVELS, "range").agg(F.sum("tokens").alias("s"))
    ranges = sums.select(*LEVELS, "range", "s", (F.sum("s").over(W.partitionBy(*LEVELS).orderBy("range")) - F.col("s")).alias("start"))
    placed = planned.join(ranges, [*LEVELS, "range"])
    ends_here = (F.col("start") < F.col("left_over")) & (F.col("start") + F.col("s") > F.col("left_over"))
    keep = ["id", *LEVELS, "tokens", "copies"]
    easy = placed.where(~ends_here).select(*keep, F.when(F.col("start") + F.col("s") <= F.col("left_over"), F.col("tokens")).otherwise(0).cast("long").alias("part_tokens"))
    order = W.partitionBy(*LEVELS).orderBy("h", "id")
    split = placed.where(ends_here).withColumn("to", F.col("start") + F.sum("tokens").over(order.rowsBetween(W.unboundedPreceding, 0)))
    split = split.select(*keep, F.greatest(F.lit(0), F.least(F.col("tokens"), F.col("left_over") - (F.col("to") - F.col("tokens")))).cast("long").alias("part_tokens"))
    return easy.unionByName(split).withColumnRenamed("id", id_col)


def mixed_documents(docs: DataFrame, mixed: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that a mix takes, with their columns: whole copies as often as taken, the last one cut to its prefix of tokens."""
    i, c, p, n, t = (fresh(x) for x in "icpnt")
    chosen = mixed.where("copies > 0 or part_tokens > 0").groupBy(F.col(id_col).alias(i)).agg(F.first("copies").alias(c), F.first("part_tokens").alias(p), F.first("tokens").alias(n))
    turns = F.concat(F.array_repeat(F.col(n), F.col(c).cast("int")), F.when(F.col(p) > 0, F.array(p)).otherwise(F.array().cast("array<bigint>")))
    taken = docs.join(chosen, F.col(id_col).eqNullSafe(F.col(i))).withColumn(t, F.explode(turns))
    cut = F.when(F.col(t) < F.col(n), F.array_join(F.slice(words_of(F.col(text_col)), F.lit(1), F.col(t).cast("int")), " ")).otherwise(F.col(text_col))
    return taken.withColumn(text_col, cut).select(*docs.columns)
