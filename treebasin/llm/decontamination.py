"""Benchmark decontamination over a distributed positional inverted index.

The index has one list of positions per term, document and block of ``BLOCK`` words, of the terms that test windows are sought
by. A window is sought by its rarest terms: the list of the rarest one gives where the window may begin, the next
lists are intersected at their offsets. A list is a row, dealt by term, document and block, so a common term is no
hot key. Only DataFrame functions run here, and the number of passes over the documents does not depend on the test set.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from treebasin.llm.common import ascii_lower, key_filter, passes_filter
from treebasin.session import materialise

#: Fixed pattern: what parts index words after A-Z are lower-cased.
GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Lists that are intersected for a window, and words by which they may lie off in a proximity match.
LISTS, SLACK = 3, 20
#: Words that a list spans at most (a power of two), and rows up to which a counted table is broadcast.
BLOCK, BROADCAST_ROWS = 256, 200_000


def index_words(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), GAP), "")


def _worded(items: DataFrame, item_id: str, text_col: str) -> DataFrame:
    """Items with words and a row key; equal rows are one."""
    worded = items.select(F.col(item_id).alias("item_id"), index_words(F.col(text_col)).alias("words")).where(F.size("words") > 0)
    return worded.distinct().withColumn("key", F.xxhash64("item_id", "words"))


def _some_terms(tokens: DataFrame, terms: DataFrame) -> DataFrame:
    """``tokens`` whose term is in ``terms``; of more terms than may be broadcast, a few others pass their bitmap too."""
    n = terms.count()
    if n <= BROADCAST_ROWS:
        return tokens.join(F.broadcast(terms), "term")
    bits = 1 << min(28, (16 * n).bit_length())
    hashed = F.xxhash64("term")
    return passes_filter(tokens, hashed, key_filter(terms, hashed, bits), "_known", bits).where("_known").drop("_known")


def _bounded(table: DataFrame) -> DataFrame:
    """Broadcast if its counted rows allow, otherwise as the optimizer chooses."""
    return F.broadcast(table) if table.count() <= BROADCAST_ROWS else table


def probes(worded: DataFrame, freq: DataFrame, size: int, lists: int = LISTS) -> DataFrame:
    """(key, p1, t1, p2, t2, ...): place and term of the rarest words of every window, the rarest first; each set of places once.

    Ties go to the smaller term, then the earlier place. A window with fewer words has nulls.
    """
    spread = worded.select("key", F.posexplode("words").alias("pos", "term")).join(freq, "term", "left")
    order = W.partitionBy("key").orderBy("pos").rowsBetween(0, size - 1)
    words = F.sort_array(F.collect_list(F.struct(F.coalesce("freq", F.lit(0)).alias("freq"), "term", "pos")).over(order))
    n = F.count(F.lit(1)).over(W.partitionBy("key"))
    windows = spread.select("key", "pos", words.alias("rare"), n.alias("n")).where(F.col("pos") <= F.greatest(F.col("n") - size, F.lit(0)))
    picked = [c for k in range(lists) for c in (F.get("rare", F.lit(k))["pos"].alias(f"p{k + 1}"), F.get("rare", F.lit(k))["term"].alias(f"t{k + 1}"))]
    return windows.select("key", *picked).distinct()


def posting_lists(tokens: DataFrame, slack: int) -> DataFrame:
    """(term, id, block, places): positions of a term in one block of a document and up to ``slack`` words around the block."""
    at = lambda c: F.shiftright(c, BLOCK.bit_length() - 1)
    spread = tokens.select("term", "id", "pos", F.explode(F.sequence(at(F.col("pos") - slack), at(F.col("pos") + slack))).alias("block"))
    return spread.groupBy("term", "id", "block").agg(F.sort_array(F.collect_list("pos")).alias("places"))


def candidates(lists: DataFrame, sought: DataFrame, slack: int, n_lists: int = LISTS) -> DataFrame:
    """(id, key, diag, exact): alignments of an item with a document (its word 0 at ``diag``) whose lists meet within ``slack`` of their offsets.

    The rarest term's list is read first; each next list is met at the block where the alignment expects it. ``exact``: all
    lists have the expected place itself.
    """
    shift = BLOCK.bit_length() - 1
    own = F.expr(f"filter(places, p -> shiftright(p, {shift}) = block)")
    met = lists.select("id", F.col("term").alias("t1"), F.explode(own).alias("pos")).join(_bounded(sought), "t1")
    met = met.withColumn("diag", F.col("pos") - F.col("p1")).withColumn("exact", F.lit(True)).drop("pos", "p1", "t1").distinct()
    for k in range(2, n_lists + 1):
        met = met.withColumn("want", F.col("diag") + F.col(f"p{k}")).withColumn("block", F.shiftright("want", shift))
        other = lists.select(F.col("id").alias("o_id"), F.col("term").alias("o_term"), F.col("block").alias("o_block"), "places")
        joined = met.join(other, F.col("id").eqNullSafe(F.col("o_id")) & (F.col(f"t{k}") == F.col("o_term")) & (F.col("block") == F.col("o_block")), "left")
        none = F.col(f"t{k}").isNull()
        near = F.exists("places", lambda p: F.abs(p - F.col("want")) <= slack)
        hit = F.array_contains("places", F.col("want"))
        rest = [c for j in range(k + 1, n_lists + 1) for c in (f"p{j}", f"t{j}")]
        met = joined.where(none | F.coalesce(near, F.lit(False))).select("id", "key", "diag", (F.col("exact") & (none | hit)).alias("exact"), *rest)
    return met.groupBy("id", "key", "diag").agg(F.max("exact").alias("exact"))


def matches(
    docs: DataFrame, items: DataFrame, size: int = 10, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text",
    slack: int = SLACK, n_lists: int = LISTS,
) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Three tables: (id, n_words) of every document row, (id, item_id, lo, hi) of exact phrases, (id, item_id) of proximity matches.

    A phrase is a window of ``size`` consecutive item words (all of a shorter item). lo..hi are word positions of a
    document that windows of the item cover without a gap in their starts. A proximity match has, for some
    window, each of its ``n_lists`` rarest words within ``slack`` words of where the phrase would have it; exact phrases are among them.
    """
    worded = materialise(_worded(items, item_id, item_text), "items")
    vocabulary = worded.select(F.explode("words").alias("term")).distinct()
    words = docs.select(F.col(id_col).alias("id"), index_words(F.col(text_col)).alias("words"))

    # 1. how often each term of the test set is in the documents
    known = _some_terms(words.select(F.explode("words").alias("term")), vocabulary)
    freq = known.groupBy("term").agg(F.count(F.lit(1)).alias("freq")).join(vocabulary, "term")
    sought = materialise(probes(worded, freq, size, n_lists), "probes")

    # 2. postings of the terms that windows are sought by; the empty term ends a document and tells its length
    terms = sought.select(F.explode(F.array(*[f"t{k + 1}" for k in range(n_lists)])).alias("term")).where("term is not null").distinct()
    terms = terms.unionByName(terms.sparkSession.range(1).select(F.lit("").alias("term")))
    ended = words.select("id", F.posexplode(F.concat("words", F.array(F.lit("")))).alias("pos", "term"))
    postings = materialise(_some_terms(ended, terms), "postings")
    lengths = postings.where("term = ''").select("id", F.col("pos").cast("long").alias("n_words"))
    lists = materialise(posting_lists(postings.where("term <> ''"), slack), "lists")

    # 3. intersected from the rarest term on, then all words of an alignment are compared
    found = materialise(candidates(lists, sought, slack, n_lists), "alignments")
    near = found.join(worded.select("key", "item_id"), "key").select("id", "item_id").distinct()
    exact = found.where("exact").select(F.col("id").alias("c_id"), "key", "diag").join(worded.select("key", "item_id", F.col("words").alias("item")), "key")
    hashed = F.xxhash64("id")
    few = passes_filter(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("body")), hashed, key_filter(exact.select(F.col("c_id").alias("id")), hashed), "_met").where("_met")
    few = few.select("id", index_words(F.col("body")).alias("words"))
    need = F.least(F.lit(size), F.size("item"))
    both = exact.join(few, F.col("c_id").eqNullSafe(F.col("id"))).select("id", "item_id", "diag", "item", "words", need.alias("need"))
    agrees = lambda s: (F.col("diag") + s >= 0) & (F.slice("words", F.greatest(F.col("diag") + s, F.lit(0)) + 1, F.col("need")) == F.slice("item", s + 1, F.col("need")))
    starts = both.select("id", "item_id", "diag", "need", F.filter(F.sequence(F.lit(0), F.size("item") - F.col("need")), agrees).alias("starts")).where(F.size("starts") > 0)
    first = F.transform("starts", lambda s, i: F.when(F.coalesce(F.get("starts", i - 1) != s - 1, F.lit(True)), s))
    last = F.transform("starts", lambda s, i: F.when(F.coalesce(F.get("starts", i + 1) != s + 1, F.lit(True)), s))
    runs = starts.select("id", "item_id", "diag", "need", F.explode(F.arrays_zip(F.array_compact(first).alias("a"), F.array_compact(last).alias("b"))).alias("run"))
    spans = runs.select("id", "item_id", (F.col("diag") + F.col("run.a")).cast("long").alias("lo"), (F.col("diag") + F.col("run.b") + F.col("need") - 1).cast("long").alias("hi"))
    return lengths, materialise(spans.distinct(), "phrases"), near


def decontaminate(docs: DataFrame, items: DataFrame, size: int = 10, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", slack: int = SLACK) -> DataFrame:
    """One row per document row: id, n_words, n_hit, n_items, items (sorted as strings), contaminated, n_near.

    ``n_hit`` counts the document's words inside any occurrence of any window, ``n_near`` the items with a proximity match. Null and empty texts have no words;
    an item without words has no window; a null item_id hits words but is not listed. Rows that share an id are one
    document in these counts: each gets the hits of all.
    """
    lengths, spans, near = matches(docs, items, size, id_col, text_col, item_id, item_text, slack)
    places = spans.select("id", F.explode(F.sequence("lo", "hi")).alias("at")).distinct().groupBy("id").agg(F.count(F.lit(1)).alias("n_hit"))
    named = spans.where("item_id is not null").groupBy("id").agg(F.sort_array(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
    close = near.where("item_id is not null").groupBy("id").agg(F.count_distinct("item_id").alias("n_near"))
    every = places.select("id", "n_hit", F.lit(None).cast("array<string>").alias("items"), F.lit(None).cast("long").alias("n_near"))
    every = every.unionByName(named.select("id", F.lit(None).cast("long").alias("n_hit"), "items", F.lit(None).cast("long").alias("n_near")))
    every = every.unionByName(close.select("id", F.lit(None).cast("long").alias("n_hit"), F.lit(None).cast("array<string>").alias("items"), "n_near"))
    hits = every.groupBy("id").agg(F.max("n_hit").alias("n_hit"), F.first("items", ignorenulls=True).alias("items"), F.max("n_near").alias("n_near"))
    out = lengths.join(hits.withColumnRenamed("id", "hit_id"), F.col("id").eqNullSafe(F.col("hit_id")), "left")
    listed = F.coalesce("items", F.array().cast("array<string>"))
    count = lambda c: F.coalesce(c, F.lit(0).cast("long"))
    return out.select(
        F.col("id").alias(id_col), "n_words", count("n_hit").alias("n_hit"), F.size(listed).cast("long").alias("n_items"), listed.alias("items"),
        (count("n_hit") > 0).alias("contaminated"), count("n_near").alias("n_near"),
    )
