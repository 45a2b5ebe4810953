"""Exact duplicates by progressive refinement: length, then hash of a prefix, then hash of the whole text."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.llm.common import key_filter, passes_filter
from treebasin.session import materialise


def exact_dedup(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix_chars: int = 64, digest_all: bool = False
) -> DataFrame:
    """One row per input row: id, keep_id, group_size, kept, text_sha256.

    1. Lengths that occur once leave. 2. Of the rest, (length, prefix hash) pairs that occur once leave. 3. Only
    what survives is read in full and hashed with SHA-256. The surviving pairs reach the scan as a bitmap of fixed
    size (2 MB), so no text is ever shuffled; rows of 100 bytes are. Counts are pre-aggregated, and the join back
    has one row per group on one side, so a group with a third of all rows is split by adaptive execution.

    Null text counts as empty. Of equal texts the largest id stays; rows that repeat id and text share its fate. A
    null id never beats another id. ``digest_all`` also fills text_sha256 for texts that the first steps
    have already found to be unique, where it is null otherwise.
    """
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("body"))
    keyed = rows.select("id", "body", F.octet_length("body").alias("n"), F.xxhash64(F.substring("body", 1, prefix_chars)).alias("p"))

    lengths = rows.groupBy(F.octet_length("body").alias("n")).agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("n")
    prefixes = keyed.groupBy("n", "p").agg(F.count(F.lit(1)).alias("c")).where("c > 1").join(lengths, "n", "left_semi")
    pair = F.xxhash64("n", "p")
    marked = passes_filter(keyed, pair, key_filter(prefixes, pair), "survives")

    digest = F.sha2("body", 256)
    full = digest if digest_all else F.when(F.col("survives"), digest)
    marked = materialise(marked.select("id", "n", "p", "survives", full.alias("full")), "exact")

    groups = (
        marked.where("survives")
        .groupBy("n", "p", "full")
        .agg(F.max("id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
        .where("group_size > 1")
    )
    alone = [F.col("id").alias("keep_id"), F.lit(1).cast("long").alias("group_size")]
    joined = marked.where("survives").join(groups, ["n", "p", "full"], "left").select(
        "id", "full",
        F.when(F.col("group_size").isNull(), F.col("id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
    )
    every = joined.unionByName(marked.where("not survives").select("id", "full", *alone))
    return every.select(
        F.col("id").alias(id_col), "keep_id", "group_size", F.col("id").eqNullSafe(F.col("keep_id")).alias("kept"),
        F.col("full").alias("text_sha256"),
    )
