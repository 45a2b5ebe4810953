"""A corpus pipeline of five stages over ``documents``; each stage works on all that the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treebasin.llm.common import fresh, table
from treebasin.llm.decontamination import decontaminate
from treebasin.llm.mixing import mix, mixed_documents
from treebasin.llm.queries import MIX_WEIGHTS, TOXIC_AT, domain_of
from treebasin.llm.sharding import shard_records
from treebasin.llm.shingle_join import shingle_components
from treebasin.llm.toxicity import score, train
from treebasin.session import materialise

#: Of what reaches the mixing stage, the share of tokens that the mix takes, in one epoch at most.
SHARE = 0.8


def _without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """``docs`` less the rows with a doc_id of ``gone``, whatever other columns they have."""
    name = fresh("drop")
    return docs.join(gone.select(F.col("doc_id").alias(name)).distinct(), F.col("doc_id") == F.col(name), "left_anti")


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the machine scores as toxic go; it learns from the labelled rows outside the held-out third."""
    labels = table(spark, sf_dir, "labels")
    given = labels.where(F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 != 1, F.lit(False)))
    scored = score(docs, train(docs, given))
    return _without(docs, scored.where(F.col("score") >= TOXIC_AT))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group that a Jaccard similarity of 0.8 or more over five-word shingles links, the document with the smallest id stays. Rows without an id stay.

    The SimHash trie proposes first; each proposal is compared in full, and an exact join finds the links that lie beyond the trie's budget.
    """
    found = shingle_components(docs, words_per_shingle=5)
    return _without(docs, found.where("doc_id <> component_id"))


def benchmark_free(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a window of a benchmark item go."""
    found = decontaminate(docs, table(spark, sf_dir, "benchmark"))
    return _without(docs, found.where("contaminated"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A share of the tokens, by the weights of domains, languages and sources; the last document of a leaf is cut to its prefix."""
    plan = materialise(mix(docs, domain_of(F.col("source")), share=SHARE, weights=MIX_WEIGHTS, max_epochs=1), "mix")
    return mixed_documents(docs, plan)


def sharded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, shuffled into eight shards."""
    return shard_records(docs, 8)


STAGES = [
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("benchmark_decontamination", benchmark_free),
    ("mixing", mixed),
    ("sharding", sharded),
]

#: The toxicity machine cannot be put in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs
