"""Two-pass external shuffle into shards: seeded scatter into memory-sized buckets, then Fisher-Yates in each."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from treebasin.llm.common import utf8_size

SEED = 20240229
BUCKET_BYTES = 16 << 20


def shard_of(key: Column, n_shards: int, seed: int = SEED) -> Column:
    """Highest random weight of the key over the shards: one more shard takes rows only into itself."""
    bids = [F.struct(F.xxhash64(key, F.lit(seed), F.lit(s)).alias("w"), F.lit(s).alias("s")) for s in range(n_shards)]
    return (F.greatest(*bids) if n_shards > 1 else bids[0])["s"]


def shard_records(
    docs: DataFrame,
    n_shards: int,
    id_col: str = "doc_id",
    size: Column | None = None,
    bucket_bytes: int = BUCKET_BYTES,
    seed: int = SEED,
) -> DataFrame:
    """All rows and columns of ``docs`` with shard, bucket and slot (gapless from 0 in each shard).

    Pass one scatters whole rows by seeded hashes: the id alone chooses the shard, the row's content the bucket within it; the
    number of buckets follows from the summed sizes, so that one bucket fits in memory at any scale. Pass two gathers
    each bucket, puts it in a fixed order and permutes it with Spark's seeded Fisher-Yates ``shuffle``. The partition
    count is fixed by the data and buckets are in order within a partition, so a task that runs again after a lost
    executor draws the same permutation. Rows are moved once.

    Rows with equal ids share a shard, rows equal in every column also a bucket. A null id is a key like any other. An empty table gives an empty result.
    Columns named shard, bucket or slot are replaced.
    """
    docs = docs.drop("shard", "bucket", "slot")
    spark = docs.sparkSession
    size = utf8_size(F.col("text")) + 1 if size is None else size
    total = docs.agg(F.coalesce(F.sum(size), F.lit(0))).first()[0]
    per_shard = max(1, -(-int(total) // (n_shards * bucket_bytes)))
    n_buckets = per_shard * n_shards

    kept = docs.columns
    content = F.xxhash64(*[F.col(c) for c in kept])
    placed = docs.select(
        shard_of(F.col(id_col), n_shards, seed).alias("_shard"),
        F.pmod(F.xxhash64(content, F.lit(seed + 1)), F.lit(per_shard)).alias("_bucket"),
        F.struct(F.col(id_col).alias("_k"), content.alias("_h"), F.struct(*kept).alias("_r")).alias("_row"),
    )
    offsets = (
        placed.groupBy("_shard", "_bucket").agg(F.count(F.lit(1)).alias("n"))
        .select("_shard", "_bucket", (F.sum("n").over(W.partitionBy("_shard").orderBy("_bucket")) - F.col("n")).alias("_from"))
    )
    # one partition per bucket up to 4096 of them; beyond that a partition takes several buckets, one after another
    gathered = (
        placed.repartition(min(n_buckets, 4096 * max(1, n_buckets // 65536)), "_shard", "_bucket")
        .groupBy("_shard", "_bucket")
        .agg(F.sort_array(F.collect_list("_row")).alias("_rows"))
        .sortWithinPartitions("_shard", "_bucket")
        .select("_shard", "_bucket", F.shuffle("_rows", seed).alias("_rows"))
    )
    return (
        gathered.join(offsets, ["_shard", "_bucket"])
        .select("_shard", "_bucket", "_from", F.posexplode("_rows").alias("_pos", "_row"))
        .select(
            *[F.col("_row._r")[c].alias(c) for c in kept],
            F.col("_shard").cast("int").alias("shard"),
            F.col("_bucket").cast("long").alias("bucket"),
            (F.col("_from") + F.col("_pos")).cast("long").alias("slot"),
        )
    )


def write_shards(sharded: DataFrame, path: str) -> DataFrame:
    """Writes one folder per shard and returns the table read from it. Rows lie in slot order within a file; a bucket is never parted.

    ``sharded`` already lies by bucket, so rows are not moved again.
    """
    sharded.sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
    return sharded.sparkSession.read.schema(sharded.schema).parquet(path)
