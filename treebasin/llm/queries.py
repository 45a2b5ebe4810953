"""The registered queries of this subpackage, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treebasin.llm.common import table, utf8_size
from treebasin.llm.decontamination import decontaminate
from treebasin.llm.exact_dedup import exact_dedup
from treebasin.llm.html_extraction import extract_main_text
from treebasin.llm.line_dedup import line_dedup
from treebasin.llm.mixing import mix
from treebasin.llm.sharding import shard_of, shard_records, write_shards
from treebasin.llm.simhash_trie import simhash_components
from treebasin.llm.substring_dedup import remove_repeats
from treebasin.llm.token_counts import VOCABULARY, read_vocabulary, token_counts
from treebasin.llm.toxicity import score, train
from treebasin.session import scratch_path


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup(table(spark, sf_dir, "documents"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


OP2_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (
  SELECT doc_id, s, md5(array_to_string(w[s : s + 49], ' ')) AS h
  FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 49)) AS s FROM d WHERE len(w) >= 50)),
low AS (SELECT h, min(doc_id) AS m FROM g GROUP BY h),
gone AS (
  SELECT doc_id, list(DISTINCT place) AS places
  FROM (SELECT doc_id, unnest(generate_series(s, s + 49)) AS place FROM g JOIN low USING (h) WHERE doc_id > m) GROUP BY doc_id),
each AS (SELECT doc_id, w, coalesce(places, []) AS places FROM d LEFT JOIN gone USING (doc_id)),
kept AS (
  SELECT doc_id, string_agg(word, ' ' ORDER BY k) AS t
  FROM (SELECT doc_id, unnest(w) AS word, unnest(generate_series(1, len(w))) AS k FROM each WHERE len(w) > 0)
  WHERE NOT EXISTS (SELECT 1 FROM (SELECT doc_id AS gone_id, unnest(places) AS place FROM gone) WHERE gone_id = doc_id AND place = k)
  GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, len(places)::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM each LEFT JOIN kept USING (doc_id)
"""


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


OP3_SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                     '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bn AS (SELECT item_id, w, least(10, len(w)) AS n FROM b WHERE len(w) > 0),
wins AS (
  SELECT DISTINCT item_id, n, array_to_string(w[s : s + n - 1], ' ') AS g
  FROM (SELECT item_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS s FROM bn)),
sizes AS (SELECT DISTINCT n FROM wins),
grams AS (
  SELECT doc_id, n, s, array_to_string(w[s : s + n - 1], ' ') AS g
  FROM (SELECT doc_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS s FROM d, sizes WHERE len(w) >= n)),
hit AS (SELECT doc_id, item_id, s, n FROM grams JOIN wins USING (n, g)),
places AS (SELECT doc_id, count(DISTINCT place) AS n_hit FROM (SELECT doc_id, unnest(generate_series(s, s + n - 1)) AS place FROM hit) GROUP BY doc_id),
named AS (
  SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS id FROM hit) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN places USING (doc_id) LEFT JOIN named USING (doc_id)
"""


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    out = write_shards(shard_records(table(spark, sf_dir, "documents"), 8), scratch_path(spark, "shards"))
    return out.select("doc_id", (utf8_size(text) + 1).alias("size"), F.crc32(text).alias("text_crc32"), F.lit("key").alias("law"), "shard", "slot", shard_of(F.col("doc_id"), 9).cast("int").alias("grown_shard"))


#: Integer weights of the tree's nodes; nodes not named weigh 1.
MIX_WEIGHTS = {"domain": {"d0": 5, "d1": 3, "d2": 2}, "lang": {"en": 3, "de": 2, "fr": 2, "es": 1}}
MIX_SHARE, MIX_EPOCHS = 0.5, 2


def domain_of(source: Column) -> Column:
    """The tables have no domain: the last character of the source stands for one of three."""
    return F.concat(F.lit("d"), (F.ascii(F.substring(source, -1, 1)) % 3).cast("string"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mix(table(spark, sf_dir, "documents"), domain_of(F.col("source")), share=MIX_SHARE, weights=MIX_WEIGHTS, max_epochs=MIX_EPOCHS)
    return out.withColumn("taken", F.col("copies") * F.col("tokens") + F.col("part_tokens"))


def _fill_sql(source: str, parent: str, name: str, keep: str) -> str:
    over = f"PARTITION BY {parent}"
    order = f"{over} ORDER BY cap::DOUBLE / nullif(w, 0) NULLS LAST, {name}"
    return f"""
  SELECT {keep}, _base + CASE WHEN NOT _full AND w > 0 AND _turn <= _short THEN 1 ELSE 0 END AS share FROM (
    SELECT *, _rest - coalesce(sum(CASE WHEN NOT _full THEN _base END) OVER ({over}), 0) AS _short,
           sum(CASE WHEN NOT _full AND w > 0 THEN 1 ELSE 0 END) OVER ({over} ORDER BY {name} ROWS UNBOUNDED PRECEDING) AS _turn FROM (
      SELECT *, CASE WHEN _full THEN cap WHEN w = 0 THEN 0 ELSE (_rest * w) // _open END AS _base FROM (
        SELECT *, budget - coalesce(sum(CASE WHEN _full THEN cap END) OVER ({over}), 0) AS _rest,
               sum(CASE WHEN NOT _full THEN w END) OVER ({over}) AS _open FROM (
          SELECT *, cap * sum(w) OVER ({order} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)
                    <= (budget - coalesce(sum(cap) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) * w AS _full
          FROM {source}))))"""


OP5_SQL = f"""
WITH docs AS (
  SELECT doc_id, 'd' || (ascii(right(source, 1)) % 3) AS domain, coalesce(lang, '') AS lang, coalesce(source, '') AS source,
         len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS tokens FROM documents),
leaf AS (SELECT domain, lang, source, sum(tokens) AS tokens, sum(tokens) * {MIX_EPOCHS} AS cap, 1 AS w FROM docs GROUP BY ALL),
langs AS (SELECT domain, lang, sum(cap) AS cap, CASE lang WHEN 'en' THEN 3 WHEN 'de' THEN 2 WHEN 'fr' THEN 2 ELSE 1 END AS w FROM leaf GROUP BY ALL),
domains AS (
  SELECT 0 AS root, domain, sum(cap) AS cap, CASE domain WHEN 'd0' THEN 5 WHEN 'd1' THEN 3 WHEN 'd2' THEN 2 ELSE 1 END AS w,
         (SELECT least(floor(sum(tokens) * {MIX_SHARE})::BIGINT, sum(cap)) FROM leaf) AS budget FROM langs GROUP BY ALL),
top AS ({_fill_sql('domains', 'root', 'domain', 'domain')}),
langs_b AS (SELECT l.*, t.share AS budget FROM langs l JOIN top t USING (domain)),
mid AS ({_fill_sql('langs_b', 'domain', 'lang', 'domain, lang')}),
leaf_b AS (SELECT l.*, m.share AS budget FROM leaf l JOIN mid m USING (domain, lang)),
low AS ({_fill_sql('leaf_b', 'domain, lang', 'source', 'domain, lang, source, tokens')}),
plan AS (
  SELECT domain, lang, source, CASE WHEN tokens = 0 THEN 0 ELSE share // tokens END AS copies,
         CASE WHEN tokens = 0 THEN 0 ELSE share % tokens END AS left_over FROM low),
placed AS (
  SELECT doc_id, domain, lang, source, tokens, copies, left_over,
         sum(tokens) OVER (PARTITION BY domain, lang, source ORDER BY md5('7:' || copies || ':' || doc_id), doc_id ROWS UNBOUNDED PRECEDING) AS upto
  FROM docs JOIN plan USING (domain, lang, source)),
parts AS (SELECT *, greatest(0, least(tokens, left_over - (upto - tokens))) AS part_tokens FROM placed)
SELECT doc_id, domain, lang, source, tokens, copies::BIGINT AS copies, part_tokens::BIGINT AS part_tokens,
       (copies * tokens + part_tokens)::BIGINT AS taken FROM parts
"""


def op6_token_counts(spark: SparkSession, sf_dir: str, vocabulary: str = VOCABULARY) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"), read_vocabulary(vocabulary))


TOXIC_AT = 0.7


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False))
    scored = score(docs, train(docs, labels.where(~held_out)))
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= TOXIC_AT).cast("int").alias("predicted"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"), digest_all=True)


OP8_SQL = """
SELECT doc_id,
       max(doc_id) OVER same AS keep_id,
       count(*) OVER same AS group_size,
       doc_id IS NOT DISTINCT FROM max(doc_id) OVER same AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
WINDOW same AS (PARTITION BY coalesce(text, ''))
"""


def op9_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_main_text(table(spark, sf_dir, "pages"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_line_dedup": op1_line_dedup,
    "op2_substring_dedup": op2_substring_dedup,
    "op3_decontamination": op3_decontamination,
    "op4_sharding": op4_sharding,
    "op5_mixing": op5_mixing,
    "op6_token_counts": op6_token_counts,
    "op7_toxicity": op7_toxicity,
    "op8_exact_dedup": op8_exact_dedup,
    "op9_html_extraction": op9_html_extraction,
    "op10_simhash": op10_simhash,
}

ORACLES: dict[str, str] = {"op2_substring_dedup": OP2_SQL, "op3_decontamination": OP3_SQL, "op5_mixing": OP5_SQL, "op8_exact_dedup": OP8_SQL}
