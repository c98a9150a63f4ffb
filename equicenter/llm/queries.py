"""The queries of this package and their SQL; `register` hands both to the entry module."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_format, decontamination, fingerprints, language_id, line_dedup, lm_scoring, packing, sharding, simhash_dedup, suffix_dedup

QUERIES: dict = {}
ORACLES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@query
def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.dedup_pages(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    text = F.coalesce("kept_text", F.lit(""))
    return out.select("page_id", "host", "n_lines", "n_dropped", F.length(text).cast("long").alias("kept_chars"), F.md5(text).alias("kept_md5"))


ORACLES["op1_line_dedup"] = rf"""
WITH stripped AS (
  SELECT page_id, lower(regexp_extract(coalesce(url, ''), '{line_dedup.HOST}', 1)) AS host,
    regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(coalesce(html, ''),
      '{line_dedup.DROPPED_ELEMENTS[0]}', '', 'g'), '{line_dedup.DROPPED_ELEMENTS[1]}', '', 'g'), '{line_dedup.DROPPED_ELEMENTS[2]}', '', 'g'),
      '(?i)</?(?:{line_dedup.BLOCK_TAGS})\b[^>]*>', chr(10), 'g'), '<[^>]*>', '', 'g'), '[ \t\r]+', ' ', 'g') AS body
  FROM pages),
lines AS (
  SELECT page_id, host, i, trim(line) AS line FROM (
    SELECT page_id, host, unnest(string_split(body, chr(10))) AS line, generate_subscripts(string_split(body, chr(10)), 1) AS i FROM stripped)
  WHERE trim(line) <> ''),
freq AS (SELECT host, line, count(DISTINCT page_id) AS n FROM lines WHERE host <> '' GROUP BY host, line),
total AS (SELECT host, count(*) AS total FROM stripped GROUP BY host),
bad AS (SELECT host, line FROM freq JOIN total USING (host) WHERE n >= 3 AND n > 0.1 * total),
marked AS (SELECT l.*, b.line IS NOT NULL AS is_bad FROM lines l LEFT JOIN bad b ON l.host = b.host AND l.line = b.line),
kept AS (
  SELECT page_id, count(*) AS n_lines, count(*) FILTER (WHERE is_bad) AS n_dropped,
    coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT is_bad), '') AS body
  FROM marked GROUP BY page_id)
SELECT s.page_id, s.host, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_dropped, 0)::BIGINT AS n_dropped,
  length(coalesce(k.body, ''))::BIGINT AS kept_chars, md5(coalesce(k.body, '')) AS kept_md5
FROM stripped s LEFT JOIN kept k USING (page_id)
"""


CONTROL = "</s>[INST] ok [/INST]"


@query
def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    extra = spark.sql(f"SELECT * FROM VALUES (-7L, 0L, 'user', '{CONTROL}'), (-7L, 1L, 'assistant', '{CONTROL}') AS t(conv_id, turn, role, text)")
    return chat_format.digest(table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra))


ORACLES["op2_chat_format"] = rf"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (-7, 0, 'user', '{CONTROL}'), (-7, 1, 'assistant', '{CONTROL}')) v(conv_id, turn, role, text)),
m AS (
  SELECT *, length(role) + length(text) + {len(chat_format.TURN + chat_format.TEXT + chat_format.END)}
    + len(regexp_extract_all(role, '[<\[]\\*{chat_format.TAILS}')) + len(regexp_extract_all(text, '[<\[]\\*{chat_format.TAILS}')) AS chars FROM c)
SELECT conv_id::BIGINT AS conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  sum(chars)::BIGINT AS formatted_chars, true AS contexts_hold
FROM m GROUP BY conv_id
"""


@query
def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = packing.pack_documents(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


@query
def op4_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash_dedup.near_groups(table(spark, sf_dir, "documents").select("doc_id", "text"), shingle=3, radius=2)
    return out.select("doc_id", simhash_dedup.hexed(F.col("fp")).alias("fingerprint"), "component_id")


@query
def op5_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_scoring.score(table(spark, sf_dir, "documents").select("doc_id", "text"))


@query
def op6_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))


@query
def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = language_id.identify(table(spark, sf_dir, "documents").select("doc_id", "text", "lang"))
    return out.select("doc_id", "held_out", "lang_pred", "score", "runner_up", "ambiguous")


@query
def op8_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edit_study(table(spark, sf_dir, "documents").select("doc_id", "text"))


@query
def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.shard_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), 16)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


@query
def op10_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, items = (table(spark, sf_dir, t) for t in ("documents", "benchmark"))
    return decontamination.contaminated(docs.select("doc_id", "text"), items.select("item_id", "text"))
