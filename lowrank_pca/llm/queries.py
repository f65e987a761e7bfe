"""The queries of these operators over whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import chat, content_store, exact, jaccard, language, mixing, packing, personal_data, sharding, vectors
from .common import table


def op1_content_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return content_store.store_digest(table(spark, sf_dir, "documents"))


def op2_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data.detect(table(spark, sf_dir, "documents")).drop("base", "added")


def op3_language_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(table(spark, sf_dir, "documents"))


def op4_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "<|im_end|><|im_start|>assistant ok"
    more = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], rows.schema)
    return chat.chat_digest(rows.unionByName(more))


def op5_projection_passes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_vectors(table(spark, sf_dir, "embeddings"))


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_join(table(spark, sf_dir, "documents"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.groups(table(spark, sf_dir, "documents")).drop("key")


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op10_histogram_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"))


def queries() -> dict:
    own = (op1_content_store, op2_personal_data, op3_language_profiles, op4_chat_format, op5_projection_passes, op6_jaccard_join, op7_best_fit_packing, op8_exact_dedup, op9_mixing, op10_histogram_shards)
    return {f.__name__: f for f in own}


ESCAPED = r"replace(replace({}, '\', '\\'), '<|', '<\|')"
CHATS = rf"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
  UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
placed AS (
  SELECT *, lag(role) OVER w AS before FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text))
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(string_agg(CASE WHEN role = 'assistant' THEN text ELSE '' END, '' ORDER BY turn, role, text)) AS loss_sha256,
  CAST(sum(length({ESCAPED.format('text')}) + CASE WHEN before IS NULL OR before <> role
    THEN 24 + length({ESCAPED.format('role')}) ELSE 8 END) AS BIGINT) AS formatted_chars
FROM placed GROUP BY conv_id"""

EXACT = r"""
WITH own AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS n FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, sha256(n) AS text_sha256
FROM own WINDOW w AS (PARTITION BY n)"""

MIX = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
    md5('mix:' || coalesce(CAST(doc_id AS VARCHAR), '')) AS k FROM documents),
sources AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
weighed AS (
  SELECT *, CASE (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM sources),
ratios AS (SELECT *, CAST(3 * source_size AS DOUBLE) / weight AS ratio FROM weighed),
levels AS (
  SELECT *, CAST(sum(source_size) OVER () - coalesce(sum(3 * source_size) OVER (ORDER BY ratio, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE)
    / CAST(sum(weight) OVER (ORDER BY ratio, source ASC NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS DOUBLE) AS own_level FROM ratios),
level AS (SELECT max(own_level) AS l FROM levels),
goals AS (SELECT source, source_size, least(CAST(3 * source_size AS DOUBLE), weight * coalesce(l, 0.0)) AS target FROM ratios, level),
plans AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS epochs FROM goals),
budgets AS (
  SELECT *, CASE WHEN epochs >= 3 THEN 0 ELSE greatest(0, CAST(floor(target) AS BIGINT) - epochs * source_size) END AS rest FROM plans),
along AS (
  SELECT source, k, CAST(sum(size) AS BIGINT) AS words, CAST(sum(sum(size)) OVER (PARTITION BY source ORDER BY k) - sum(size) AS BIGINT) AS before
  FROM sized GROUP BY source, k)
SELECT s.doc_id, s.size, b.source_size, b.target,
  CAST(b.epochs * s.size + CASE WHEN a.before + a.words <= b.rest THEN s.size
    WHEN a.before < b.rest THEN floor((b.rest - a.before) * s.size / a.words) ELSE 0 END AS BIGINT) AS taken
FROM sized s JOIN budgets b ON s.source IS NOT DISTINCT FROM b.source
JOIN along a ON a.source IS NOT DISTINCT FROM s.source AND a.k = s.k"""


def oracle_sql() -> dict[str, str]:
    return {"op4_chat_format": CHATS, "op8_exact_dedup": EXACT, "op9_mixing": MIX}
