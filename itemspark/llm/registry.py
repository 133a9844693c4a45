"""The queries of this subpackage, by name, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemspark.llm import ann, bpe, chat, langid, near_dup, packing, pii, quality, tokenfile, warc
from itemspark.session import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_isolation_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    forest = quality.fit_rules(docs, table(spark, sf_dir, "labels"))
    return quality.judge(docs, forest).select("doc_id", *quality.COUNTS, "base_failed", "kept", F.round("anomaly", 6).alias("anomaly"))


def op2_dominance_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op3_mixing_coder(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenfile.read(tokenfile.write(table(spark, sf_dir, "documents")))


def op4_speculative_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(table(spark, sf_dir, "documents"))


def op5_minhash_stars(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"), width=3, percent=85)


def op6_warc_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = warc.write(warc.plan_records(table(spark, sf_dir, "pages")))
    return warc.pages_of(warc.read(manifest, with_bytes=False))


def op7_multiprobe_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(table(spark, sf_dir, "embeddings"))


def op8_nearest_centroid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = langid.fit(docs)
    found = langid.identify(docs.select("doc_id", "text"), model)
    return found.select("doc_id", langid.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", F.round("score", 9).alias("score"), "rejected")


def op9_reply_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    both = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", both), (-7, 1, "assistant", both)], "conv_id long, turn long, role string, text string")
    formatted = chat.conversations(chat.chain(turns.unionByName(extra)))
    return chat.digests(formatted).withColumnRenamed("tree", "conv_id")


def op10_disclosure(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Query]:
    found = [op1_isolation_rules, op2_dominance_packing, op3_mixing_coder, op4_speculative_bpe, op5_minhash_stars, op6_warc_chunks, op7_multiprobe_hashing, op8_nearest_centroid, op9_reply_trees, op10_disclosure]
    return {f.__name__: f for f in found}


OP6_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages),
s AS (SELECT page_id, octet_length(body) AS payload_bytes, sha1(coalesce(body, ''::BLOB)) AS h FROM p),
d AS (
  SELECT page_id, payload_bytes, max(page_id) OVER (PARTITION BY h) AS stored,
    list_aggregate(list_transform(range(32), lambda i:
      substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + CAST(
        ((('0x' || substr(h, CAST(1 + (i // 8) * 10 AS INT), 10))::BIGINT >> (35 - 5 * (i % 8))) & 31) AS INT), 1)), 'string_agg', '') AS payload_digest
  FROM s)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes, payload_digest,
  CASE WHEN page_id < stored THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN page_id < stored THEN stored END AS refers_to
FROM d
"""


OP9_SQL = """
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')) v(conv_id, turn, role, text)),
e AS (SELECT *, replace(replace(text, '\\', '\\\\'), '<|', '<\\|') AS et, replace(replace(role, '\\', '\\\\'), '<|', '<\\|') AS er FROM t)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(8 + length(er) + 1 + length(et) + 8) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op6_warc_chunks": OP6_SQL, "op9_reply_trees": OP9_SQL}
