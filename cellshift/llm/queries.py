"""Thin queries of the ten operators over the given tables, and the SQL of those that SQL expresses."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontamination, html_wrapper, langid, packing, pii, quality, sharding, simhash, toxicity
from .common import table


def _fold(n: int):
    """crc32 of the id as text, modulo n; a null id counts as remainder 0."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % n, F.lit(0))


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents", "doc_id", "text"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    model = langid.fit(docs, _fold(4) != 2)
    return langid.identify(docs, model).select("doc_id", (_fold(4) == 2).alias("held_out"), "lang_pred", "score")


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    model = toxicity.fit(docs, table(spark, sf_dir, "labels", "doc_id", "toxic"), _fold(5) != 0)
    return toxicity.score_documents(docs, model).select("doc_id", (_fold(5) == 0).alias("held_out"), "score", "predicted")


def op4_html_wrapper(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_wrapper.extract_pages(table(spark, sf_dir, "pages", "page_id", "url", "html")).select("page_id", "url", "text", "n_chars")


def op5_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    messages = table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")
    # tool calls where assistants send them, and plain turns as calls of ``reply``
    (calls, results), (asked, told) = chat.reply_messages(messages), chat.tool_messages(messages)
    linked = chat.link(calls.unionByName(asked), results.unionByName(told))
    return linked.select("conv_id", "call_id", "call_turn", "result_turn", "status", "valid", "cyclic", "position", "repeats", F.md5(F.col("json").cast("binary")).alias("json_md5"), F.length("json").cast("long").alias("json_chars"))


OP5_SQL = """
WITH calls AS (
  SELECT conv_id, CAST(turn AS VARCHAR) AS call_id, min(turn) AS turn, min(text) AS text, count(*) AS n
  FROM conversations WHERE role = 'user' GROUP BY 1, 2),
results AS (
  SELECT conv_id, CAST(turn - 1 AS VARCHAR) AS call_id, min(turn) AS turn, min(text) AS text, count(*) AS n
  FROM conversations WHERE role = 'assistant' GROUP BY 1, 2),
linked AS (
  SELECT coalesce(c.conv_id, r.conv_id) AS conv_id, coalesce(c.call_id, r.call_id) AS call_id, c.turn AS call_turn, r.turn AS result_turn,
    CASE WHEN c.n IS NULL THEN 'no_call' WHEN r.n IS NULL THEN 'no_result' ELSE 'linked' END AS status,
    c.n IS NOT NULL AND coalesce(length(c.text), 0) > 0 AS valid, FALSE AS cyclic, coalesce(c.n, 0) + coalesce(r.n, 0) AS repeats,
    '{"arguments":' || CASE WHEN c.n IS NULL THEN 'null' ELSE '{' || CASE WHEN c.turn >= 2 THEN '"reply_to":"' || CAST(c.turn - 2 AS VARCHAR) || '"' ELSE '' END
      || CASE WHEN c.turn >= 2 AND c.text IS NOT NULL THEN ',' ELSE '' END || CASE WHEN c.text IS NULL THEN '' ELSE '"text":' || CAST(to_json(c.text) AS VARCHAR) END || '}' END
      || ',"id":"' || coalesce(c.call_id, r.call_id) || '","name":"' || CASE WHEN c.n IS NULL THEN '' ELSE 'reply' END
      || '","result":' || coalesce(CAST(to_json(r.text) AS VARCHAR), 'null') || '}' AS json
  FROM calls c FULL OUTER JOIN results r ON c.conv_id = r.conv_id AND c.call_id = r.call_id)
SELECT conv_id, call_id, call_turn, result_turn, status, valid, cyclic,
  row_number() OVER (PARTITION BY conv_id ORDER BY coalesce(call_turn, result_turn), call_id, json) - 1 AS position,
  repeats, md5(json) AS json_md5, length(json) AS json_chars
FROM linked
"""


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_rules(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op7_string_tiling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.tile(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))


def op8_external_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    out = sharding.external_shuffle(docs)
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text")).select("doc_id", "fingerprint", "component_id")


def op10_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    found = pii.detect(docs, pii.fit(docs))
    counts = [F.size(F.filter("base", pii.of_kind(i))).cast("long").alias(f"n_{k}") for i, k in enumerate(pii.BASE)]
    return found.select("doc_id", *counts, F.sha2(pii.listed(F.col("base")), 256).alias("base_sha256"), pii.listed(F.col("spans")).alias("spans"))


QUERIES = [op1_packing, op2_language_id, op3_toxicity, op4_html_wrapper, op5_tool_calls, op6_quality_rules, op7_string_tiling, op8_external_shuffle, op9_simhash, op10_personal_data]


def queries() -> dict:
    return {f.__name__: f for f in QUERIES}


def oracle_sql() -> dict[str, str]:
    return {"op5_tool_calls": OP5_SQL}
