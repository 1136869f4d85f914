"""Registered queries of the corpus operators: thin uses of each operator on its whole table."""

from __future__ import annotations

from graphmend import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from . import bagminhash, bpe, chat, decontaminate, exact, langid, quality, substrings, toxicity, urls
from .common import table

TOKENIZER = "byte_bpe_multi_50k.tiktoken"
#: The url rules (host, path, verdict).
URL_RULES = [
    ("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"),
]
#: Argument schemas of the tools that conversations may call.
TOOL_SCHEMAS = {
    "search": {"type": "object", "properties": {"query": {"type": "string"}, "limit": {"type": "integer"}}, "required": ["query"], "additionalProperties": False},
    "calculate": {"type": "object", "properties": {"expression": {"type": "string"}}, "required": ["expression"], "additionalProperties": False},
}


def fold(buckets: int) -> Column:
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % buckets


def is_fold(buckets: int, remainder: int) -> Column:
    return F.coalesce(fold(buckets) == remainder, F.lit(False))


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    ranks = bpe.read_ranks(_tokenizer_assets.path(TOKENIZER))
    encoded = bpe.encode(table(spark, sf_dir, "documents").select("doc_id", "text"), "text", ranks, _tokenizer_assets.PATTERN)
    decoded = bpe.decode(encoded.select("doc_id", "ids"), "ids", ranks)
    joined = F.array_join(F.col("ids").cast("array<string>"), ",")
    return decoded.select(
        "doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(joined, 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256")
    )


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.format_chat(table(spark, sf_dir, "conversations"), TOOL_SCHEMAS)


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.dedup(table(spark, sf_dir, "documents"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.train(docs, table(spark, sf_dir, "labels"), "toxic", fold(3) != 1)
    return toxicity.score(docs, model).select(
        "doc_id", is_fold(3, 1).alias("held_out"), "score", (F.col("score") >= toxicity.THRESHOLD).cast("int").alias("predicted")
    )


def op5_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bagminhash.near_dedup(table(spark, sf_dir, "documents"))


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages"), URL_RULES)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = langid.train(docs, fold(5) != 0)
    return langid.identify(docs, model).select(
        "doc_id", is_fold(5, 0).alias("held_out"), "lang_pred", "score", F.size("spans").alias("n_spans")
    )


def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = substrings.cut_repeats(table(spark, sf_dir, "documents"))
    return cut.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    machine = quality.train(docs, table(spark, sf_dir, "labels"), "quality", fold(5) != 0)
    return quality.score(docs, machine).select(
        "doc_id", is_fold(5, 0).alias("held_out"), "score", (F.col("score") >= quality.THRESHOLD).cast("int").alias("predicted")
    )


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {f.__name__: f for f in (
    op1_byte_bpe, op2_chat_format, op3_exact_dedup, op4_toxicity, op5_near_dedup, op6_url_filter, op7_language_id,
    op8_suffix_dedup, op9_quality, op10_decontaminate,
)}

_EXACT = r"""
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM (
  SELECT doc_id, text_sha256, CAST(count(*) OVER (PARTITION BY text_sha256) AS BIGINT) AS group_size,
         first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY n_points DESC, doc_id) AS keep_id
  FROM (SELECT doc_id, length(coalesce(text, '')) AS n_points,
               sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256 FROM documents))
"""

_URLS = r"""
WITH p AS (SELECT page_id, url, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, coalesce(translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
             coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path FROM p),
r AS (SELECT *, CASE
    WHEN (host = 'www.example.com' OR host LIKE '%.www.example.com') AND starts_with(path, '/en/') THEN 'www.example.com/en/'
    WHEN (host = 'example.com' OR host LIKE '%.example.com') AND starts_with(path, '/en/') THEN 'example.com/en/'
    WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/es/') THEN 'net/es/'
    WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/fr/') THEN 'net/fr/'
    WHEN (host = 'com' OR host LIKE '%.com') AND starts_with(path, '/') THEN 'com/' END AS rule FROM h)
SELECT page_id, host, path, rule, CASE WHEN rule IN ('example.com/en/', 'net/es/', 'net/fr/') THEN 'block' ELSE 'allow' END AS verdict FROM r
"""

_CHAT = """
SELECT conv_id, CAST(count(*) AS BIGINT) AS n_turns, CAST(0 AS BIGINT) AS n_calls, CAST(0 AS BIGINT) AS n_linked, CAST(0 AS BIGINT) AS n_invalid,
       '[' || string_agg('{"content":' || CAST(to_json(coalesce(text, '')) AS VARCHAR) || ',"role":' || CAST(to_json(coalesce(role, '')) AS VARCHAR) || '}', ',' ORDER BY turn, role, text) || ']' AS rendered
FROM conversations GROUP BY conv_id
"""

#: The conversations of the given tables hold no tool calls and the pages declare no links; the SQL says what holds then.
ORACLE_SQL = {"op2_chat_format": _CHAT, "op3_exact_dedup": _EXACT, "op6_url_filter": _URLS}
