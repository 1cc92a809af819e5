"""The queries of this subpackage by name, each over its whole table, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgemine.llm import chat, fingerprint, main_text, mixing, near_dup, pieces, quality, repeats, secrets, url_filter
from edgemine.session import table

#: The rules of the URL query: host, path, verdict.
URL_RULES = [
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "allow"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
]


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = spark.createDataFrame(URL_RULES, "host string, path string, verdict string")
    return url_filter.judged(table(spark, sf_dir, "pages"), rules)


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixed(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    counts = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    fences = [F.col(f"fences.{m}").alias(f"fence_{m[2:]}") for m in quality.METRICS]
    return quality.judged(docs).select("doc_id", *(f"q.{c}" for c in counts), "q.base_failed", "kept", *fences)


def op4_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.compared(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op5_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text.extracted(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


def op6_chat_preferences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.preferences(chat.branches(table(spark, sf_dir, "conversations")))


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.findings(table(spark, sf_dir, "documents"))


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"), n=2, percent=80)


def op9_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.without_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), length=100, digest=True)


def op10_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encoded(table(spark, sf_dir, "documents").select("doc_id", "text"), digests=True)


def queries() -> dict:
    found = (op1_url_filter, op2_mixing, op3_quality_rules, op4_fingerprints, op5_main_text, op6_chat_preferences, op7_secrets, op8_near_duplicates, op9_repeats, op10_pieces)
    return {q.__name__: q for q in found}


OP1_SQL = r"""
WITH located AS (
  SELECT page_id,
         CASE WHEN contains(url, '://') THEN regexp_extract(substr(url, instr(url, '://') + 3), '^([^/?#]*)([^?#]*)', 1) ELSE '' END AS raw_host,
         CASE WHEN contains(url, '://') THEN regexp_extract(substr(url, instr(url, '://') + 3), '^([^/?#]*)([^?#]*)', 2) ELSE '' END AS path
  FROM pages),
named AS (
  SELECT row_number() OVER () AS r, page_id, translate(raw_host, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, path FROM located),
rules(h, p, v) AS (VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'allow'), ('example.net', '/de/8', 'block'), ('org', '/es/', 'block'))
SELECT page_id, any_value(host) AS host, any_value(path) AS path,
       arg_max(h || p, length(h || p)) AS rule, coalesce(arg_max(v, length(h || p)), 'allow') AS verdict
FROM named LEFT JOIN rules ON (host = h OR host LIKE '%.' || h) AND starts_with(path, p)
GROUP BY r, page_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_url_filter": OP1_SQL, "op2_mixing": mixing.SQL, "op6_chat_preferences": chat.SQL}
