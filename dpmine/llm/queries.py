"""The queries over this subpackage's operators, with production parameters on whole tables, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from dpmine import _tokenizer_assets

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import elias_fano, packing, phrase_dedup, pii, separator_scan, sharding, simhash, template_match, warc, weak_supervision
from .common import table

BYTE_BPE, WORD_BPE = "byte_bpe_50k.json", "word_bpe_49k.json"
#: Stands for a secret that a real run takes from its key store.
PII_KEY = "corpus-key-1"
SHARDS = [f"shard-{k:04d}" for k in range(256)]


def op1_separator_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of the word tokenizer, its own end id 49407 behind each document."""
    return separator_scan.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path(WORD_BPE), "word", 49_407)


def op6_elias_fano(spark: SparkSession, sf_dir: str) -> DataFrame:
    return elias_fano.read_shards(elias_fano.write_shards(table(spark, sf_dir, "documents"), _tokenizer_assets.path(BYTE_BPE), "units", 2))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.read_archives(warc.write_archives(table(spark, sf_dir, "pages"))).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP8_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
h AS (SELECT page_id, octet_length(encode(html)) AS payload_bytes, sha1(html) AS hex FROM p),
f AS (SELECT *, min(page_id) OVER (PARTITION BY hex, payload_bytes) AS first_id FROM h)
SELECT page_id, payload_bytes,
  array_to_string([substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr(hex, 1 + 5 * (i // 4), 5))::BIGINT >> (15 - 5 * (i % 4))) & 31)::INT, 1) FOR i IN range(32)], '') AS payload_digest,
  CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> first_id THEN first_id END AS refers_to
FROM f
"""


def op10_permutation_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id")
    return sharding.place(docs, F.col("doc_id"), sharding.fill_table(SHARDS)).select("doc_id", "slot", "shard")


QUERIES = {f.__name__: f for f in (op1_separator_scan, op6_elias_fano, op8_warc, op10_permutation_table)}
ORACLES = {"op8_warc": OP8_SQL}


def op2_weak_supervision(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return weak_supervision.judge(docs, keep_text=False).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "posterior")


def op5_template_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    return template_match.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("row")


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


QUERIES |= {f.__name__: f for f in (op2_weak_supervision, op5_template_match, op7_simhash)}


def op4_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pii.pseudonymise(docs.withColumn("n_entities", pii.n_entities(F.col("text"))), PII_KEY)


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path(WORD_BPE), "word", 1)


QUERIES |= {f.__name__: f for f in (op4_surrogates, op9_packing)}


def op3_phrase_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return phrase_dedup.remove_repeats(table(spark, sf_dir, "documents")).drop("borders")


QUERIES |= {f.__name__: f for f in (op3_phrase_dedup,)}
