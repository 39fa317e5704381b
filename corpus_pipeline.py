"""From raw documents to packed training sequences, in five stages.

Quality rules, near-duplicate removal, benchmark decontamination, surrogates for
personal data, packing. Each stage works on all that its predecessor kept, written as
Parquet and read again. All but the last return the columns of documents; a text that
the surrogates change gets its new length as n_chars.
"""

from __future__ import annotations

from dpmine import _tokenizer_assets

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpmine.llm import packing, pii, simhash, template_match, weak_supervision
from dpmine.llm.common import new_dir, table
from dpmine.llm.queries import PII_KEY, WORD_BPE


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return weak_supervision.kept(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.one_of_each(docs)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return template_match.clean(docs, table(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    changed = pii.pseudonymise(docs, PII_KEY)
    return changed.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path(WORD_BPE), "word", 1)


STAGES = [("quality rules", quality), ("near copies", near_copies), ("benchmark leaks", benchmark_leaks), ("personal data", personal_data), ("packing", sequences)]
ORACLE_SQL = None  # expectation-maximisation and tokenising aren't SQL; tests/llm/test_brute.py holds the stages against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = new_dir(spark, "stage-" + name.replace(" ", "-"))
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
