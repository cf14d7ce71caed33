"""Corpus pipeline: language ID, exact dedup, near dedup, decontamination, tokenisation.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last
return the columns of `documents`. run() writes each stage's rows as Parquet and
reads them again for the next one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from seqsig.llm import byte_bpe, decontaminate, exact_dedup, language_id, near_join
from seqsig.llm.common import materialise

LEAST_SCORE = 0.3


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text has a letter and whose language the classifier can tell; trained on a bounded sample of docs' own labels."""
    model = language_id.train(docs, skip_remainder=None)
    rows = docs.select(F.struct("*").alias("row"), "text")  # whatever the columns are called
    told = language_id.identify(rows, model, keep=["row"]).where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE))
    return told.select("row.*")


def distinct_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.keep_one(docs)


def distinct_sets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, Jaccard similarity 0.8."""
    return near_join.keep_one(docs, width=5, percent=80)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return byte_bpe.encode_column(docs, *byte_bpe.public_vocabulary(), keep=["doc_id", "lang", "source"])


STAGES = [
    ("language_id", known_language),
    ("exact_dedup", distinct_texts),
    ("ngram_jaccard", distinct_sets),
    ("decontaminate", without_benchmark),
    ("byte_bpe", tokens),
]

# Kernel scores, edit matching and merges are beyond SQL: tests hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialise(docs, name)
    return docs
