"""Corpus cleaning over the documents table, stage by stage.

Each stage takes (spark, docs, sf_dir) and returns rows that the next one reads; all but the last return the columns
of documents. Language identification drops rows that it rejects; the similarity join keeps one document of each
group; suffix-array dedup cuts repeated bytes out of texts (and refreshes n_chars); decontamination drops documents
that contain a benchmark item; the last stage adds token ids.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigmine.llm import op01_jaccard_join, op03_sentencepiece, op04_decontamination, op09_suffix_dedup, op10_language_id
from twigmine.llm.state import delete, own_folder


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return op10_language_id.accept_languages(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return op01_jaccard_join.drop_near_copies(docs)


def repeated_bytes(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    left = op09_suffix_dedup.remove_repeated_bytes(docs)
    return left.withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def benchmark_free(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return op04_decontamination.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return op03_sentencepiece.encode(docs, op03_sentencepiece.load_model(spark))


STAGES = [
    ("language_id", language),
    ("jaccard_join", near_copies),
    ("suffix_dedup", repeated_bytes),
    ("decontamination", benchmark_free),
    ("sentencepiece", tokens),
]

#: Sketches and tokenizers have no SQL form: tests hold every stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over documents, each written to the shared folder and read again, after which its input goes."""
    folder = own_folder(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}-{name}")
        docs = spark.read.parquet(f"{folder}/{k}-{name}")
        if k:
            delete(spark, f"{folder}/{k - 1}-{STAGES[k - 1][0]}")
    return docs
