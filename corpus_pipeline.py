"""Documents to training sequences: five stages, each over all that the one before has kept.

Every stage is written as Parquet in the shared folder and read again, so a lost executor costs
the tasks it held and nothing before the stage. All but the last return the documents' columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hashadvice.llm import exact_dedup, lang_id, ngram_join, packing, secrets
from hashadvice.llm.common import ship, small_batches, written


#: The languages that stay.
WANTED = ("de", "en", "es", "fr")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted to be in none of the wanted languages, or without any letter, go."""
    ship(spark)
    return lang_id.keep_known(docs, WANTED)


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the row with the largest doc_id stays."""
    ship(spark)
    return exact_dedup.drop_copies(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by 0.8 of their five-word shingles, the smallest doc_id stays."""
    ship(spark)
    return ngram_join.drop_near_copies(docs)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by a mark; all documents stay."""
    ship(spark)
    with small_batches(spark):
        return secrets.redact(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of at most 4096 tokens; sources in proportion to the root of their tokens."""
    ship(spark)
    with small_batches(spark):
        return packing.pack(docs).withColumn("ids_crc32", F.crc32("ids"))


STAGES = [
    ("language_id", language_id),
    ("exact_dedup", exact_copies),
    ("near_dedup", near_copies),
    ("secret_scan", secret_scan),
    ("packing", pack_sequences),
]

#: Neither the language model nor the tokenizer can be said in SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
