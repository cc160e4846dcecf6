"""Five stages from raw documents to token ids, each written as Parquet and read back by the next.

Stages take and return the columns of ``documents``; the last returns doc_id, lang, source, n_tokens and ids.
Empty tables, null or empty texts, repeated rows and extra columns have the results that the operators
state for them; a stage never fails on them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm import bpe, exact_dedup, mixing, simhash, toxicity
from pairsieve.llm.queries import tokenizer_path
from pairsieve.runtime import table, written


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Links of SimHash fingerprints (three-word shingles, two bits at most, as in op8) and links by similarity (five-word
    shingles, 0.8 or more), which fingerprints alone would lose in part."""
    return simhash.drop_near_copies(docs, find=simhash.near_or_similar_texts)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    coded = bpe.encode(docs, tokenizer_path(), keep=["doc_id", "lang", "source"])
    return coded.select("doc_id", "lang", "source", F.size("ids").cast("long").alias("n_tokens"), "ids")


STAGES = [
    ("toxicity", without_toxic),
    ("exact dedup", without_copies),
    ("near dedup", without_near_copies),
    ("mixing", mixed),
    ("bpe", encoded),
]

#: The trained toxicity model has no form in SQL; tests hold every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}", compact=False)
    return docs
