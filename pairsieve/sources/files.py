"""Readers and writers of corpora: aligned text files, tab-separated text, JSON lines, Parquet, score files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairsieve.sources.views import numbered

PAIRS = T.StructType(
    [T.StructField("pair_id", T.LongType(), False), T.StructField("src", T.StringType()), T.StructField("tgt", T.StringType())]
)


def read_lines(spark: SparkSession, path: str, name: str) -> DataFrame:
    """(pair_id, name): lines of one text file, numbered from 1 by file order.

    The number is the place within a file split after those before it, found from the splits' sizes; lines never
    depend on how rows are partitioned later. A folder is read in order of its file names.
    """
    rows = spark.read.text(path).select(
        F.col("_metadata.file_path").alias("f"), F.col("_metadata.file_block_start").alias("b"), F.monotonically_increasing_id().alias("m"),
        F.col("value").alias(name),
    )
    return numbered(rows, "f", "b", "m", name="pair_id").select("pair_id", name)


def read_aligned(spark: SparkSession, src_path: str, tgt_path: str) -> DataFrame:
    """Pairs of two line-aligned files. Lines without a partner have a null on the other side."""
    return read_lines(spark, src_path, "src").join(read_lines(spark, tgt_path, "tgt"), "pair_id", "full")


def read_tsv(spark: SparkSession, path: str) -> DataFrame:
    """Pairs of a file with an id, a source and a target column; no quoting."""
    return spark.read.schema(PAIRS).option("sep", "\t").option("quote", "").csv(path)


def read_json(spark: SparkSession, path: str) -> DataFrame:
    """Pairs of JSON lines with the fields pair_id, src and tgt."""
    return spark.read.schema(PAIRS).json(path)


def read_pairs(spark: SparkSession, path: str) -> DataFrame:
    """Pairs of a Parquet folder; further columns pass through."""
    return spark.read.parquet(path)


def write_by_verdict(judged: DataFrame, path: str) -> None:
    """Judged pairs as Parquet, one folder per verdict, so that a reader of the survivors never touches the rest."""
    judged.withColumn("verdict", F.coalesce("rejected_by", F.lit("kept"))).write.mode("overwrite").partitionBy("verdict").parquet(path)


def write_scores(scored: DataFrame, path: str, score: str = "score") -> None:
    """One score per line in the order of pair_id, over text files whose names sort in that order."""
    ordered = scored.select("pair_id", F.col(score).cast("string").alias("value")).repartitionByRange("pair_id").sortWithinPartitions("pair_id")
    ordered.select("value").write.mode("overwrite").text(path)
