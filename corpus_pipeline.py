"""The corpus pipeline: five stages over documents, each written as Parquet and reread by the next.

Every stage takes (spark, docs, sf_dir), works on all that its predecessor kept and
returns the columns of documents; the last returns the tokens of each document.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lockstride.llm import bpe, decontaminate, line_dedup, near_dup, toxicity
from lockstride.llm.support import scratch_path


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the deobfuscating toxicity score rejects go."""
    return toxicity.drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of fuzzily equal lines one occurrence stays; n_chars follows the text."""
    return line_dedup.dedup_lines(docs, length_col="n_chars")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each SimHash group stays."""
    return near_dup.drop_near_duplicates(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a word window of a benchmark item go."""
    return decontaminate.drop_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-level BPE tokens of the documents left, with slice offsets and the result of decoding them again."""
    return bpe.encode(docs)


STAGES = [("toxicity", drop_toxic), ("line_dedup", dedup_lines), ("simhash_near_dup", drop_near_duplicates),
          ("decontamination", drop_leaks), ("byte_bpe", encode)]

# fitted models, SimHash and BPE are beyond SQL; the stages are tested against brute force
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = scratch_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
