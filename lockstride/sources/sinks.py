"""Writing results: vertices, edges and label distributions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def save(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error", partition_by=None) -> None:
    """Task-parallel write; the committer moves files into place only when the job succeeds."""
    w = df.write.format(fmt).mode(mode)
    (w.partitionBy(partition_by) if partition_by else w).save(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int, mode: str = "overwrite") -> None:
    """A table bucketed and sorted by `key`: later joins on it need no exchange."""
    df.write.mode(mode).bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def label_maps(scores: DataFrame) -> DataFrame:
    """(id, labels map, confidence of the best) from long rows (id, label, score, rank)."""
    return scores.groupBy("id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("label", "score")))).alias("labels"), F.max("score").alias("confidence"))
