"""Superstep splitting: a step whose messages are too many runs in parts, each for one hash class of targets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockstride.functions.hashing import portable_bucket

from .stage import Stage


class NotSplittable(ValueError):
    pass


def of_class(df: DataFrame, col: str, splits: int, s: int) -> DataFrame:
    """The rows of the s-th of `splits` hash classes; the hash mixes all bits, takes ids of any type and nulls."""
    return df.where(F.pmod(F.xxhash64(col), F.lit(splits)) == s)


def choose_splits(total_bytes: float, budget_bytes: float) -> int:
    return max(1, -(-int(total_bytes) // max(1, int(budget_bytes))))


def wedge_bytes(edges: DataFrame, bytes_per_id: int = 16) -> int:
    """Bytes of all neighbour lists sent to all neighbours: the sum of squared degrees times a width."""
    d = edges.groupBy("src").agg(F.count("*").alias("d"))
    return int((d.agg(F.sum(F.col("d") * F.col("d"))).first()[0] or 0) * bytes_per_id)


def check_splittable(stage: Stage | None, edges: DataFrame, max_message_bytes: int, bytes_per_id: int = 16, commutes: bool | None = None) -> None:
    """Updates of parts must commute, and no single message may exceed one target's buffer."""
    if not (commutes if commutes is not None else stage.commutes):
        raise NotSplittable("partial updates must commute")
    most = edges.groupBy("src").agg(F.count("*").alias("d")).agg(F.max("d")).first()[0] or 0
    if most * bytes_per_id > max_message_bytes:
        raise NotSplittable(f"one message of {most * bytes_per_id} bytes exceeds {max_message_bytes}")


def planned_splits(stage: Stage, edges: DataFrame, budget_bytes: int, bytes_per_id: int = 16) -> int:
    """Splits that keep the lists delivered at once under a budget, after the preconditions have been checked."""
    check_splittable(stage, edges, budget_bytes, bytes_per_id)
    return choose_splits(wedge_bytes(edges, bytes_per_id), budget_bytes)


def split_profile(edges: DataFrame, n_splits: int) -> DataFrame:
    """(split, messages): neighbour-list entries that each class of targets receives."""
    d = edges.groupBy("src").agg(F.count("*").alias("d"))
    return (edges.select("src", "dst").join(d, "src").groupBy(portable_bucket("dst", n_splits).alias("split")).agg(F.sum("d").alias("messages")))
