"""Choosing the first rows of each group without sorting a group in one task."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .hashing import portable_bucket, portable_bucket_sql

TIES = 1 << 30
SUBS = 1024
# bins an octave of the value, and a shift that keeps powers of two off the bins' bounds
_PER_OCTAVE, _SHIFT = 64, 0.0137


def magnitude_bin(value: Column) -> Column:
    """Size of a positive value on a grid of 64 steps an octave."""
    return F.floor(F.log2(value) * F.lit(_PER_OCTAVE) + F.lit(_SHIFT))


def rank_order_sql(value: str, id_: str) -> str:
    """The order in which within_quota() takes rows."""
    return f"floor(log2({value}) * {_PER_OCTAVE} + {_SHIFT}e0) DESC, {portable_bucket_sql(id_, TIES)}, {id_}"


def within_quota(rows: DataFrame, by: list[str], value: str, id_col: str, quota: DataFrame) -> DataFrame:
    """The rows among the first `q` of their group, `quota` being a small table (by..., q).

    Order: magnitude bin of `value`, largest first, then a hash of the id, then the id.
    Bins and then shares of the hash are counted, map-side first; only the rows in the
    share where the quota ends are ranked, so a group is never sorted as a whole.
    """
    cols = rows.columns
    same = lambda a, b: reduce(lambda x, y: x & y, [F.col(f"{a}.{c}").eqNullSafe(F.col(f"{b}.{c}")) for c in by])
    r = rows.withColumns({"__bin": magnitude_bin(F.col(value)), "__tie": portable_bucket(id_col, TIES)})
    r = r.withColumn("__sub", F.floor(F.col("__tie") / (TIES // SUBS)))

    def ends(counts: DataFrame, key: str, order: Column, left: DataFrame, q: str) -> DataFrame:
        """(by..., __end, __rest): where the quota ends, and what is left of it there."""
        w = W.partitionBy(*by).orderBy(order)
        upto = counts.withColumn("__upto", F.sum("__n").over(w)).alias("u").join(F.broadcast(left).alias("l"), same("u", "l"))
        upto = upto.where((F.col("__upto") > F.col(q)) & (F.col("__upto") - F.col("__n") <= F.col(q)))
        return upto.select(*[F.col(f"u.{c}").alias(c) for c in by], F.col(f"u.{key}").alias("__end"), (F.col(q) - F.col("__upto") + F.col("__n")).alias("__rest"))

    bins = ends(r.groupBy(*by, "__bin").agg(F.count("*").alias("__n")), "__bin", F.col("__bin").desc(), quota.select(*by, "q"), "q")
    r = r.alias("r").join(F.broadcast(quota.select(*by, F.col("q").alias("__q"))).alias("q"), same("r", "q")).select("r.*", "__q")
    r = r.alias("r").join(F.broadcast(bins).alias("b"), same("r", "b"), "left").select("r.*", F.col("__end").alias("__bin_end"), F.col("__rest").alias("__bin_rest"))
    sure = r.where("__q > 0 and (__bin_end is null or __bin > __bin_end)")
    edge = r.where("__bin = __bin_end and __bin_rest > 0")
    subs = ends(edge.groupBy(*by, "__sub").agg(F.count("*").alias("__n")), "__sub", F.col("__sub").asc(),
                bins.select(*by, F.col("__rest").alias("__left")), "__left")
    edge = edge.alias("r").join(F.broadcast(subs).alias("s"), same("r", "s"), "left").select("r.*", F.col("__end").alias("__sub_end"), F.col("__rest").alias("__sub_rest"))
    more = edge.where("__sub_end is null or __sub < __sub_end")
    last = edge.where("__sub = __sub_end and __sub_rest > 0")
    last = last.withColumn("__r", F.row_number().over(W.partitionBy(*by).orderBy("__tie", id_col))).where("__r <= __sub_rest")
    return sure.select(*cols).unionAll(more.select(*cols)).unionAll(last.select(*cols))
