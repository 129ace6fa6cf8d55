"""Matrix factorisation and logistic regression as bipartite supersteps."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockstride.functions.hashing import portable_bucket
from lockstride.functions.scratch import cut


def factorize(ratings: DataFrame, rank: int = 4, iters: int = 5, lr: float = 0.001, reg: float = 0.01, solver: str = "bsp_gd"):
    """(side, id, f, x) and a trace of step, rmse, from ratings (user, item, rating).

    Users take a full gradient step against the items' factors, then items against the
    users' new ones. 'als' hands the same ratings to the library's alternating least squares.
    """
    r = ratings.select("user", "item", F.col("rating").cast("double").alias("rating"))
    if solver == "als":
        from pyspark.ml.recommendation import ALS

        m = ALS(rank=rank, maxIter=iters, regParam=reg, userCol="user", itemCol="item", ratingCol="rating", seed=1).fit(
            r.select(F.col("user").cast("int"), F.col("item").cast("int"), "rating"))
        sides = [m.userFactors.select(F.lit(s).alias("side"), F.col("id").cast("bigint").alias("id"), F.posexplode("features").alias("f", "x")) if s == "user" else
                 m.itemFactors.select(F.lit(s).alias("side"), F.col("id").cast("bigint").alias("id"), F.posexplode("features").alias("f", "x")) for s in ("user", "item")]
        return sides[0].unionByName(sides[1]).withColumn("x", F.col("x").cast("double")), []
    r = r.persist()

    def start(side):
        ids = r.select(F.col(side).alias("id")).distinct()
        f = [((portable_bucket(F.col("id") * rank + i, 1000) + 1) / 1000.0 - 0.5) / rank for i in range(rank)]
        return cut(ids.select("id", F.array(*[x.cast("double") for x in f]).alias("p")), "factors")

    u, v, trace = start("user"), start("item"), []

    def joined():
        return r.join(u.toDF("user", "p"), "user").join(v.toDF("item", "q"), "item").withColumn(
            "err", F.col("rating") - F.aggregate(F.zip_with("p", "q", lambda a, b: a * b), F.lit(0.0), lambda s, d: s + d))

    def step(side, own, other, old):
        g = joined().groupBy(F.col(side).alias("id")).agg(*[F.sum(F.col("err") * F.element_at(other, i + 1)).alias(f"g{i}") for i in range(rank)])
        new = F.array(*[F.element_at("p", i + 1) + F.lit(lr) * (F.col(f"g{i}") - F.lit(reg) * F.element_at("p", i + 1)) for i in range(rank)])
        return cut(old.join(g, "id").select("id", new.alias("p")), "factors")

    for t in range(iters):
        u = step("user", "p", "q", u)
        v = step("item", "q", "p", v)
        trace.append({"step": t, "rmse": float(joined().agg(F.sqrt(F.avg(F.col("err") * F.col("err")))).first()[0] or 0.0)})
    r.unpersist()
    long = [d.select(F.lit(s).alias("side"), "id", F.posexplode("p").alias("f", "x")) for s, d in (("user", u), ("item", v))]
    return long[0].unionByName(long[1]), trace


def scaled(samples: DataFrame) -> DataFrame:
    """Values divided by the largest row sum of magnitudes, so that no row exceeds 1."""
    most = samples.groupBy("sample").agg(F.sum(F.abs("x")).alias("n")).agg(F.greatest(F.max("n"), F.lit(1.0)).alias("m"))
    return samples.crossJoin(F.broadcast(most)).select("sample", "feature", (F.col("x") / F.col("m")).alias("x"))


def _logistic(samples: DataFrame, labels: DataFrame, iters: int, update):
    d = samples.join(labels.select("sample", "y"), "sample").select("sample", "feature", "x", "y").persist()
    w = cut(d.select("feature").distinct().withColumn("weight", F.lit(0.0)), "weights")
    n = d.select("sample").distinct().count()
    trace = []
    for t in range(iters):
        margin = d.join(w, "feature").groupBy("sample", "y").agg(F.sum(F.col("x") * F.col("weight")).alias("m"))
        q = cut(margin.select("sample", "y", "m", (1 / (1 + F.exp(F.col("y") * F.col("m")))).alias("q")), "margins")
        e = q.agg(F.sum(F.log1p(F.exp(-F.col("y") * F.col("m")))).alias("loss"), F.avg(F.when(F.col("y") * F.col("m") > 0, 1.0).otherwise(0.0)).alias("acc")).first()
        trace.append({"step": t, "logloss": e["loss"], "accuracy": e["acc"]})
        w = cut(update(d.join(q.select("sample", "q"), "sample"), w, n), "weights")
    d.unpersist()
    return w, trace


def boosted_logistic(samples: DataFrame, labels: DataFrame, iters: int = 5, smoothing: float = 0.0):
    """(feature, weight) and trace: all features take their own boosting step at once; rows must sum to at most 1 in magnitude (see scaled)."""

    def update(d, w, n):
        yx = F.col("y") * F.col("x")
        g = d.groupBy("feature").agg(F.coalesce(F.sum(F.when(yx > 0, F.col("q") * F.abs("x"))), F.lit(0.0)).alias("p"), F.coalesce(F.sum(F.when(yx < 0, F.col("q") * F.abs("x"))), F.lit(0.0)).alias("m"))
        p, m = F.col("p") + F.lit(smoothing), F.col("m") + F.lit(smoothing)
        step = F.when((p > 0) & (m > 0), F.lit(0.5) * F.log(p / m)).otherwise(F.lit(0.0))
        return w.join(g, "feature").select("feature", (F.col("weight") + step).alias("weight"))

    return _logistic(samples, labels, iters, update)


def logistic_gd(samples: DataFrame, labels: DataFrame, iters: int = 5, lr: float = 1.0, l2: float = 0.0):
    """The same model by full gradient steps."""

    def update(d, w, n):
        g = d.groupBy("feature").agg(F.sum(F.col("y") * F.col("q") * F.col("x")).alias("g"))
        return w.join(g, "feature").select("feature", (F.col("weight") + F.lit(lr) * (F.col("g") / n - F.lit(2 * l2) * F.col("weight"))).alias("weight"))

    return _logistic(samples, labels, iters, update)


def loss_after(w: DataFrame, samples: DataFrame, labels: DataFrame) -> float:
    m = samples.join(labels, "sample").join(w, "feature").groupBy("sample", "y").agg(F.sum(F.col("x") * F.col("weight")).alias("m"))
    return float(m.agg(F.sum(F.log1p(F.exp(-F.col("y") * F.col("m"))))).first()[0] or math.nan)
