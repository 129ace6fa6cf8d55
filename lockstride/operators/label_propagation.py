"""Label propagation with trimming as supersteps, and the measures on its result."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from lockstride.functions.hashing import portable_bucket, portable_bucket_sql, quantise, quantise_sql
from lockstride.functions.scratch import cut
from lockstride.plans.engine import Engine, RunResult, Scripted
from lockstride.plans.stage import Stage, StageCall
from lockstride.sources.graph import PropertyGraph


def label_propagation(g: PropertyGraph, seeds: DataFrame, iters: int = 2, top_n: int | None = 3, normalize: str = "incoming", clamp_seeds: bool = False,
                      renormalize: bool = False, exchange: str = "combine", schedule: str = "sync", blocks: int = 4, result: bool = False,
                      **engine) -> DataFrame | RunResult:
    """(id, label, score, rank) from seeds (id, label, score).

    A step sends every label of a vertex with its weighted score along its out-edges; the
    target divides by the sum of its incoming weights, which is taken once over all edges,
    labelled sender or not, and keeps its `top_n` labels (ties by label). `exchange`
    'combine' sums before the shuffle; 'by_target' moves raw messages and sums at the
    target. `schedule` 'blocked_async' is the baseline that lets hash blocks of vertices
    take their turn within an iteration, each reading the newest labels; there a vertex
    keeps its labels until its block's turn. The other arguments go to the engine.
    """
    if top_n is not None and top_n < 1:
        raise ValueError("top_n must be at least 1")
    if schedule not in ("sync", "blocked_async") or exchange not in ("combine", "by_target"):
        raise ValueError(f"unknown schedule or exchange: {schedule}, {exchange}")
    by = {"incoming": "dst", "outgoing": "src"}.get(normalize)
    e = g.edges.select("src", "dst", "weight")
    if by:
        base = e.groupBy(by).agg(F.sum("weight").alias("__b"))
        e = e.join(base, by).where("__b > 0").select("src", "dst", (F.col("weight") / F.col("__b")).alias("w"))
    else:
        e = e.withColumnRenamed("weight", "w")
    e = e.repartition("src").persist()
    start = cut(seeds.select("id", "label", F.col("score").cast("double").alias("score")), "seeds")
    own = start.select("id").distinct()
    per = W.partitionBy("id")
    asynchronous = schedule == "blocked_async"

    def block(ctx):
        return portable_bucket("dst", blocks) == ctx.step % blocks

    def scatter(e, s, ctx):
        e = e.where(block(ctx)) if asynchronous else e
        return e.join(s.select(F.col("id").alias("src"), "label", "score"), "src").select("dst", "label", (F.col("w") * F.col("score")).alias("x"))

    def gather(s, m, ctx):
        if "score" not in m.columns:
            m = m.repartition("dst").groupBy("dst", "label").agg(F.sum("x").alias("score"))
        new = m.select(F.col("dst").alias("id"), "label", "score")
        if clamp_seeds:
            fixed = start.where(portable_bucket("id", blocks) == ctx.step % blocks) if asynchronous else start
            new = new.join(own, "id", "left_anti").unionByName(fixed)
        if top_n is not None:
            new = new.withColumn("__r", F.row_number().over(per.orderBy(quantise("score").desc(), "label"))).where(F.col("__r") <= top_n).drop("__r")
        if renormalize:
            new = new.withColumn("score", F.col("score") / F.sum("score").over(per))
        if asynchronous:
            new = new.unionByName(s.where(portable_bucket("id", blocks) != ctx.step % blocks))
        return new

    stage = Stage("labels", gather, scatter, combine=(F.sum("x").alias("score"),), by=("dst", "label"), in_msg="dst bigint, label string, x double",
                  out_msg="dst bigint, label string, x double", width=32)
    # moving raw messages is the same stage with its combiner switched off
    changes = {"combine": None} if exchange == "by_target" else {}
    steps = iters * (blocks if asynchronous else 1)
    res = Engine(PropertyGraph(g.vertices, e), **engine).run(Scripted(lambda ctx: StageCall(stage, changes) if ctx.step < steps else None), start, e)
    e.unpersist()
    rank = F.row_number().over(per.orderBy(quantise("score").desc(), "label"))
    res.state = res.state.select("id", "label", "score", rank.alias("rank"))
    return res if result else res.state


def classify(scores: DataFrame) -> DataFrame:
    """(id, label, confidence): the best label of each vertex, ties by label."""
    return scores.where("rank = 1").select("id", "label", F.col("score").alias("confidence"))


def oracle(graph_sql: str, seeds_sql: str, iters: int, top_n: int | None, clamp: bool = False, renormalize: bool = False, final: str | None = None,
           blocks: int | None = None) -> str:
    parts = [graph_sql, "eb AS (SELECT src, dst, weight / sum(weight) OVER (PARTITION BY dst) AS w FROM e)", f"s0 AS ({seeds_sql})"]
    order = f"ORDER BY {quantise_sql('score')} DESC, label"
    steps = iters * (blocks or 1)
    for k in range(steps):
        mine = f" WHERE {portable_bucket_sql('dst', blocks)} = {k % blocks}" if blocks else ""
        q = f"SELECT dst AS id, label, sum(w * score) AS score FROM eb JOIN s{k} s ON eb.src = s.id{mine} GROUP BY dst, label"
        if clamp:
            q = f"SELECT * FROM ({q}) WHERE id NOT IN (SELECT id FROM s0) UNION ALL SELECT id, label, score FROM s0"
        if top_n is not None:
            q = f"SELECT id, label, score FROM (SELECT id, label, score, row_number() OVER (PARTITION BY id {order}) AS rn FROM ({q})) WHERE rn <= {top_n}"
        if renormalize:
            q = f"SELECT id, label, score / sum(score) OVER (PARTITION BY id) AS score FROM ({q})"
        if blocks:
            q += f" UNION ALL SELECT id, label, score FROM s{k} WHERE {portable_bucket_sql('id', blocks)} <> {k % blocks}"
        parts.append(f"s{k + 1} AS ({q})")
    last = final or f"SELECT id, label, {quantise_sql('score')} AS score, CAST(row_number() OVER (PARTITION BY id {order}) AS INTEGER) AS rank FROM s{steps}"
    return "WITH " + ",\n".join(parts) + "\n" + last.format(order=order, last=f"s{steps}")
