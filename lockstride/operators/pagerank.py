"""PageRank in all its variants, as stages of the superstep engine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockstride.functions.hashing import portable_bucket
from lockstride.functions.scratch import cut
from lockstride.plans.aggregators import Aggregator
from lockstride.plans.engine import Engine, FixedSteps, RunResult, UntilSettled, Voting, local_edges
from lockstride.plans.stage import Stage
from lockstride.sources.graph import PropertyGraph


def normalised(edges: DataFrame, weighted: bool) -> DataFrame:
    """Edges with their share w of the source's out-weight; computed once, in the partitioning that the edges keep."""
    e = edges.repartition("src")
    # summed and joined where the edges lie: no window has to buffer a hub's edges
    total = e.groupBy("src").agg((F.sum("weight") if weighted else F.count("*")).alias("__t")).where("__t > 0")
    own = F.col("weight") if weighted else F.lit(1.0)
    return e.join(total, "src").select("src", "dst", (own / F.col("__t")).alias("w"))


def pagerank(g: PropertyGraph, iters: int = 10, damping: float = 0.85, weighted: bool = False, dangling: str = "drop", base: str = "1/N", tol: float | None = None,
             combiner: str | None = "sum", halting: str = "master", reset: DataFrame | None = None, schedule: str = "sync", blocks: int = 4,
             result: bool = False, **engine) -> DataFrame | RunResult:
    """(id, rank).

    `dangling`: 'drop' loses the mass of vertices without out-weight, 'redistribute' gives
    it back by the reset distribution. `base`: '1/N' starts from and resets to shares of 1,
    '1' to 1 per vertex. `combiner` None collects the messages at the target before they
    are summed. `halting`: 'master' counts steps, 'vote' lets each vertex retire; `tol`
    stops at a small summed change. `reset` (id, mass) personalises. `schedule`
    'blocked_async' updates hash blocks in turn from the newest ranks, each block's turn
    being a step; it counts its iterations, so it knows neither `tol` nor 'vote'. The other
    arguments go to the engine.
    """
    if dangling not in ("drop", "redistribute") or halting not in ("master", "vote") or schedule not in ("sync", "blocked_async") or base not in ("1/N", "1"):
        raise ValueError(f"unknown option: {dangling}, {halting}, {schedule}, {base}")
    turns = blocks if schedule == "blocked_async" else 1
    if turns > 1 and (tol is not None or halting == "vote"):
        raise ValueError("the asynchronous schedule stops by its count of iterations only")
    n = g.vertices.count()
    if n == 0 or iters == 0:
        start = F.lit(1.0 if base == "1" else (1.0 / n if n else 0.0))
        return g.vertices.select("id", start.alias("rank"))
    edges = normalised(g.edges, weighted).persist()
    sinks = dangling == "redistribute"
    state = g.vertices.select("id")
    if reset is None:
        state = state.withColumn("reset", F.lit(1.0 if base == "1" else 1.0 / n))
    else:
        state = state.join(reset.select("id", F.col("mass").cast("double").alias("reset")), "id", "left").fillna(0.0, ["reset"])
    state = state.withColumn("rank", F.col("reset"))
    if sinks:
        out = edges.select(F.col("src").alias("id"), F.lit(True).alias("__o")).distinct()
        state = state.join(out, "id", "left").withColumn("sink", F.col("__o").isNull()).drop("__o")
    state = cut(state, "rank0")

    def scatter(e, s, ctx):
        e = e.where(portable_bucket("dst", turns) == ctx.step % turns) if turns > 1 else e
        m = e.join(s.select(F.col("id").alias("src"), "rank"), "src").select("dst", (F.col("rank") * F.col("w")).alias("x"))
        return m if combiner else m.groupBy("dst").agg(F.collect_list("x").alias("xs"))

    def gather(s, m, ctx):
        got = F.col("x") if combiner else F.aggregate("xs", F.lit(0.0), lambda a, b: a + b)
        m = m.select(F.col("dst").alias("id"), got.alias("__x"))
        lost = F.lit(float(ctx.agg.get("dangling") or 0.0)) if sinks else F.lit(0.0)
        mass = F.col("reset") if base == "1/N" or reset is not None else F.lit(1.0 / n)
        new = F.lit(1 - damping) * F.col("reset") + F.lit(damping) * (F.coalesce("__x", F.lit(0.0)) + mass * lost)
        if turns > 1:
            new = F.when(portable_bucket("id", turns) == ctx.step % turns, new).otherwise(F.col("rank"))
        keep = [c for c in s.columns if c not in ("id", "rank", "delta", "active")]
        out = s.join(m, "id", "left").select("id", *keep, new.alias("rank"), F.abs(new - F.col("rank")).alias("delta"))
        return out.withColumn("active", F.lit(ctx.step + 1 < iters)) if halting == "vote" else out

    stage = Stage("rank", gather, scatter, combine=(F.sum("x").alias("x"),) if combiner else None, in_msg="dst bigint, x double", out_msg="dst bigint, x double")
    aggs = []
    if sinks:
        aggs.append(Aggregator("dangling", F.sum(F.when(F.col("sink"), F.col("rank")))))
    if tol is not None:
        aggs.append(Aggregator("delta", F.sum("delta")))
    if halting == "vote":
        aggs.append(Aggregator("active", F.max("active")))
    job = Engine(g, aggs, **engine)
    if sinks:
        from lockstride.plans.aggregators import evaluate

        job.ctx.agg = evaluate(state.withColumn("delta", F.lit(0.0)).withColumn("active", F.lit(True)), aggs, {})
    master = Voting(stage, iters) if halting == "vote" else UntilSettled(stage, "delta", tol, iters) if tol is not None else FixedSteps(stage, iters * turns)
    res = job.run(master, state, edges)
    edges.unpersist()
    if result:
        return res
    return res.state.select("id", "rank")


def max_value(g: PropertyGraph, most: int = 1000) -> RunResult:
    """Each vertex ends with the largest id that reaches it; only changed vertices send, the job ends when none did."""

    def scatter(e, s, ctx):
        return e.join(s.where("active").select(F.col("id").alias("src"), "value"), "src").select("dst", "value")

    def gather(s, m, ctx):
        m = m.select(F.col("dst").alias("id"), F.col("v").alias("__v"))
        up = F.coalesce(F.col("__v") > F.col("value"), F.lit(False))
        return s.join(m, "id", "left").select("id", F.when(up, F.col("__v")).otherwise(F.col("value")).alias("value"), up.alias("active"))

    stage = Stage("max", gather, scatter, combine=(F.max("value").alias("v"),), in_msg="dst bigint, v bigint", out_msg="dst bigint, v bigint")
    state = g.vertices.select("id", F.col("id").alias("value"), F.lit(True).alias("active"))
    edges = local_edges(g.edges.select("src", "dst"))
    res = Engine(g, [Aggregator("active", F.max("active"))]).run(Voting(stage, most), state, edges)
    edges.unpersist()
    return res


def oracle(graph_sql: str, iters: int, weighted: bool = False, damping: str = "0.85e0", dangling: str = "drop", reset_sql: str | None = None,
           blocks: int | None = None, tol: str | None = None) -> str:
    """The same computation as one unrolled SQL text; with `tol` a step repeats its ranks once the summed change before it was small enough."""
    from lockstride.functions.hashing import portable_bucket_sql, quantise_sql

    w = "weight / sum(weight) OVER (PARTITION BY src)" if weighted else "1e0 / count(*) OVER (PARTITION BY src)"
    reset = reset_sql or "SELECT id, 1e0 / (SELECT count(*) FROM v) AS mass FROM v"
    parts = [graph_sql, f"en AS (SELECT src, dst, {w} AS w FROM e)", f"rs AS ({reset})", "r0 AS (SELECT v.id, coalesce(rs.mass, 0e0) AS reset, coalesce(rs.mass, 0e0) AS rank FROM v LEFT JOIN rs ON v.id = rs.id)"]
    k, kind = 0, "MATERIALIZED " if tol else ""
    for _ in range(iters):
        for b in range(blocks or 1):
            lost = f"(SELECT coalesce(sum(rank), 0e0) FROM r{k} WHERE id NOT IN (SELECT src FROM e))" if dangling == "redistribute" else "0e0"
            parts.append(f"m{k} AS {kind}(SELECT en.dst, sum(r.rank * en.w) AS x FROM en JOIN r{k} r ON en.src = r.id GROUP BY en.dst)")
            new = f"(1 - {damping}) * r.reset + {damping} * (coalesce(m.x, 0e0) + r.reset * {lost})"
            if blocks:
                new = f"CASE WHEN {portable_bucket_sql('r.id', blocks)} = {b} THEN {new} ELSE r.rank END"
            if tol and k:
                new = f"CASE WHEN d{k}.x < {tol} THEN r.rank ELSE {new} END"
            more = f" CROSS JOIN d{k}" if tol and k else ""
            parts.append(f"r{k + 1} AS {kind}(SELECT r.id, r.reset, {new} AS rank FROM r{k} r LEFT JOIN m{k} m ON r.id = m.dst{more})")
            if tol:
                # the change stays small once it was: ranks don't move any more
                parts.append(f"d{k + 1} AS {kind}(SELECT sum(abs(n.rank - o.rank)) AS x FROM r{k + 1} n JOIN r{k} o ON n.id = o.id)")
            k += 1
    return "WITH " + ",\n".join(parts) + f"\nSELECT id, {quantise_sql('rank')} AS rank FROM r{k}"
