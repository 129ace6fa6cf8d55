"""Physical partitioning of graphs, balanced label propagation, affinity propagation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from lockstride.functions.hashing import portable_bucket, quantise
from lockstride.functions.ranking import within_quota
from lockstride.functions.scratch import cut
from lockstride.plans.aggregators import ShardedAggregator
from lockstride.plans.engine import Engine, FixedSteps, RunResult
from lockstride.plans.stage import Stage
from lockstride.sources.graph import PropertyGraph


def partition(g: PropertyGraph, how: str = "hash", n: int = 8, assignment: DataFrame | None = None) -> PropertyGraph:
    """Edges moved to n partitions by hash or range of the source, or by an assignment (id, part)."""
    e = g.edges
    if how == "hash":
        e = e.repartition(n, "src")
    elif how == "range":
        e = e.repartitionByRange(n, "src")
    elif how != "assigned":
        raise ValueError(f"unknown partitioning {how}")
    else:
        e = e.join(assignment.select(F.col("id").alias("src"), "part"), "src").repartition(n, "part").drop("part")
    return PropertyGraph(g.vertices, e)


def cut_fraction(g: PropertyGraph, assignment: DataFrame) -> float:
    """Share of the edge weight between parts."""
    a = assignment.select("id", "part")
    j = g.edges.join(a.toDF("src", "p"), "src").join(a.toDF("dst", "q"), "dst")
    r = j.agg(F.sum(F.when(F.col("p") != F.col("q"), F.col("weight"))).alias("c"), F.sum("weight").alias("t")).first()
    return (r["c"] or 0.0) / r["t"] if r["t"] else 0.0


def messages_between(g: PropertyGraph, assignment: DataFrame) -> DataFrame:
    """(local, remote, remote_combined): messages of one step along all edges that stay in their part, that leave it, and what is left of the latter when each part sends one for each target."""
    a = assignment.select("id", "part")
    j = g.edges.select("src", "dst").join(a.toDF("src", "p"), "src").join(a.toDF("dst", "q"), "dst")
    per = j.groupBy("p", "dst").agg(F.count("*").alias("n"), F.first("q").alias("q"))
    far = F.col("p") != F.col("q")
    return per.agg(F.coalesce(F.sum(F.when(~far, F.col("n"))), F.lit(0)).alias("local"), F.coalesce(F.sum(F.when(far, F.col("n"))), F.lit(0)).alias("remote"),
                   F.count(F.when(far, 1)).alias("remote_combined"))


def balanced_partition(g: PropertyGraph, parts: int, iters: int = 2, slack: float = 0.05, result: bool = False, **engine) -> DataFrame | RunResult:
    """(id, part). First stage: each vertex finds the part its neighbours pull it to; second: moves under balance.

    Between two parts as many vertices move one way as the other, those of greatest gain
    first; then further movers in order of gain while the target has room under
    (1 + slack) * N / parts and the source stays above (1 - slack) * N / parts. Gains are
    compared in bins, ties broken by a hash (functions.ranking): counts by bin decide how
    far a quota reaches, so no part is sorted as a whole. Sizes and flows between
    parts are sharded aggregators of at most parts ** 2 rows.
    """
    n = g.vertices.count()
    state = cut(g.vertices.select("id", portable_bucket("id", parts).cast("int").alias("part"), F.lit(None).cast("int").alias("want"), F.lit(0.0).alias("gain")), "parts")
    e = g.edges.select("src", "dst", "weight").repartition("dst").persist()
    hi, lo = (1 + slack) * n / parts, (1 - slack) * n / parts

    def pull(e, s, ctx):
        return e.join(s.select(F.col("id").alias("dst"), "part"), "dst").select(F.col("src").alias("to"), "part", "weight")

    def wanted(s, m, ctx):
        own = m.join(s.select(F.col("id").alias("to"), F.col("part").alias("at")), "to")
        best = own.groupBy("to").agg(F.max(F.struct("a", (-F.col("part")).alias("p"))).alias("b"), F.coalesce(F.sum(F.when(F.col("part") == F.col("at"), F.col("a"))), F.lit(0.0)).alias("now"))
        best = best.select(F.col("to").alias("id"), (-F.col("b.p")).alias("__w"), (F.col("b.a") - F.col("now")).alias("__g"))
        moves = (F.col("__g") > 0) & (F.col("__w") != F.col("part"))
        return s.select("id", "part").join(best, "id", "left").select("id", "part", F.when(moves, F.col("__w")).alias("want"), F.when(moves, F.col("__g")).otherwise(0.0).alias("gain"))

    def move(s, m, ctx):
        m = s.where("want is not null").select("id", F.col("part").alias("src"), F.col("want").alias("dst"), "gain")
        flow = ctx.tables["flow"].where("want is not null").select(F.col("part").alias("src"), F.col("want").alias("dst"), "n")
        back = flow.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("n").alias("back"))
        swap = cut(flow.join(back, ["src", "dst"], "left").select("src", "dst", F.least("n", F.coalesce("back", F.lit(0))).alias("q")), "swap")
        swapped = cut(within_quota(m, ["src", "dst"], "gain", "id", swap), "swapped")
        extra = m.join(swapped.select("id"), "id", "left_anti")
        size = ctx.tables["flow"].groupBy("part").agg(F.sum("n").alias("size"))
        every = s.sparkSession.range(parts).select(F.col("id").cast("int").alias("part")).join(size, "part", "left").fillna(0, ["size"])
        room = cut(every.select(F.col("part").alias("dst"), F.greatest(F.floor(F.lit(hi) - F.col("size")), F.lit(0)).alias("q")), "room")
        spare = cut(every.select(F.col("part").alias("src"), F.greatest(F.floor(F.col("size") - F.lit(lo)), F.lit(0)).alias("q")), "spare")
        both = within_quota(extra, ["dst"], "gain", "id", room).select("id", "dst").join(within_quota(extra, ["src"], "gain", "id", spare).select("id"), "id")
        go = swapped.select("id", F.col("dst").alias("__to")).unionByName(both.select("id", F.col("dst").alias("__to")))
        return s.join(go, "id", "left").select("id", F.coalesce("__to", "part").alias("part"), F.lit(None).cast("int").alias("want"), F.lit(0.0).alias("gain"))

    stages = [Stage("pull", wanted, pull, combine=(F.sum("weight").alias("a"),), by=("to", "part")), Stage("move", move)]
    flows = ShardedAggregator("flow", ("part", "want"), (F.count("*").alias("n"),), after=("pull",))
    res = Engine(g, [flows], **engine).run(FixedSteps(stages, iters), state, e)
    e.unpersist()
    res.state = res.state.select("id", "part")
    return res if result else res.state


def affinity_propagation(sim: DataFrame, preference: float | None = None, damping: float = 0.5, iters: int = 50, result: bool = False, **engine) -> DataFrame | RunResult:
    """(id, exemplar, evidence) from similarities (i, k, s); the diagonal is `preference` or comes with sim.

    Three stages over the similarities as state: responsibility takes the best and second
    best of every row, availability the sum of positive responsibilities of every column;
    the last names as exemplars the points with positive evidence r(k,k) + a(k,k); the
    others join the most similar one, none if there is none.
    """
    s = sim.select("i", "k", F.col("s").cast("double").alias("s"))
    if preference is not None:
        ids = s.select("i").union(s.select("k")).distinct()
        s = s.where("i <> k").unionByName(ids.select("i", F.col("i").alias("k"), F.lit(float(preference)).alias("s")))
    start = cut(s.withColumns({"r": F.lit(0.0), "a": F.lit(0.0)}), "affinity")

    def responsibility(cur, m, ctx):
        row = W.partitionBy("i")
        v = cur.withColumn("v", F.col("a") + F.col("s"))
        top = v.withColumn("o", F.row_number().over(row.orderBy(F.col("v").desc(), "k")))
        top = top.withColumns({"m1": F.max(F.when(F.col("o") == 1, F.col("v"))).over(row), "m2": F.max(F.when(F.col("o") == 2, F.col("v"))).over(row)})
        new = F.col("s") - F.when(F.col("o") == 1, F.coalesce("m2", F.lit(0.0))).otherwise(F.col("m1"))
        return top.select("i", "k", "s", (F.lit(damping) * F.col("r") + F.lit(1 - damping) * new).alias("r"), "a")

    def availability(cur, m, ctx):
        positive = F.when(F.col("i") != F.col("k"), F.greatest("r", F.lit(0.0))).otherwise(F.lit(0.0))
        column = cur.groupBy("k").agg(F.sum(positive).alias("p"), F.max(F.when(F.col("i") == F.col("k"), F.col("r"))).alias("rkk"))
        cur = cur.join(column, "k")
        off = F.least(F.lit(0.0), F.coalesce("rkk", F.lit(0.0)) + F.col("p") - F.greatest("r", F.lit(0.0)))
        new = F.when(F.col("i") == F.col("k"), F.col("p")).otherwise(off)
        return cur.select("i", "k", "s", "r", (F.lit(damping) * F.col("a") + F.lit(1 - damping) * new).alias("a"))

    def exemplars(cur, m, ctx):
        ev = cur.where("i = k").select(F.col("k").alias("e"), (F.col("r") + F.col("a")).alias("evidence"))
        ex = ev.where(quantise("evidence") > 0).select("e")
        best = cur.join(ex, F.col("k") == F.col("e")).groupBy("i").agg(F.max(F.struct(quantise("s").alias("q"), (-F.col("k")).alias("n"))).alias("b"))
        out = ev.join(best, F.col("e") == F.col("i"), "left").join(ex.withColumnRenamed("e", "x"), F.col("e") == F.col("x"), "left")
        return out.select(F.col("e").alias("id"), F.coalesce("x", -F.col("b.n")).alias("exemplar"), "evidence")

    steps = [Stage("responsibility", responsibility), Stage("availability", availability)] * iters + [Stage("exemplars", exemplars)]
    res = Engine(PropertyGraph(start.select(F.col("i").alias("id")), start), **engine).run(FixedSteps(steps), start, start)
    return res if result else res.state
