"""Mutual friends and friends-of-friends scores as supersteps that may be split."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from lockstride.functions.hashing import quantise, quantised
from lockstride.operators.blocks import INTEGRAL, SYMMETRIC, EdgeBlocks, adjacent_sums, two_hop_sums
from lockstride.plans.engine import Engine, RunResult, Scripted, local_edges
from lockstride.plans.splitting import of_class, planned_splits
from lockstride.plans.stage import Stage, StageCall
from lockstride.sources.graph import PropertyGraph, merge_parallel

COMBINE = {
    "product": lambda a, b: a * b,
    "count": lambda a, b: F.lit(1.0),
    "min": lambda a, b: F.least(a, b),
    "sum": lambda a, b: a + b,
}


def ordered_edges(e: DataFrame) -> DataFrame:
    """(src, dst, weight, so, do): the ends' places in the order of (degree, id), without self-loops.

    A wedge that starts at its lowest end has few others, even where a hub is one of
    them: in all there are at most edges ** 1.5 such wedges.
    """
    e = e.where("src <> dst")
    deg = e.select(F.col("src").alias("id")).unionAll(e.select(F.col("dst").alias("id"))).groupBy("id").agg(F.count("*").alias("d"))
    place = deg.select("id", F.struct("d", "id").alias("o"))
    return (e.join(place.select(F.col("id").alias("dst"), F.col("o").alias("do")), "dst").join(place.select(F.col("id").alias("src"), F.col("o").alias("so")), "src")
            .select("src", "dst", "weight", "so", "do"))


def closed_triples(e: DataFrame, splits: int = 1, s: int = 0) -> DataFrame:
    """(a, b, x, wa, wb) of all edges b -> a with an x that both have an edge to; wa and wb are the weights of a -> x and b -> x.

    Each triple is found once, at its lowest vertex by ordered_edges: the wedge there is made
    first and then meets the edge that closes it. With `splits` only those of one class of a.
    """
    mine = lambda df, col: of_class(df, col, splits, s) if splits > 1 else df
    up, down = e.where("so < do"), e.where("so > do")
    # lowest is b: b -> a and b -> x rise from it; a -> x closes
    ba = mine(up.select(F.col("src").alias("b"), F.col("dst").alias("a")), "a")
    bx = up.select(F.col("src").alias("b"), F.col("dst").alias("x"), F.col("weight").alias("wb"))
    ax = mine(e.select(F.col("src").alias("a"), F.col("dst").alias("x"), F.col("weight").alias("wa")), "a")
    one = ba.join(bx, "b").where("a <> x").join(ax, ["a", "x"])
    # lowest is a: b -> a falls to it, a -> x rises from it; b -> x closes
    ba = mine(down.select(F.col("src").alias("b"), F.col("dst").alias("a")), "a")
    ax = mine(up.select(F.col("src").alias("a"), F.col("dst").alias("x"), F.col("weight").alias("wa")), "a")
    bx = e.select(F.col("src").alias("b"), F.col("dst").alias("x"), F.col("weight").alias("wb"))
    two = ba.join(ax, "a").where("b <> x").join(bx, ["b", "x"])
    # lowest is x: a -> x and b -> x fall to it; b -> a closes
    ax = mine(down.select(F.col("src").alias("a"), F.col("dst").alias("x"), F.col("weight").alias("wa")), "a")
    bx = down.select(F.col("src").alias("b"), F.col("dst").alias("x"), F.col("weight").alias("wb"))
    ba = mine(e.select(F.col("src").alias("b"), F.col("dst").alias("a")), "a")
    three = ax.join(bx, "x").where("a <> b").join(ba, ["b", "a"])
    return reduce(DataFrame.unionByName, [t.select("a", "b", "x", "wa", "wb") for t in (one, two, three)])


def _run(stage: Stage, edges: DataFrame, vertices: DataFrame, n_splits: int | str, budget_bytes: int, trace: bool) -> RunResult:
    """The stage once, in as many parts as asked for or, with 'auto', as the budget wants."""
    kept = local_edges(edges)
    splits = planned_splits(stage, kept, budget_bytes) if n_splits == "auto" else n_splits
    res = Engine(PropertyGraph(vertices, kept), trace=trace).run(Scripted(lambda ctx: StageCall(stage, splits=splits) if ctx.step == 0 else None), None, kept)
    kept.unpersist()
    return res


def _from_blocks(e: DataFrame, vertices: DataFrame, kind: str, combine: str, n_splits: int | str, budget_bytes: int, trace: bool, empty: bool = False, top_k: int | None = None) -> RunResult | None:
    """The scores from packed blocks of the edges e (src, dst, weight): a step that goes through the pairs of classes. None if a weight is null.

    For adjacent scores parallel edges become one in the blocks.
    """
    ids = dict(e.dtypes)
    two = kind == "two_hop"
    stage = Stage("friends", None, commutes=True, width=24)
    splits = planned_splits(stage, e if two else merge_parallel(e), budget_bytes) if n_splits == "auto" else n_splits
    blocks = EdgeBlocks(e, "keep" if two else "one" if combine == "count" else "sum", by_target=two)
    if blocks.nulls:
        blocks.discard()
        return None
    f = SYMMETRIC[combine]

    def scatter(sent, state, ctx):
        split = ctx.shared.get("split", (1, 0))
        return two_hop_sums(blocks, f, top_k, *split, rounding=quantised) if two else adjacent_sums(blocks, f, *split, empty=empty)

    def gather(state, m, ctx):
        return m.select(F.col("dst").cast(ids["dst"]).alias("a"), F.col("b").cast(ids["dst" if two else "src"]).alias("b"), "score", "mutual")

    stage = Stage("friends", gather, scatter, commutes=True, width=24)
    # a whole step goes straight from the blocks to whoever reads it: its rows may be many times the edges
    whole = splits == 1 and not trace
    res = Engine(PropertyGraph(vertices, e), trace=trace, checkpoint_every=None if whole else 1).run(Scripted(lambda ctx: StageCall(stage, splits=splits) if ctx.step == 0 else None), None, e)
    if not whole:
        blocks.discard()
    return res


def mutual_friends(g: PropertyGraph, output: str = "count", n_splits: int | str = 1, budget_bytes: int = 1 << 34) -> DataFrame:
    """(a, b, mutual[, ids]) of every edge b -> a: the neighbours that both ends have; 0 where there is none. Self-loops don't count."""
    if output == "count" and {dict(g.edges.dtypes)[c] for c in ("src", "dst")} <= set(INTEGRAL):
        e = g.edges.select("src", "dst").where("src <> dst").withColumn("weight", F.lit(1.0))
        return _from_blocks(e, g.vertices, "adjacent", "count", n_splits, budget_bytes, False, True).state.select("a", "b", "mutual")
    e = ordered_edges(g.edges.select("src", "dst").distinct().withColumn("weight", F.lit(1.0)))
    agg = (F.count("*").alias("mutual"),) + ((F.collect_list("x").alias("ids"),) if output == "ids" else ())

    def scatter(sent, state, ctx):
        # every edge b -> a has a message of its own, so that pairs without a common neighbour stay
        part = sent.select(F.col("dst").alias("a"), F.col("src").alias("b"))
        hit = closed_triples(ctx.graph.edges, *ctx.shared.get("split", (1, 0))).groupBy("a", "b").agg(*agg)
        return part.join(hit, ["a", "b"], "left").withColumnRenamed("a", "dst")

    def gather(state, m, ctx):
        out = [F.col("dst").alias("a"), "b", F.coalesce("mutual", F.lit(0).cast("bigint")).alias("mutual")]
        if output == "ids":
            kind = dict(m.dtypes)["dst"]
            out.append(F.coalesce(F.array_sort("ids"), F.expr(f"cast(array() as array<{kind}>)")).alias("ids"))
        return m.select(*out)

    stage = Stage("mutual", gather, scatter, commutes=True, width=16)
    return _run(stage, e, g.vertices, n_splits, budget_bytes, False).state


def fof_score(g: PropertyGraph, pairs: str = "adjacent", combine: str = "product", n_splits: int | str = 1, top_k: int | None = None, exclude_adjacent: bool = False,
              budget_bytes: int = 1 << 34, result: bool = False) -> DataFrame | RunResult:
    """(a, b, score, mutual).

    'adjacent': a scores the neighbours b that sent it their lists, over the neighbours
    they have in common: score(a, b) = sum over x in N(a) and N(b) of f(w(a,x), w(b,x)), so on a
    directed graph it counts common out-neighbours. Self-loops don't count. 'two_hop': a scores every vertex on
    the lists of its in-neighbours u: sum of f(w(u,a), w(u,b)), common in-neighbours; with
    `exclude_adjacent` only vertices that a has no edge to. On symmetric weights the
    adjacent scores are the two-hop ones restricted to edges.

    The superstep runs `n_splits` times, each time for one hash class of targets a: the
    filter comes before the wedges are made, and a part is written before the next begins,
    so what is shuffled at once falls with the number. 'auto' takes it from the bytes of
    the lists and `budget_bytes`.
    """
    f, res = COMBINE[combine], None
    e = g.edges.select("src", "dst", "weight")
    merge = (F.sum("s").alias("score"), F.count("*").alias("mutual"))
    kinds = dict(e.dtypes)
    packs = {kinds["src"], kinds["dst"]} <= set(INTEGRAL) and kinds["weight"] == "double"
    if pairs == "adjacent":
        if packs:
            res = _from_blocks(e.where("src <> dst"), g.vertices, pairs, combine, n_splits, budget_bytes, result)
        e = ordered_edges(merge_parallel(e))

        def scatter(sent, state, ctx):
            split = ctx.shared.get("split", (1, 0))
            return closed_triples(ctx.graph.edges, *split).select(F.col("a").alias("dst"), "b", f(F.col("wa"), F.col("wb")).alias("s"))
    else:
        if packs and not result:
            # traced runs keep the superstep whose messages are counted
            res = _from_blocks(e, g.vertices, pairs, combine, n_splits, budget_bytes, False, top_k=None if exclude_adjacent else top_k)

        def scatter(sent, state, ctx):
            to = sent.select("src", F.col("dst").alias("a"), F.col("weight").alias("wa"))
            lists = ctx.graph.edges.select("src", F.col("dst").alias("b"), F.col("weight").alias("wb"))
            return to.join(lists, "src").where("a <> b").select(F.col("a").alias("dst"), "b", f(F.col("wa"), F.col("wb")).alias("s"))

    if res is None:
        stage = Stage("friends", lambda s, m, ctx: m.select(F.col("dst").alias("a"), "b", "score", "mutual"), scatter, combine=merge, by=("dst", "b"), commutes=True, width=24)
        res = _run(stage, e, g.vertices, n_splits, budget_bytes, result)
    if result:
        return res
    out = res.state
    if exclude_adjacent:
        out = out.join(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"], "left_anti")
    if top_k is not None:
        r = F.row_number().over(W.partitionBy("a").orderBy(quantise("score").desc(), "b"))
        out = out.withColumn("__r", r).where(F.col("__r") <= top_k).drop("__r")
    return out
