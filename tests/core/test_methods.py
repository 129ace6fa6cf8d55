"""Hand-worked graphs with exact values, invariants, special cases."""

import re
from fractions import Fraction as Fr

import pytest
from pyspark.sql import functions as F

from lockstride.baselines import alternatives, staged_sql
from lockstride.operators import friends, kmeans, label_propagation, layout, learning, pagerank, partitioning, relational
from lockstride.plans import aggregators, metrics, splitting
from lockstride.functions.hashing import quantise, quantise_sql
from lockstride.functions.ranking import within_quota
from lockstride.functions.scratch import cut
from lockstride.plans.engine import Context, Engine, Every, FixedSteps, Hooks, Scripted, run_with_retries, require_slots, resume, snapshot
from lockstride.plans.stage import ChainError, Stage, StageCall, validate_chain
from lockstride.sources import graph as G
from lockstride.sources import sinks
from lockstride.sources.inputs import AdjacencySource, EdgeSource, VertexSource, load_graph, read_source

T = [(1, 2, 1), (1, 3, 2), (2, 3, 3), (3, 4, 4)]


@pytest.fixture(scope="module")
def toy(spark):
    return G.toy_graph(spark, T, both=True)


def ranks(df):
    return {r["id"]: r["rank"] for r in df.collect()}


def near(got, want):
    assert set(got) == set(want) and all(got[k] == pytest.approx(float(v), abs=1e-8) for k, v in want.items())


@pytest.mark.parametrize("weighted,iters,want", [
    (False, 1, [Fr(103, 480), Fr(103, 480), Fr(37, 80), Fr(13, 120)]), (False, 2, [Fr(4987, 19200), Fr(4987, 19200), Fr(599, 1920), Fr(809, 4800)]),
    (True, 2, [Fr(6209, 34560), Fr(2513, 10800), Fr(11819, 34560), Fr(10613, 43200)])])
def test_pagerank_worked(toy, weighted, iters, want):
    near(ranks(pagerank.pagerank(toy, iters, weighted=weighted)), dict(enumerate(want, 1)))


def test_pagerank_dangling_and_variants(spark, toy):
    d = G.toy_graph(spark, [(1, 2), (1, 3), (2, 3)])
    near(ranks(pagerank.pagerank(d, 2)), {1: 0.05, 2: 0.07125, 3: 0.2341666666667})
    near(ranks(pagerank.pagerank(d, 2, dangling="redistribute")), {1: Fr(913, 4320), 2: Fr(5891, 21600), 3: Fr(1393, 2700)})
    want = ranks(pagerank.pagerank(toy, 2))
    near(ranks(pagerank.pagerank(toy, 2, combiner=None)), want)
    near(ranks(pagerank.pagerank(toy, 2, halting="vote")), want)
    near(ranks(pagerank.pagerank(toy, 0)), dict.fromkeys(range(1, 5), 0.25))
    res = pagerank.pagerank(toy, 60, tol=1e-4, result=True)
    assert len(res.trace) < 60 and res.agg["delta"] < 1e-4
    a, b = (ranks(pagerank.pagerank(toy, n, **k)) for n, k in ((12, {"schedule": "blocked_async", "blocks": 2}), (40, {})))
    assert all(abs(a[i] - b[i]) < 0.01 for i in a)


LP = {
    (2, False, False): {1: {"Y": Fr(8, 27), "X": Fr(25, 108)}, 2: {"Y": Fr(1, 3), "X": Fr(1, 6)}, 3: {"X": Fr(1, 12)}, 4: {"Y": Fr(4, 9), "X": Fr(2, 9)}},
    (1, False, False): {1: {"Y": Fr(8, 27)}, 2: {"Y": Fr(1, 3)}, 3: {"X": Fr(1, 12)}, 4: {"Y": Fr(4, 9)}},
    (2, True, False): {1: {"X": 1}, 2: {"X": Fr(5, 12), "Y": Fr(1, 3)}, 3: {"Y": Fr(4, 9), "X": Fr(11, 36)}, 4: {"Y": 1}},
    (2, True, True): {1: {"X": 1}, 2: {"X": Fr(1, 2), "Y": Fr(1, 2)}, 3: {"X": Fr(5, 9), "Y": Fr(4, 9)}, 4: {"Y": 1}},
}


@pytest.mark.parametrize("flags", LP)
def test_label_propagation_worked(spark, toy, flags):
    seeds = spark.createDataFrame([(1, "X", 1.0), (4, "Y", 1.0)], "id bigint, label string, score double")
    out = label_propagation.label_propagation(toy, seeds, 2, flags[0], clamp_seeds=flags[1], renormalize=flags[2]).collect()
    got = {}
    for r in out:
        got.setdefault(r["id"], {})[r["label"]] = r["score"]
    for v, want in LP[flags].items():
        near(got[v], want)
    with pytest.raises(ValueError):
        label_propagation.label_propagation(toy, seeds, 2, 0)


def test_friends_worked_for_every_split(toy):
    want = {"count": {(1, 2): 1, (1, 3): 1, (2, 3): 1}, "product": {(1, 2): 6, (1, 3): 3, (2, 3): 2}, "min": {(1, 2): 2, (1, 3): 1, (2, 3): 1}}
    for combine, pairs in want.items():
        got = {(r["a"], r["b"]): r["score"] for r in friends.fof_score(toy, "adjacent", combine).collect()}
        assert got == {**pairs, **{(b, a): s for (a, b), s in pairs.items()}}
    for n in (1, 3, 7, "auto"):
        two = {(r["a"], r["b"]): r["score"] for r in friends.fof_score(toy, "two_hop", n_splits=n, exclude_adjacent=True).collect()}
        assert two == {(1, 4): 8, (4, 1): 8, (2, 4): 12, (4, 2): 12}
    ids = {(r["a"], r["b"]): r["ids"] for r in friends.mutual_friends(toy, "ids", 2).collect()}
    assert ids[1, 2] == [3] and ids[3, 4] == [] and ids[3, 1] == [2] and len(ids) == 8
    disk = {(r["a"], r["b"]): r["score"] for r in alternatives.disk_messages(toy).collect()}
    assert disk == {(a, b): s for p, s in want["product"].items() for a, b in (p, p[::-1])}


def test_edge_cut_and_kmeans_worked(spark, toy):
    a = spark.createDataFrame([(1, 0), (2, 0), (3, 1), (4, 1)], "id bigint, cluster int")
    for combiner in (True, False):
        c = kmeans.edge_cut(toy, a, combiner=combiner, undirected=True).first()
        assert (c["cut_weight"], c["cut_edges"], c["total_weight"]) == (5.0, 2, 10.0)
    assert kmeans.edge_cut(toy, a.withColumn("cluster", F.lit(0))).first()["cut_weight"] == 0
    v = spark.createDataFrame([(i, [float(x)]) for i, x in enumerate((0, 1, 9, 10, 11))], "id bigint, v array<double>")
    for store in ("broadcast", "sharded"):
        r = kmeans.kmeans(v, 2, 3, "first", centroid_store=store)
        assert [t["error"] for t in r.trace] == pytest.approx([27, 7.75, 3]) and [t["sq_error"] for t in r.trace] == pytest.approx([245, 291 / 16, 2.5])
        assert sorted((x["k"], x["c"][0]) for x in r.centroids.collect()) == [(0, 0.5), (1, 10.0)]
    same = kmeans.kmeans(v.withColumn("v", F.array(F.lit(1.0))), 3, 2, "first")
    assert {x["cluster"] for x in same.assignment.collect()} == {0} and kmeans.kmeans(v, 9, 1, "first").centroids.count() == 5


def test_time_trigger_uses_the_given_clock(toy):
    now = [0.0]
    ctx, every = Context(toy, clock=lambda: now[0]), Every(seconds=900)
    assert not every.due(ctx, "cut")
    now[0] = 899
    assert not every.due(ctx, "cut")
    now[0] = 900
    assert every.due(ctx, "cut") and not every.due(ctx, "cut")


def test_affinity_worked(spark):
    pts = [0, 1, 2, 10, 11, 12]
    sim = spark.createDataFrame([(i, k, float(-(x - y) ** 2)) for i, x in enumerate(pts) for k, y in enumerate(pts) if i != k], "i bigint, k bigint, s double")
    out = {r["id"]: r for r in partitioning.affinity_propagation(sim, -20, 0.5, 15).collect()}
    assert [out[i]["exemplar"] for i in range(6)] == [1, 1, 1, 4, 4, 4]
    assert out[1]["evidence"] > 0 > out[0]["evidence"]


def test_balanced_partition_keeps_sizes(spark):
    e = [(i, j) for b in range(4) for i in range(b * 10, b * 10 + 10) for j in range(b * 10, b * 10 + 10) if i != j]
    g = G.toy_graph(spark, e)
    p = partitioning.balanced_partition(g, 4, 2, slack=0.1)
    sizes = [r["count"] for r in p.groupBy("part").count().collect()]
    start = g.vertices.select("id", partitioning.portable_bucket("id", 4).alias("part"))
    assert sum(sizes) == 40 and partitioning.cut_fraction(g, p) <= partitioning.cut_fraction(g, start)
    assert partitioning.partition(g, "assigned", 4, p).edges.count() == len(e)
    assert metrics.balance(p, 4)["max_over_mean"] >= 1


def test_boosting_worked(spark):
    s = spark.createDataFrame([(0, 0, 0.5), (1, 0, 0.25), (1, 1, 0.5), (2, 1, 0.5)], "sample bigint, feature bigint, x double")
    y = spark.createDataFrame([(0, 1), (1, -1), (2, 1)], "sample bigint, y int")
    w, trace = learning.boosted_logistic(s, y, 2)
    near({r["feature"]: r["weight"] for r in w.collect()}, {0: 0.626759252, 1: -0.021191804})
    assert [t["logloss"] for t in trace] == pytest.approx([2.079441542, 2.040806787], abs=1e-8)
    _, t2 = learning.logistic_gd(s, y, 3, lr=0.5)
    assert t2[0]["logloss"] > t2[-1]["logloss"]


def test_factorisation_error_falls(spark):
    r = spark.createDataFrame([(u, i, float(1 + u * i % 3)) for u in range(6) for i in range(5)], "user bigint, item bigint, rating double")
    _, trace = learning.factorize(r, 2, 4, lr=0.02)
    assert trace[0]["rmse"] > trace[-1]["rmse"]


def test_chain_types_and_switching(spark, toy):
    a = Stage("a", lambda s, m, c: s, out_msg="dst bigint, x double")
    b = Stage("b", lambda s, m, c: s, in_msg="dst bigint, label string")
    with pytest.raises(ChainError):
        validate_chain([a, b])
    with pytest.raises(ChainError):
        Engine(toy).run(FixedSteps([a, b]), toy.vertices)
    assert StageCall(a, {"combine": None, "out_msg": None}).effective.out_msg is None


def test_hooks_snapshot_retries(spark, toy, tmp_path):
    seen = []
    keep = Stage("keep", lambda s, m, c: s)
    e = Engine(toy, [aggregators.Aggregator("n", F.count("*")), aggregators.Aggregator("most", F.max("id"), "persistent", max)],
               Hooks(lambda c: c.broadcast("k", 7), lambda c: seen.append("end"), lambda c: seen.append(c.shared["k"].value)), trace=True)
    res = e.run(FixedSteps(keep, 2), toy.vertices)
    assert seen == [7, 7, "end"] and res.agg == {"n": 4, "most": 4} and "Scan" in res.explain(1)
    assert res.trace[0]["fingerprint"] == res.trace[1]["fingerprint"]
    snapshot(res.state, e.ctx, str(tmp_path / "snap"))
    back = resume(spark, str(tmp_path / "snap"))
    assert back.state.count() == 4 and back.step == 2 and back.agg["n"] == 4 and back.notes["ran"] == ["keep", "keep"]
    tries = []
    assert run_with_retries(lambda: tries.append(1) or (1 / 0 if len(tries) < 4 else "ok")) == "ok"
    with pytest.raises(RuntimeError):
        require_slots(spark, 10_000)


def test_aggregators_and_splitting_guards(spark, toy):
    args = (toy.edges, ["dst"], [F.sum("weight").alias("w")])
    assert {tuple(r) for r in aggregators.sharded(*args).collect()} == {tuple(r) for r in aggregators.central(*args).collect()}
    big = spark.createDataFrame([(1, "x" * 2000)], "k int, v string")
    with pytest.raises(aggregators.AggregatorTooLarge):
        aggregators.central(big, ["k"], [F.max("v").alias("v")], 1000)
    t = aggregators.traffic(toy.edges, ["dst"], 4, 8)
    assert t["central_bytes"] >= t["sharded_bytes"]
    assert splitting.choose_splits(850, 17) == 50 and metrics.estimate_memory(10**12, 8) == 12e12
    with pytest.raises(splitting.NotSplittable):
        splitting.check_splittable(None, toy.edges, 10, commutes=True)
    with pytest.raises(splitting.NotSplittable):
        splitting.check_splittable(Stage("s", None), toy.edges, 10**6)
    assert splitting.wedge_bytes(toy.edges, 1) == 4 + 4 + 9 + 1


def test_loading_mutation_layouts(spark, toy):
    t = spark.createDataFrame([(1, 2, None), (1, 2, 3.0), (2, 9, 1.0)], "a bigint, b bigint, w double")
    v1, v2 = spark.createDataFrame([(1, "x")], "id bigint, p string"), spark.createDataFrame([(1, "y"), (2, "z")], "id bigint, p string")
    src = [VertexSource(v1, "id", {"p": "p"}), VertexSource(v2, "id", {"p": "p"})]
    g = load_graph([EdgeSource(t, "a", "b", "w", where="a < 3")], src)
    assert {(r["src"], r["dst"], r["weight"]) for r in g.edges.collect()} == {(1, 2, 4.0), (2, 9, 1.0)}
    assert {(r["id"], r["p"]) for r in g.vertices.collect()} == {(1, "x"), (2, "z"), (9, None)}
    assert {(r["id"], r["p"]) for r in load_graph([EdgeSource(t, "a", "b", "w")], src, merge="last").vertices.collect()} == {(1, "y"), (2, "z"), (9, None)}
    with pytest.raises(G.GraphError):
        load_graph([EdgeSource(t, "a", "b", "w")], src, merge="error")
    with pytest.raises(G.GraphError):
        load_graph([EdgeSource(t, "a", "b", "w")], [src[1]], implicit_vertices=False, missing="error")
    assert load_graph([EdgeSource(t, "a", "b", "w")], [src[1]], implicit_vertices=False, missing="drop").edges.count() == 1
    for how in ("rows", "array", "binary", "object"):
        assert {tuple(r) for r in layout.unpack(layout.pack(toy.edges, how), how).collect()} == {tuple(r) for r in toy.edges.collect()}
    m = G.mutate(toy, drop_vertices=spark.createDataFrame([(3,)], "id bigint"), add_edges=spark.createDataFrame([(1, 7, 1.0)], "src bigint, dst bigint, weight double"), missing="create")
    assert {r["id"] for r in m.vertices.collect()} == {1, 2, 4, 7} and m.edges.count() == 3
    assert G.induced_subgraph(toy, "id <= 3").edges.count() == 6
    adj = load_graph([AdjacencySource(layout.pack(toy.edges), id="src")])
    assert adj.edges.count() == 8 and adj.vertices.count() == 4
    assert alternatives.pregrouped_input(toy.edges, toy.vertices).edges.count() == 8


@pytest.mark.parametrize("bad,rows", [("null", [(None, 1, 1.0)]), ("negative", [(1, 2, -1.0)])])
def test_checks_reject(spark, bad, rows):
    e = spark.createDataFrame(rows, "src bigint, dst bigint, weight double")
    with pytest.raises(G.GraphError):
        G.PropertyGraph(spark.createDataFrame([(1,), (2,)], "id bigint"), e).check()
    with pytest.raises(G.GraphError):
        G.PropertyGraph(spark.createDataFrame([(1,), (1,)], "id bigint"), e.limit(0)).check()


def test_special_graphs(spark):
    empty = G.PropertyGraph(spark.createDataFrame([], "id bigint"), spark.createDataFrame([], "src bigint, dst bigint, weight double"))
    assert pagerank.pagerank(empty, 2).count() == 0
    lone = G.toy_graph(spark, [("a", "a"), ("a", "b"), ("a", "b")], vertices=["z"])
    r = ranks(pagerank.pagerank(lone, 3, dangling="redistribute"))
    assert set(r) == {"a", "b", "z"} and sum(r.values()) == pytest.approx(1)
    zero = G.toy_graph(spark, [(1, 2, 0.0), (2, 1, 1.0)])
    assert sum(ranks(pagerank.pagerank(zero, 2, weighted=True, dangling="redistribute")).values()) == pytest.approx(1)


def test_distinct_actor_modes_agree(spark):
    log = spark.createDataFrame([(u % 7, u % 3, "x" if u % 2 else "y") for u in range(200)], "actor bigint, object bigint, action string")
    want = {tuple(r) for r in relational.distinct_actors(log, "actor", "object", "action", "exact").collect()}
    for mode in ("two_phase", "graph"):
        assert {tuple(r) for r in relational.distinct_actors(log, "actor", "object", "action", mode).collect()} == want
    approx = relational.distinct_actors(log, "actor", "object", "action", "approx")
    assert metrics.relative_error(approx, relational.distinct_actors(log, "actor", "object", "action", "exact"), ["object", "action"], "actors") < 0.1


def test_plans_have_no_needless_exchange(toy):
    """The plans the engine ran: edges stay where they are, messages move once, nothing leaves the JVM."""
    g = G.PropertyGraph(cut(toy.vertices), cut(toy.edges))
    res = pagerank.pagerank(g, 2, weighted=True, result=True, trace=True)
    for step in (0, 1):
        text = res.explain(step)
        assert "InMemoryTableScan" in text and "Python" not in text and "CartesianProduct" not in text
        moved, below = [], None
        for line in text.split("\n\n")[0].split("\n")[1:]:
            depth = len(line) - len(line.lstrip(" :+-"))
            below = None if below is not None and depth <= below else below
            if "InMemoryRelation" in line:
                below = depth  # how the kept edges were once made
            elif below is None and "Exchange" in line:
                moved.append(line)
        # ranks to the edges, messages to their targets, and at most the state to meet them
        assert len(moved) <= 3


def test_staged_baseline_equals_engine(spark, toy):
    out = staged_sql.run_staged(spark, {"bl_v": toy.vertices, "bl_e": toy.edges}, staged_sql.pagerank_stages(2, True))
    near(ranks(out), ranks(pagerank.pagerank(toy, 2, weighted=True)))


def test_large_values_keep_their_order(spark):
    x = spark.createDataFrame([(v,) for v in (-3e30, -4e15, -1.5, 0.0, 1e-3, 2.5, 9.2e9, 9.3e9, 1e12, 2e12, 1e18, 3e30, float("inf"))], "x double")
    got = [r[0] for r in x.select(quantise("x").alias("q")).collect()]
    assert got == sorted(set(got)) and got[6] == pytest.approx(9.2e9) and got[-1] == float("inf") and got[0] == pytest.approx(-3e30, rel=1e-11)
    v = spark.createDataFrame([(i, [float(p)]) for i, p in enumerate((0, 10_000, 50_000, 90_000, 91_000))], "id bigint, v array<double>")
    start = spark.createDataFrame([(0, [0.0]), (1, [50_000.0]), (2, [90_000.0])], "k int, c array<double>")
    for store in ("broadcast", "sharded"):
        r = kmeans.kmeans(v, 3, 2, "given", centroid_store=store, given=start)
        assert {x["id"]: x["cluster"] for x in r.assignment.collect()} == {0: 0, 1: 0, 2: 1, 3: 2, 4: 2}
    g = G.toy_graph(spark, [(1, 2, 1e6), (1, 3, 1e6), (1, 4, 2e6)])
    best = {(r["a"], r["b"]) for r in friends.fof_score(g, "two_hop", top_k=1).collect()}
    assert (2, 4) in best and (3, 4) in best
    seeds = spark.createDataFrame([(1, "X", 1e10), (1, "Y", 3e10)], "id bigint, label string, score double")
    assert {r["label"] for r in label_propagation.label_propagation(G.toy_graph(spark, [(1, 2)]), seeds, 1, 1).collect()} == {"Y"}


def test_quantise_and_its_sql_agree(spark):
    import duckdb

    values = [0.1, -7.25, 4.5e6, 1e13 / 3, -2e17 / 7, 5e22 / 3]
    ours = [r[0] for r in spark.createDataFrame([(v,) for v in values], "x double").select(quantise("x").alias("q")).collect()]
    theirs = [duckdb.sql(f"SELECT {quantise_sql(f'CAST({v!r} AS DOUBLE)')}").fetchall()[0][0] for v in values]
    assert ours == theirs


def test_nearest_neighbours(spark):
    v = spark.createDataFrame([(0, [1.0, 0.0]), (1, [1.0, 0.1]), (2, [100.0, 100.0]), (3, [0.0, 0.0])], "id bigint, v array<double>")
    one = lambda metric, **kw: {r["src"]: r["dst"] for r in kmeans.knn_graph(v, 1, metric, **kw).collect()}
    assert one("cosine")[0] == 1 and one("dot")[0] == 2 and one("euclid")[2] == 1 and one("cosine")[3] == 0
    with pytest.raises(ValueError):
        kmeans.knn_graph(v, 1, "manhattan")
    import numpy as np

    r = np.random.default_rng(3)
    x = r.normal(size=(150, 6))
    df = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "id bigint, v array<double>")
    n = x / np.linalg.norm(x, axis=1, keepdims=True)
    s = n @ n.T - 9 * np.eye(len(x))
    want = {(i, int(j)) for i in range(len(x)) for j in np.argsort(-s[i], kind="stable")[:4]}
    for rows in (2048, 40):
        assert {(q["src"], q["dst"]) for q in kmeans.knn_graph(df, 4, block_rows=rows).collect()} == want
    near_all = {(q["src"], q["dst"]) for q in kmeans.knn_graph(df, 4, cells=10, probes=6).collect()}
    assert len(near_all & want) >= 0.9 * len(want)


def test_quota_takes_the_first_of_each_group(spark):
    import math
    import random

    r = random.Random(2)
    rows = [(i, r.randint(0, 2), r.choice([1.0, 1.0, 2.0, 3.7, 3.71, 100.0])) for i in range(600)]
    quota = {0: 37, 1: 0, 2: 1000}
    got = {x["id"] for x in within_quota(spark.createDataFrame(rows, "id bigint, g int, gain double"), ["g"], "gain", "id", spark.createDataFrame(list(quota.items()), "g int, q bigint")).collect()}
    key = lambda x: (-math.floor(math.log2(x[2]) * 64 + 0.0137), x[0] % 2147483647 * 48271 % 2147483647 % (1 << 30), x[0])
    assert got == {x[0] for g, q in quota.items() for x in sorted((y for y in rows if y[1] == g), key=key)[:q]}


def test_messages_sent_in_one_step_reach_the_next(spark, toy):
    """send() of a stage is what the next one gathers; the combiner is a matter of the call."""
    seen = []

    def gather(s, m, ctx):
        seen.append(None if m is None else sorted(m.columns))
        return s.select("id") if m is None else s.select("id").join(m.groupBy("dst").agg(F.sum("x").alias("x")).withColumnRenamed("dst", "id"), "id", "left")

    out = Stage("out", gather, send=lambda e, s, ctx: e.select("dst", F.col("weight").alias("x")), combine=(F.sum("x").alias("x"),), out_msg="dst bigint, x double")
    into = Stage("into", gather, in_msg="dst bigint, x double")
    calls = [StageCall(out), StageCall(into)]
    res = Engine(toy, count_messages=True).run(Scripted(lambda ctx: calls[ctx.step] if ctx.step < 2 else None), toy.vertices)
    raw = [StageCall(out, {"combine": None}), StageCall(into)]
    more = Engine(toy, count_messages=True).run(Scripted(lambda ctx: raw[ctx.step] if ctx.step < 2 else None), toy.vertices)
    assert {r["id"]: r["x"] for r in res.state.collect()} == {r["id"]: r["x"] for r in more.state.collect()} == {1: 3, 2: 4, 3: 9, 4: 4}
    assert res.trace[1]["messages"] == 4 and more.trace[1]["messages"] == 8 and more.trace[1]["message_bytes"] == 128 and seen[0] is None
    wrong = [StageCall(out), StageCall(into, {"in_msg": "dst bigint, label string"})]
    with pytest.raises(ChainError):
        Engine(toy).run(Scripted(lambda ctx: wrong[ctx.step] if ctx.step < 2 else None), toy.vertices)


def test_kmeans_runs_as_composed_stages(spark):
    v = spark.createDataFrame([(i, [float(x)]) for i, x in enumerate((0, 1, 9, 10, 11))], "id bigint, v array<double>")
    g = G.PropertyGraph(v.select("id"), G.toy_graph(spark, [(i, (i + 1) % 5) for i in range(5)], both=True).edges)
    res = kmeans.run_stages(v, 2, 4, "friends", g=g, friends=1, trigger=Every(steps=2), trace=True)
    assert [r["stage"] for r in res.trace] == ["seed", "add_to_centroids", "assign", "assign", "start_cut", "end_cut", "assign", "assign"]
    a = {r["id"]: r["cluster"] for r in res.state.collect()}
    want = sum(1.0 for i in range(5) for j in ((i + 1) % 5, (i - 1) % 5) if a[i] != a[j])
    assert res.trace[-1]["agg_cut"] == want  # settled after two steps, so the cut is that of the end
    per = kmeans.kmeans(v, 2, 3, "first", centroid_eval="per_distance")
    assert sorted((x["k"], x["c"][0]) for x in per.centroids.collect()) == [(0, 0.5), (1, 10.0)]
    assert [t["error"] for t in per.trace] == pytest.approx([27, 7.75, 3])


def test_a_stopped_job_resumes_where_it_was(spark, tmp_path):
    v = spark.createDataFrame([(i, [float(x)]) for i, x in enumerate((0, 1, 9, 10, 11, 30))], "id bigint, v array<double>")
    whole = kmeans.run_stages(v, 3, 4, "first")
    path = str(tmp_path / "snaps")
    with pytest.raises(ZeroDivisionError):
        stop = kmeans.worker_phases()
        before = stop.pre_step

        def fail(ctx):
            if ctx.step == 3:
                raise ZeroDivisionError
            before(ctx)

        with pytest.MonkeyPatch.context() as m:
            m.setattr(kmeans, "worker_phases", lambda per_distance=False: Hooks(pre_step=fail, post_step=stop.post_step, post_app=stop.post_app))
            kmeans.run_stages(v, 3, 4, "first", snapshots=path)
    start = resume(spark, path)
    assert start.step == 3
    rest = kmeans.run_stages(v, 3, 4, "first", start=start)
    assert {tuple(r) for r in rest.state.select("id", "cluster").collect()} == {tuple(r) for r in whole.state.select("id", "cluster").collect()}
    assert sorted(map(tuple, rest.tables["centroids"].select("k", F.element_at("c", 1)).collect())) == sorted(map(tuple, whole.tables["centroids"].select("k", F.element_at("c", 1)).collect()))
    assert [r["step"] for r in rest.trace] == [3, 4]


def test_steps_between_snapshots_stay_on_the_executors(toy):
    want = ranks(pagerank.pagerank(toy, 5))
    near(ranks(pagerank.pagerank(toy, 5, checkpoint_every=2)), want)
    near(ranks(pagerank.pagerank(toy, 5, checkpoint_every=None)), want)


def test_unknown_options_are_rejected(toy):
    for kw in ({"dangling": "keep"}, {"halting": "never"}, {"schedule": "later"}, {"base": "N"}, {"schedule": "blocked_async", "tol": 0.1}, {"schedule": "blocked_async", "halting": "vote"}):
        with pytest.raises(ValueError):
            pagerank.pagerank(toy, 1, **kw)
    r = ranks(pagerank.pagerank(G.toy_graph(toy.vertices.sparkSession, [(1, 2), (1, 3), (2, 3)]), 12, dangling="redistribute", schedule="blocked_async", blocks=2))
    assert sum(r.values()) == pytest.approx(1, abs=0.05)


def test_a_split_step_moves_less_at_once_and_reads_edges_once(spark):
    e = [(i, j) for i in range(40) for j in range(40) if i != j and (i * j) % 3 == 0]
    g = G.toy_graph(spark, e)
    whole, parts = (friends.fof_score(g, "two_hop", n_splits=n, result=True) for n in (2, 8))
    assert {tuple(r) for r in whole.state.collect()} == {tuple(r) for r in parts.state.collect()}
    assert parts.trace[0]["splits"] == 8 and len(parts.trace[0]["bytes_by_split"]) == 8
    assert parts.trace[0]["peak_bytes"] < 0.6 * whole.trace[0]["peak_bytes"]
    with pytest.raises(splitting.NotSplittable):
        splitting.planned_splits(Stage("s", None), g.edges, 1 << 20)


def test_adjacent_scores_on_directed_graphs(spark):
    import random

    r = random.Random(5)
    e = {(r.randint(0, 14), r.randint(0, 14)): float(r.randint(1, 5)) for _ in range(90)}
    e = {k: w for k, w in e.items() if k[0] != k[1]}
    g = G.toy_graph(spark, [(a, b, w) for (a, b), w in e.items()])
    want = {}
    for b, a in e:
        for x in range(15):
            if (a, x) in e and (b, x) in e:
                s, n = want.get((a, b), (0.0, 0))
                want[a, b] = (s + e[a, x] * e[b, x], n + 1)
    for n in (1, 3):
        got = {(q["a"], q["b"]): (q["score"], q["mutual"]) for q in friends.fof_score(g, "adjacent", n_splits=n).collect()}
        assert got == want
        mutual = {(q["a"], q["b"]): q["mutual"] for q in friends.mutual_friends(g, n_splits=n).collect()}
        assert mutual == {(a, b): want.get((a, b), (0, 0))[1] for b, a in e}


def test_balanced_partition_saves_messages(spark):
    e = [(i, j) for b in range(4) for i in range(b * 10, b * 10 + 10) for j in range(b * 10, b * 10 + 10) if i != j]
    g = G.toy_graph(spark, e)
    p = partitioning.balanced_partition(g, 4, 3, slack=0.2)
    hashed = g.vertices.select("id", partitioning.portable_bucket("id", 4).alias("part"))
    far = [partitioning.messages_between(g, a).first()["remote"] for a in (hashed, p)]
    assert far[1] < far[0]
    near(ranks(pagerank.pagerank(partitioning.partition(g, "assigned", 4, p), 2)), ranks(pagerank.pagerank(g, 2)))
    for how in ("hash", "range"):
        assert partitioning.partition(g, how, 3).edges.rdd.getNumPartitions() == 3


def test_alternating_least_squares_fits(spark):
    ratings = spark.createDataFrame([(u, i, float((1 + u % 3) * (1 + i % 2))) for u in range(8) for i in range(6)], "user bigint, item bigint, rating double")
    f, _ = learning.factorize(ratings, 2, 8, reg=0.001, solver="als")
    side = {s: {} for s in ("user", "item")}
    for r in f.collect():
        side[r["side"]].setdefault(r["id"], {})[r["f"]] = r["x"]
    err = [sum(side["user"][u][k] * side["item"][i][k] for k in range(2)) - (1 + u % 3) * (1 + i % 2) for u in range(8) for i in range(6)]
    assert max(map(abs, err)) < 0.2


def test_sources_and_sinks(spark, toy, tmp_path):
    path = str(tmp_path / "e")
    sinks.save(toy.edges, path)
    assert read_source(spark, path).count() == 8
    toy.edges.createOrReplaceTempView("toy_edges")
    g = load_graph([EdgeSource.from_sql(spark, "SELECT src, dst, weight FROM toy_edges WHERE weight > 1", weight="weight")], [VertexSource.from_sql(spark, "SELECT DISTINCT src AS id FROM toy_edges")], partitions=3)
    assert g.edges.count() == 6 and g.vertices.count() == 4 and g.edges.rdd.getNumPartitions() == 3
    sinks.save(toy.edges, str(tmp_path / "p"), partition_by="src")
    assert {tuple(r) for r in read_source(spark, str(tmp_path / "p")).select("src", "dst", "weight").collect()} == {tuple(r) for r in toy.edges.collect()}
    scores = spark.createDataFrame([(1, "x", 0.5, 1), (1, "y", 0.25, 2)], "id bigint, label string, score double, rank int")
    m = sinks.label_maps(scores).first()
    assert m["labels"] == {"x": 0.5, "y": 0.25} and m["confidence"] == 0.5


def test_repeated_runs_and_stored_bytes(spark, toy):
    assert metrics.repeatable(lambda: pagerank.pagerank(toy, 2))
    df = spark.range(20_000).select("id", F.col("id").alias("dst")).persist()
    df.count()
    stored = metrics.stored_bytes(spark)
    df.unpersist()
    assert 0 < stored < metrics.estimate_memory(20_000, 16, "object")
    assert set(metrics.measure(spark, lambda: toy.edges.count())) == {"elapsed", "cpu", "python_cpu", "shuffle_bytes", "value"}


def test_theta_range_meets_only_neighbouring_sizes(spark):
    import random

    from lockstride.plans.operator_queries import theta_range

    r = random.Random(5)
    rows = [(k, f"b{r.randrange(3)}" if r.random() < 0.9 else None, r.randrange(12) if r.random() < 0.9 else None) for k in r.sample(range(1000), 200)] + [(7, "b1", 3), (7, "b1", 4), (7, "b1", 4)]
    out = theta_range(spark.createDataFrame(rows, "p_partkey bigint, p_brand string, p_size int"))
    want = sorted((x[0], y[0]) for x in rows for y in rows if x[1] and x[1] == y[1] and None not in (x[2], y[2]) and abs(x[2] - y[2]) <= 1 and x[0] < y[0])
    assert sorted((q["a"], q["b"]) for q in out.collect()) == want
    # the size is one of the join's keys, so a brand is never compared as a whole
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert re.search(r"Join \[p_brand#\d+, k#\d+L\]", plan), plan


@pytest.mark.parametrize("block_edges", [None, 40])
def test_adjacent_scores_move_no_wedges(spark, monkeypatch, block_edges):
    """A dense graph with hubs, parallel edges, self-loops and ids of both signs: as by brute force, in one block and in many; shuffled are edges, not wedges."""
    import random

    from lockstride.operators import blocks

    if block_edges:
        monkeypatch.setattr(blocks, "BLOCK_EDGES", block_edges)
    r = random.Random(9)
    far = [-(1 << 40) + 3, 1 << 41] + list(range(-20, 40))
    e = [(r.choice(far), r.choice(far[:9] if r.random() < 0.3 else far), r.randint(1, 5) / 4) for _ in range(1300)]
    g = G.toy_graph(spark, e)
    one, want, n = {}, {}, {}
    for a, b, w in e:
        if a != b:
            one[a, b] = one.get((a, b), 0.0) + w
    for b, a in one:
        both = [x for x in far if (a, x) in one and (b, x) in one]
        n[a, b] = len(both)
        if both:
            want[a, b] = (sum(one[a, x] * one[b, x] for x in both), len(both))
    before = metrics.shuffle_bytes(spark)
    for splits in (1, 3):
        assert {(q["a"], q["b"]): (q["score"], q["mutual"]) for q in friends.fof_score(g, "adjacent", n_splits=splits).collect()} == want
        assert {(q["a"], q["b"]): q["mutual"] for q in friends.mutual_friends(g, n_splits=splits).collect()} == n
    if not block_edges:
        assert metrics.shuffle_bytes(spark) - before < 4 * 24 * len(one) < 16 * sum(len([1 for a, _ in one if a == x]) ** 2 for x in far)
    least = {(q["a"], q["b"]): q["score"] for q in friends.fof_score(g, "adjacent", "min", top_k=2, exclude_adjacent=False).collect()}
    full = {k: sum(min(one[k[0], x], one[k[1], x]) for x in far if (k[0], x) in one and (k[1], x) in one) for k in want}
    assert all(full[k] == v for k, v in least.items()) and {a for a, _ in least} == {a for a, _ in want}


def test_adjacent_scores_with_null_weights(spark):
    g = G.PropertyGraph(spark.range(3), spark.createDataFrame([(0, 1, None), (1, 0, 1.0), (0, 2, 2.0), (1, 2, None), (2, 1, 3.0)], "src bigint, dst bigint, weight double"))
    assert {(q["a"], q["b"]): (q["score"], q["mutual"]) for q in friends.fof_score(g, "adjacent").collect()} == {(0, 1): (None, 1), (1, 0): (None, 1), (2, 0): (None, 1)}


@pytest.mark.parametrize("block_edges", [None, 60])
def test_two_hop_scores_move_no_messages(spark, monkeypatch, block_edges):
    """Parallel edges count each, self-loops too; ids of both signs; the best k by rounded score, then id. Shuffled are edges, not pairs."""
    import random

    from lockstride.operators import blocks

    if block_edges:
        monkeypatch.setattr(blocks, "BLOCK_EDGES", block_edges)
    r = random.Random(3)
    e = [(r.randrange(12), r.choice([-7, 1 << 41] + list(range(40))), r.randint(1, 4) / 3) for _ in range(400)]
    g = G.toy_graph(spark, e)
    want = {}
    for u, a, w in e:
        for v, b, x in e:
            if u == v and a != b:
                s, n = want.get((a, b), (0.0, 0))
                want[a, b] = (s + w * x, n + 1)
    before = metrics.shuffle_bytes(spark)
    for splits in (1, 3):
        got = {(q["a"], q["b"]): (q["score"], q["mutual"]) for q in friends.fof_score(g, "two_hop", n_splits=splits).collect()}
        assert {k: n for k, (_, n) in got.items()} == {k: n for k, (_, n) in want.items()}
        assert all(abs(got[k][0] - s) < 1e-9 for k, (s, _) in want.items())
    moved = metrics.shuffle_bytes(spark) - before
    assert block_edges or moved < 4 * 24 * len(e) < 24 * sum(n for _, n in want.values())
    grid = lambda s: int(s * 1e9 + 0.4931)
    best = {(a, b) for a in {a for a, _ in want} for _, b in sorted((-grid(s), b) for (c, b), (s, _) in want.items() if c == a)[:3]}
    assert {(q["a"], q["b"]) for q in friends.fof_score(g, "two_hop", top_k=3).collect()} == best


def test_disk_messages_write_lists_not_entries(spark):
    """Equal to the engine's scores, parallel edges and self-loops included; what is shuffled and written follows the edges, not the wedges."""
    import random

    r = random.Random(4)
    g = G.toy_graph(spark, [(r.randrange(30), r.randrange(30), r.randint(1, 4) / 2) for _ in range(700)])
    before = metrics.shuffle_bytes(spark)
    got = alternatives.disk_messages(g)
    rows = {tuple(q) for q in got.collect()}
    assert metrics.shuffle_bytes(spark) - before < 24 * 700
    assert rows == {tuple(q) for q in friends.fof_score(g, "adjacent").collect()} and rows


@pytest.mark.parametrize("part_rows", [None, 150])
def test_staged_friends_write_no_wedges(spark, monkeypatch, part_rows):
    """A directed graph with hubs, parallel edges and self-loops, in one part and in many: the engine's scores; what a phase writes follows the triangles, not the wedges."""
    import random

    if part_rows:
        monkeypatch.setattr(staged_sql, "PART_ROWS", part_rows)
    r = random.Random(8)
    g = G.toy_graph(spark, [(r.choice([0, 1, r.randrange(60)]), r.choice([2, r.randrange(60)]), r.randint(1, 4) / 2) for _ in range(500)])
    rows, whole = [], staged_sql.remove
    monkeypatch.setattr(staged_sql, "remove", lambda s, path: rows.append(s.read.parquet(path).count()) or whole(s, path))
    got = staged_sql.run_staged(spark, {"bl_e": g.edges}, staged_sql.fof_stages())
    assert {tuple(q) for q in got.collect()} == {tuple(q) for q in friends.fof_score(g, "adjacent").collect()} and got.count()
    # each table of a phase is gone once it was read for the last time
    assert len(rows) == 5 and max(rows) <= 500
