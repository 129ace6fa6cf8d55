"""Ablations and scaling of the engine.

    python bench/scaling.py workers|edges|combiner|shape|split|staged|aggregators|memory|async [sf_dir]

Each prints JSON rows. Inputs are built and written before the clock starts, for baselines
as for the engine. Worker counts are local threads; 'shape' starts a session per layout.
"""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from lockstride.baselines import alternatives, staged_sql  # noqa: E402
from lockstride.functions.hashing import portable_bucket  # noqa: E402
from lockstride.functions.scratch import cut  # noqa: E402
from lockstride.operators import friends, label_propagation, pagerank, relational  # noqa: E402
from lockstride.plans import aggregators, metrics, method_queries  # noqa: E402
from lockstride.plans.shape import ClusterShape  # noqa: E402
from lockstride.sources import named  # noqa: E402
from lockstride.sources.graph import PropertyGraph  # noqa: E402


def session(shape: ClusterShape | int):
    shape = ClusterShape(1, shape) if isinstance(shape, int) else shape
    b = SparkSession.builder.master(shape.local_master()).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "12g")
    for k, v in shape.conf().items():
        b = b.config(k, v)
    if shape.workers > 1:
        b = b.config("spark.executorEnv.PYTHONPATH", os.pathsep.join(sys.path)).config("spark.checkpoint.dir", "/tmp/lockstride-bench")
    s = b.getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return s


def written(g: PropertyGraph) -> PropertyGraph:
    return PropertyGraph(cut(g.vertices, "v"), cut(g.edges, "e"))


def timed(make) -> float:
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def best(make, runs: int = 2) -> float:
    return min(timed(make) for _ in range(runs))


def workers(sf):
    points = []
    for c in (1, 2, 4, 8):
        s = session(c)
        g = written(named.purchase(s, sf))
        timed(lambda: pagerank.pagerank(g, 1))
        points.append((c, best(lambda: pagerank.pagerank(g, 3))))
        s.stop()
    return [{"cores": w, "seconds": round(t, 2), "ideal": round(i, 2)} for (w, t), (_, i) in zip(points, metrics.ideal_curve(points))]


def shape(sf):
    """One process of many threads, a process per core, one thread."""
    rows = []
    for w, t in ((1, 8), (8, 1), (1, 1)):
        s = session(ClusterShape(w, t))
        g = written(named.purchase(s, sf))
        timed(lambda: pagerank.pagerank(g, 1))
        rows.append({"workers": w, "threads": t, "seconds": round(best(lambda: pagerank.pagerank(g, 3)), 2)})
        s.stop()
    return rows


def edges(sf):
    s, out = session(8), []
    g = written(named.purchase(s, sf))
    timed(lambda: pagerank.pagerank(g, 1))
    for share in (1, 2, 4, 8):
        part = written(PropertyGraph(g.vertices, g.edges.where(portable_bucket("src", 8) < share)))
        out.append((part.edges.count(), best(lambda p=part: pagerank.pagerank(p, 3))))
    return [{"edges": n, "seconds": round(t, 2)} for n, t in out] + [{"power": round(metrics.linearity(out), 2)}]


def combiner(sf):
    s = session(8)
    g = written(named.purchase(s, sf))
    timed(lambda: pagerank.pagerank(g, 1))
    rows = []
    for name, kw in (("sum", {}), (None, {"combiner": None})):
        m = metrics.measure(s, lambda: timed(lambda: pagerank.pagerank(g, 3, **kw)))
        rows.append({"combiner": name, "seconds": round(m["elapsed"], 2), "cpu": round(m["cpu"], 2), "shuffle_mb": round(m["shuffle_bytes"] / 1e6, 1)})
    return rows


def split(sf):
    """Friends of friends: peak of the shuffled bytes by number of splits, against messages written out whole."""
    s = session(8)
    g = written(named.purchase(s, sf))
    mine = PropertyGraph(g.vertices, cut(g.edges.where("dst % 2 = 0"), "e"))
    timed(lambda: friends.fof_score(mine, "two_hop"))
    rows = []
    for n in (1, 2, 4, 8):
        m = metrics.measure(s, lambda n=n: friends.fof_score(mine, "two_hop", n_splits=n, result=True))
        row = m["value"].trace[0]
        rows.append({"splits": n, "seconds": round(m["elapsed"], 2), "cpu": round(m["cpu"], 2), "shuffle_mb": round(m["shuffle_bytes"] / 1e6, 1), "peak_mb": round(row.get("peak_bytes", m["shuffle_bytes"]) / 1e6, 1)})
    m = metrics.measure(s, lambda: timed(lambda: alternatives.disk_two_hop(mine)))
    rows.append({"out_of_core": True, "seconds": round(m["elapsed"], 2), "cpu": round(m["cpu"], 2), "shuffle_mb": round(m["shuffle_bytes"] / 1e6, 1)})
    return rows


def staged(sf):
    """Engine against staged SQL, both over graphs that are written first."""
    s, rows = session(8), []
    g, co = written(named.purchase(s, sf)), written(named.copurchase(s, sf))
    seeds = cut(named.table(s, sf, "part").where(portable_bucket("p_partkey", 5) == 0).select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("label"), F.lit(1.0).alias("score")), "seeds")
    e, c, p = (cut(x, "t") for x in method_queries._connections(s, sf))
    log = cut(method_queries._parts_log(s, sf).select(F.col("l_partkey").alias("object"), F.col("l_returnflag").alias("action"), F.col("o_custkey").alias("actor")), "log")
    jobs = {
        "pagerank_weighted": (lambda: pagerank.pagerank(g, 3, weighted=True), lambda: staged_sql.run_staged(s, {"bl_v": g.vertices, "bl_e": g.edges}, staged_sql.pagerank_stages(3, True))),
        "label_propagation": (lambda: label_propagation.label_propagation(co, seeds, 2), lambda: staged_sql.run_staged(s, {"bl_e": co.edges, "bl_seed": seeds}, staged_sql.label_stages(2, 3))),
        "fof_adjacent": (lambda: friends.fof_score(co, "adjacent"), lambda: staged_sql.run_staged(s, {"bl_e": co.edges}, staged_sql.fof_stages())),
        "join_double": (lambda: relational.double_join(e, c, p), lambda: staged_sql.run_staged(s, {"bl_e": e, "bl_s": c, "bl_d": p}, staged_sql.double_join_stages())),
        "distinct_actors": (lambda: relational.distinct_actors(log, "actor", "object", "action"), lambda: staged_sql.run_staged(s, {"bl_log": log}, staged_sql.actor_stages())),
    }
    for name, pair in jobs.items():
        for job in pair:
            timed(job)
        m = [metrics.measure(s, lambda job=job: timed(job)) for job in pair]
        rows.append({"method": name, "engine_s": round(m[0]["elapsed"], 2), "baseline_s": round(m[1]["elapsed"], 2), "elapsed_x": round(metrics.speedup(m[1]["elapsed"], m[0]["elapsed"]), 2),
                     "engine_cpu": round(m[0]["cpu"], 2), "baseline_cpu": round(m[1]["cpu"], 2), "cpu_x": round(metrics.speedup(m[1]["cpu"], m[0]["cpu"]), 2)})
    return rows


def asynchronous(sf):
    """Three platforms on label propagation: supersteps, staged SQL, blocks that take turns."""
    s = session(8)
    co = written(named.copurchase(s, sf))
    seeds = cut(named.table(s, sf, "part").where(portable_bucket("p_partkey", 5) == 0).select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("label"), F.lit(1.0).alias("score")), "seeds")
    run = {"supersteps": lambda: label_propagation.label_propagation(co, seeds, 2), "asynchronous": lambda: label_propagation.label_propagation(co, seeds, 2, schedule="blocked_async"),
           "staged_sql": lambda: staged_sql.run_staged(s, {"bl_e": co.edges, "bl_seed": seeds}, staged_sql.label_stages(2, 3))}
    timed(run["supersteps"])
    return [{"schedule": k, "seconds": round(best(f), 2)} for k, f in run.items()]


def aggregator_traffic(sf):
    """Bytes that reach one place with central aggregators against the largest share of a sharded one, measured."""
    s = session(8)
    li = cut(named.table(s, sf, "lineitem").select(F.col("l_partkey").alias("agg_key"), "l_quantity"), "li")
    rows = []
    for name, how in (("sharded", aggregators.sharded), ("central", aggregators.central)):
        m = metrics.measure(s, lambda how=how: timed(lambda: how(li, ["agg_key"], [F.sum("l_quantity").alias("v")])))
        rows.append({"store": name, "seconds": round(m["elapsed"], 2), "shuffle_mb": round(m["shuffle_bytes"] / 1e6, 2)})
    return rows + [aggregators.traffic(li, ["agg_key"], 8, 16)]


def memory(sf):
    """Estimated bytes of the edges against what the executors hold."""
    s = session(8)
    g = written(named.purchase(s, sf))
    e = g.edges.select("src", "dst", "weight").persist()
    n = e.count()
    return [{"edges": n, "estimate_mb": round(metrics.estimate_memory(n, 24) / 1e6, 1), "held_mb": round(metrics.stored_bytes(s) / 1e6, 1), "object_estimate_mb": round(metrics.estimate_memory(n, 24, "object") / 1e6, 1)}]


JOBS = {"workers": workers, "shape": shape, "edges": edges, "combiner": combiner, "split": split, "staged": staged, "async": asynchronous, "aggregators": aggregator_traffic, "memory": memory}

if __name__ == "__main__":
    for row in JOBS[sys.argv[1]](sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.1"):
        print(json.dumps(row), flush=True)
