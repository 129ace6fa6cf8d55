"""Cost and quality measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockstride.functions.hashing import fingerprint


def executor_cpu_seconds(spark: SparkSession) -> float:
    """CPU time of all stages so far, from the status store (it works with the UI off)."""
    return sum(s.executorCpuTime() for s in _stages(spark)) / 1e9


def _stages(spark: SparkSession):
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    return [stages.apply(i) for i in range(stages.size())]


def shuffle_bytes(spark: SparkSession) -> int:
    """Bytes written to shuffles by all stages so far that the status store still holds."""
    return sum(s.shuffleWriteBytes() for s in _stages(spark))


def stored_bytes(spark: SparkSession) -> int:
    """Bytes of all persisted frames in memory and on disk, to hold an estimate against."""
    infos = spark.sparkContext._jsc.sc().getRDDStorageInfo()
    return sum(i.memSize() + i.diskSize() for i in infos)


def python_cpu_seconds() -> float:
    """CPU time of the Python workers of this machine that descend from this process's JVM; 0 where /proc doesn't tell."""
    import os

    tick, parents, own = os.sysconf("SC_CLK_TCK"), {}, {}
    try:
        for pid in filter(str.isdigit, os.listdir("/proc")):
            try:
                with open(f"/proc/{pid}/stat") as f:
                    head, rest = f.read().rsplit(")", 1)
                x = rest.split()
                parents[int(pid)] = int(x[1])
                if "python" in head:
                    own[int(pid)] = (int(x[11]) + int(x[12]) + int(x[13]) + int(x[14])) / tick
            except (OSError, ValueError):
                continue
    except OSError:
        return 0.0

    def mine(p):
        while p > 1:
            p = parents.get(p, 0)
            if p == os.getpid():
                return True
        return False

    return sum(s for p, s in own.items() if mine(p))


def measure(spark: SparkSession, action) -> dict:
    """Elapsed seconds, CPU seconds of tasks and of Python workers, and shuffled bytes of one action."""
    cpu, python, sent, began = executor_cpu_seconds(spark), python_cpu_seconds(), shuffle_bytes(spark), time.perf_counter()
    value = action()
    elapsed = time.perf_counter() - began
    jvm, python = executor_cpu_seconds(spark) - cpu, max(0.0, python_cpu_seconds() - python)
    return {"elapsed": elapsed, "cpu": jvm + python, "python_cpu": python, "shuffle_bytes": shuffle_bytes(spark) - sent, "value": value}


def speedup(base: float, ours: float) -> float | None:
    return base / ours if ours else None


def ideal_curve(points: list[tuple[int, float]]) -> list[tuple[int, float]]:
    """Perfect scaling from the first measured point: time falls as workers grow."""
    (w0, t0) = points[0]
    return [(w, t0 * w0 / w) for w, _ in points]


def linearity(points: list[tuple[float, float]]) -> float:
    """Slope of log time against log size; 1 is linear."""
    import math

    (x0, y0), (x1, y1) = points[0], points[-1]
    return math.log(y1 / y0) / math.log(x1 / x0)


def estimate_memory(n_edges: int, bytes_per_edge: int, layout: str = "packed") -> float:
    """Bytes per edge times edges times 1.5; an object per edge may take ten times as much."""
    return n_edges * bytes_per_edge * 1.5 * (10 if layout == "object" else 1)


def balance(assignment: DataFrame, parts: int, col: str = "part") -> dict:
    """Largest and smallest part over the mean, empty parts included."""
    n = assignment.groupBy(col).count().agg(F.max("count").alias("hi"), F.min("count").alias("lo"), F.count("*").alias("k"), F.sum("count").alias("n")).first()
    mean = (n["n"] or 0) / parts
    return {"max_over_mean": n["hi"] / mean if mean else 0.0, "min_over_mean": (n["lo"] if n["k"] == parts else 0) / mean if mean else 0.0}


def accuracy(predicted: DataFrame, truth: DataFrame, reached_only: bool = True) -> DataFrame:
    """One row: held out, reached, right, accuracy; both sides have (id, label)."""
    t = truth.select("id", F.col("label").alias("truth"))
    j = t.join(predicted.select("id", "label"), "id", "left")
    right = F.count(F.when(F.col("label") == F.col("truth"), 1))
    base = F.count("label") if reached_only else F.count("*")
    return j.agg(F.count("*").alias("held_out"), F.count("label").alias("reached"), right.alias("correct"), (right / base).alias("accuracy"))


def repeatable(make) -> bool:
    """Two runs give the same rows."""
    return fingerprint(make()) == fingerprint(make())


def relative_error(approx: DataFrame, exact: DataFrame, keys: list[str], col: str) -> float:
    j = approx.select(*keys, F.col(col).alias("a")).join(exact.select(*keys, F.col(col).alias("b")), keys)
    return float(j.agg(F.avg(F.abs(F.col("a") - F.col("b")) / F.col("b"))).first()[0] or 0.0)
