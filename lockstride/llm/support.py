"""Shared pieces of the training-data operators: scratch tables, components, batching."""

from __future__ import annotations

import gc
import time
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockstride.functions.scratch import cut as staged
from lockstride.functions.scratch import discard, shared_dir  # noqa: F401

# a broadcast list of ids may have so many rows
BROADCAST_IDS = 2_000_000

TOKENIZERS = "/opt/tokenizers"


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def components(edges: DataFrame, max_rounds: int = 200) -> DataFrame:
    """Connected components of the undirected pairs (a, b): rows (id, root), root = least id.

    Alternates the large-star and small-star contractions, so the rounds grow with the
    logarithm of a component's size, and no vertex ever gathers more rows than the join
    on its own key brings. Every round is written to the shared folder, the one before it
    deleted. Self pairs and null ends are ignored; an empty input gives an empty result.
    A state that isn't settled after `max_rounds` is an error.
    """
    cur = edges.where("a is not null and b is not null and a <> b").select(
        F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")
    ).distinct()
    cur = staged(cur, "cc")
    before = None
    for _ in range(max_rounds):
        both = cur.select("a", "b").union(cur.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        # repeats among these rows change no least neighbour; they go with the last distinct
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        low2 = large.groupBy("a").agg(F.min("b").alias("m"))
        small = (large.join(low2, "a")
                 .select(F.explode(F.array(F.struct(F.col("a").alias("a"), F.col("m").alias("b")),
                                           F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e"))
                 .select("e.*").where("a <> b").distinct())
        old, cur = cur, staged(small, "cc")
        discard(old)
        # the state is settled once every id points at one root and no root points on
        now = tuple(cur.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components unsettled after {max_rounds} rounds")
    roots = cur.select("b").distinct().select(F.col("b").alias("id"), F.col("b").alias("root"))
    return cur.select(F.col("a").alias("id"), F.col("b").alias("root")).union(roots)


def free_shuffles(spark: SparkSession) -> None:
    """Lets the driver notice which shuffles nothing refers to any more; their files then go. A plan that has just run is let go by the second collection only."""
    gc.collect()
    for _ in range(2):
        spark._jvm.System.gc()
        time.sleep(0.4)


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    while name in df.columns:
        name += "_"
    return name


def without(df: DataFrame, gone: DataFrame, id_col: str) -> DataFrame:
    """The rows of df whose id isn't among the one column of `gone`; rows with a null id stay."""
    name = fresh(df, "__gone")
    return df.join(gone.toDF(name), df[id_col] == F.col(name), "left_anti")


def chunks(lengths, most: int):
    """Row ranges whose summed lengths stay near `most`; a longer single row gets its own range."""
    lo, total = 0, 0
    for i, n in enumerate(lengths):
        if i > lo and total + n > most:
            yield lo, i
            lo, total = i, 0
        total += n
    if lo < len(lengths):
        yield lo, len(lengths)


def runs(batches):
    """(key, columns) for each run of equal keys in the first column of sorted Arrow batches; holds one run at a time."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        key = batch.column(0).to_numpy()
        edge = [0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]
        for a, b in zip(edge, edge[1:]):
            if held and held[0].column(0)[0].as_py() != int(key[a]):
                yield _run(held)
                held = []
            held.append(batch.slice(a, b - a))
    if held:
        yield _run(held)


def _run(parts):
    t = pa.Table.from_batches(parts).combine_chunks()
    return t.column(0)[0].as_py(), [c.chunk(0) for c in t.columns]


def codepoints(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)


_MIX = np.uint64(0x9E3779B97F4A7C15)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over 64 output bits."""
    x = x.astype(np.uint64, copy=True)
    with np.errstate(over="ignore"):
        x ^= x >> np.uint64(30)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(27)
        x *= np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
    return x
