"""Joins and counts as graph jobs without iterations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockstride.sources.graph import PropertyGraph


def _prefixed(df: DataFrame, p: str) -> DataFrame:
    return df.select(*[F.col(c).alias(f"{p}{c}") for c in df.columns])


def edge_vertex_join(e: DataFrame, v: DataFrame, side: str = "src", how: str = "inner") -> DataFrame:
    """Edge rows (e_*) with the values of one end (s_* or d_*); the edges move once, by that end."""
    p = "s_" if side == "src" else "d_"
    return _prefixed(e, "e_").join(_prefixed(v, p), F.col(f"e_{side}") == F.col(f"{p}id"), how)


def double_join(e: DataFrame, v_src: DataFrame, v_dst: DataFrame, how: str = "inner") -> DataFrame:
    """Edge rows with the values of both ends. Small sides are broadcast by their measured size; else two shuffles, of pruned rows."""
    j = _prefixed(e, "e_").join(_prefixed(v_src, "s_"), F.col("e_src") == F.col("s_id"), how)
    return j.join(_prefixed(v_dst, "d_"), F.col("e_dst") == F.col("d_id"), how)


def distinct_actors(log: DataFrame, actor: str, obj: str, action: str, mode: str = "two_phase", rsd: float = 0.05) -> DataFrame:
    """(object, action, actors).

    'exact' is count(distinct); 'two_phase' makes the triples distinct, spread by all three
    so that a hot object has no hot task, and then counts partial sums; 'graph' sends one
    message per action to its object, which keeps a set per action: one shuffle by object;
    'approx' keeps a sketch per cell.
    """
    t = log.select(F.col(obj).alias("object"), F.col(action).alias("action"), F.col(actor).alias("actor"))
    if mode == "exact":
        return t.groupBy("object", "action").agg(F.count_distinct("actor").alias("actors"))
    if mode == "approx":
        return t.groupBy("object", "action").agg(F.approx_count_distinct("actor", rsd).alias("actors"))
    d = t.distinct()
    if mode == "graph":
        d = t.repartition("object").distinct()
    return d.groupBy("object", "action").agg(F.count("actor").alias("actors"))


def vertex_map(g: PropertyGraph, *columns) -> DataFrame:
    """A job without supersteps: load, local work on every vertex, store."""
    return g.vertices.select("id", *columns)


def graph_query(edges: DataFrame, v_src: DataFrame | None = None, v_dst: DataFrame | None = None, per_edge=None, group: dict | None = None) -> DataFrame:
    """One door to the join and count patterns: join the ends that are given, compute per edge, or count distinct actors."""
    if group:
        return distinct_actors(edges, **group)
    if v_src is not None and v_dst is not None:
        out = double_join(edges, v_src, v_dst)
    elif v_src is not None or v_dst is not None:
        out = edge_vertex_join(edges, v_src if v_src is not None else v_dst, "src" if v_src is not None else "dst")
    else:
        out = _prefixed(edges, "e_")
    return out.select("*", *per_edge) if per_edge else out
