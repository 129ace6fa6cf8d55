"""Graphs as two DataFrames, their schema, checks, mutation and subgraphs."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


class GraphError(ValueError):
    pass


@dataclass(frozen=True)
class GraphSchema:
    """Types of ids, vertex values and edge values, fixed once the job is built."""

    id_type: T.DataType
    vertex: T.StructType
    edge: T.StructType


@dataclass(frozen=True)
class PropertyGraph:
    """vertices(id, values...) and edges(src, dst, weight, ...); edges are stored out of src."""

    vertices: DataFrame
    edges: DataFrame
    notes: dict = field(default_factory=dict)

    @property
    def schema(self) -> GraphSchema:
        return GraphSchema(self.vertices.schema["id"].dataType, self.vertices.schema, self.edges.schema)

    def check(self) -> PropertyGraph:
        """Reject null ids, doubled vertex ids, null ends and negative weights. One aggregate over each side."""
        v = self.vertices.agg(F.count(F.when(F.col("id").isNull(), 1)).alias("nulls")).first()
        if v["nulls"]:
            raise GraphError("null vertex id")
        if self.vertices.groupBy("id").count().where("count > 1").limit(1).count():
            raise GraphError("vertex id given twice")
        e = self.edges.agg(F.count(F.when(F.col("src").isNull() | F.col("dst").isNull(), 1)).alias("nulls"), F.count(F.when(F.col("weight") < 0, 1)).alias("neg")).first()
        if e["nulls"]:
            raise GraphError("edge with a null end")
        if e["neg"]:
            raise GraphError("negative edge weight")
        return self


def toy_graph(spark: SparkSession, edges: list[tuple], both: bool = False, vertices: list | None = None) -> PropertyGraph:
    """A small graph from (src, dst[, weight]) tuples, for tests."""
    rows = [(e[0], e[1], float(e[2]) if len(e) > 2 else 1.0) for e in edges]
    rows += [(b, a, w) for a, b, w in rows] if both else []
    kind = "string" if rows and isinstance(rows[0][0], str) else "bigint"
    ids = sorted(set(vertices or []) | {x for r in rows for x in r[:2]})
    return PropertyGraph(spark.createDataFrame([(i,) for i in ids], f"id {kind}"), spark.createDataFrame(rows, f"src {kind}, dst {kind}, weight double"))


def merge_parallel(edges: DataFrame, how: str = "sum") -> DataFrame:
    """Parallel edges as one ('sum') or as they are ('keep')."""
    return edges if how == "keep" else edges.groupBy("src", "dst").agg(F.sum("weight").alias("weight"))


def symmetric(edges: DataFrame) -> DataFrame:
    """Edges and their reverses, which stores an undirected graph as out-edges of both ends."""
    return edges.select("src", "dst", "weight").unionAll(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))


def induced_subgraph(g: PropertyGraph, keep) -> PropertyGraph:
    """The vertices that meet a condition and the edges with both ends among them: two semi joins."""
    v = g.vertices.where(keep)
    ids = v.select("id")
    e = g.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return PropertyGraph(v, e.select(*g.edges.columns))


def mutate(g: PropertyGraph, add_vertices=None, drop_vertices=None, add_edges=None, drop_edges=None, missing: str = "error") -> PropertyGraph:
    """Removals come first, then additions; dropping a vertex drops its edges.

    `missing` says what happens to an edge whose end is no vertex: 'create' the vertex
    (with null values), 'drop' the edge, or 'error'.
    """
    v, e = g.vertices, g.edges
    if drop_edges is not None:
        e = e.join(drop_edges.select("src", "dst"), ["src", "dst"], "left_anti").select(*g.edges.columns)
    if drop_vertices is not None:
        gone = drop_vertices.select("id")
        v = v.join(gone, "id", "left_anti")
        e = e.join(gone.withColumnRenamed("id", "src"), "src", "left_anti").join(gone.withColumnRenamed("id", "dst"), "dst", "left_anti").select(*g.edges.columns)
    if add_vertices is not None:
        v = v.unionByName(add_vertices, allowMissingColumns=True)
    if add_edges is not None:
        e = e.unionByName(add_edges, allowMissingColumns=True)
    return PropertyGraph(*resolve_missing(v, e, missing))


def resolve_missing(v: DataFrame, e: DataFrame, missing: str):
    ids = v.select("id")
    if missing == "create":
        ends = e.select(F.col("src").alias("id")).union(e.select(F.col("dst").alias("id"))).distinct()
        return v.unionByName(ends.join(ids, "id", "left_anti"), allowMissingColumns=True), e
    inside = e.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi").select(*e.columns)
    if missing == "drop":
        return v, inside
    if missing != "error":
        raise ValueError(f"unknown policy {missing}")
    if e.count() != inside.count():
        raise GraphError("edge to an unknown vertex")
    return v, e
