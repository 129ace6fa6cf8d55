"""Loading graphs from any number of tables: edge rows, vertex rows or adjacency records."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import GraphError, PropertyGraph, merge_parallel, resolve_missing


def read_source(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A table by format and path, or a catalog table with fmt='table'."""
    if fmt == "table":
        return spark.table(path)
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema else r).load(path)


@dataclass
class EdgeSource:
    """One relational row per edge, in any order; filters and projections reach the scan."""

    df: DataFrame
    src: str
    dst: str
    weight: object = None
    where: object = None
    transform: object = None
    reverse: bool = False
    default_weight: float | None = 1.0

    @classmethod
    def from_sql(cls, spark: SparkSession, sql: str, src: str = "src", dst: str = "dst", **kw) -> EdgeSource:
        return cls(spark.sql(sql), src, dst, **kw)

    def rows(self) -> DataFrame:
        df = self.df if self.where is None else self.df.where(self.where)
        df = self.transform(df) if self.transform else df
        w = F.lit(1.0) if self.weight is None else (F.expr(self.weight) if isinstance(self.weight, str) else self.weight).cast("double")
        if self.default_weight is not None:
            w = F.coalesce(w, F.lit(float(self.default_weight)))
        e = df.select(F.expr(self.src).alias("src"), F.expr(self.dst).alias("dst"), w.alias("weight"))
        return e.unionAll(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight")) if self.reverse else e


@dataclass
class VertexSource:
    """Vertex values of a table of their own."""

    df: DataFrame
    id: str
    values: dict | None = None
    where: object = None
    transform: object = None

    @classmethod
    def from_sql(cls, spark: SparkSession, sql: str, id: str = "id", **kw) -> VertexSource:
        return cls(spark.sql(sql), id, **kw)

    def rows(self) -> DataFrame:
        df = self.df if self.where is None else self.df.where(self.where)
        df = self.transform(df) if self.transform else df
        return df.select(F.expr(self.id).alias("id"), *[F.expr(e).alias(n) for n, e in (self.values or {}).items()])


@dataclass
class AdjacencySource:
    """One record per vertex that holds its out-edges as an array of (dst, weight)."""

    df: DataFrame
    id: str = "id"
    neighbours: str = "neighbours"
    values: tuple = ()

    def vertices(self) -> DataFrame:
        return self.df.select(F.col(self.id).alias("id"), *self.values)

    def edges(self) -> DataFrame:
        return self.df.select(F.col(self.id).alias("src"), F.inline(self.neighbours)).toDF("src", "dst", "weight")


def load_graph(edge_sources, vertex_sources=(), merge: str = "coalesce", implicit_vertices: bool = True, missing: str | None = None,
               parallel: str = "sum", partitions: int | None = None) -> PropertyGraph:
    """Union of all sources. A job that keeps the edges moves them to their source itself; `partitions` moves them here.

    `merge` settles vertex rows of one id from several tables: 'coalesce' takes the first
    value that isn't null, 'last' the last source's, 'error' rejects them. Ends of edges
    become vertices when `implicit_vertices`; otherwise `missing` decides.
    """
    edges = reduce(DataFrame.unionAll, [(s.edges() if isinstance(s, AdjacencySource) else s.rows()) for s in edge_sources])
    edges = merge_parallel(edges, parallel)
    vs = [s.rows().withColumn("__k", F.lit(k)) for k, s in enumerate(vertex_sources)]
    vs += [s.vertices().withColumn("__k", F.lit(len(vs) + k)) for k, s in enumerate(edge_sources) if isinstance(s, AdjacencySource)]
    if vs:
        v = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), vs)
        cols = [c for c in v.columns if c not in ("id", "__k")]
        if merge == "error":
            if v.groupBy("id").count().where("count > 1").limit(1).count():
                raise GraphError("vertex id in more than one source")
            v = v.select("id", *cols)
        else:
            pick = F.max_by if merge == "last" else F.min_by
            aggs = [pick(F.when(F.col(c).isNotNull(), F.col(c)), F.when(F.col(c).isNotNull(), F.col("__k"))).alias(c) for c in cols]
            v = v.groupBy("id").agg(*aggs) if aggs else v.select("id").distinct()
    else:
        v = edges.select(F.col("src").alias("id")).union(edges.select(F.col("dst").alias("id"))).distinct()
    if vs and (implicit_vertices or missing):
        v, edges = resolve_missing(v, edges, missing or "create")
    # merged parallel edges have moved already; `partitions` asks for a number of partitions of its own
    if partitions:
        edges = edges.repartition(partitions, "src")
    return PropertyGraph(v, edges)
