"""Runnable alternatives that must give the same rows at another cost."""

from __future__ import annotations

import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from lockstride.functions.scratch import cut, shared_dir
from lockstride.operators import kmeans as km
from lockstride.sources.graph import PropertyGraph
from lockstride.sources.inputs import AdjacencySource, load_graph


def pregrouped_input(edges: DataFrame, vertices: DataFrame) -> PropertyGraph:
    """Vertex-centric input: extra jobs first group the edges by source and join the vertex values, both written out."""
    grouped = cut(edges.groupBy("src").agg(F.collect_list(F.struct("dst", "weight")).alias("neighbours")), "grouped")
    empty = F.expr("cast(array() as array<struct<dst:bigint,weight:double>>)")
    record = cut(vertices.join(grouped.withColumnRenamed("src", "id"), "id", "left").withColumn("neighbours", F.coalesce("neighbours", empty)), "record")
    return load_graph([AdjacencySource(record, values=tuple(c for c in vertices.columns if c != "id"))])


def disk_messages(g: PropertyGraph, combine: str = "product") -> DataFrame:
    """Out-of-core messages: all neighbour lists are written out, packed by classes of both ends, before any is summed; every target reads them from disk.

    A list lies there once for each class of receivers and not once for each receiver; parallel edges are one, as in fof_score. Graphs
    that can't be packed (ids that are no integers, null weights) write a row for each entry sent.
    """
    from lockstride.operators.blocks import INTEGRAL, SYMMETRIC, EdgeBlocks, adjacent_sums
    from lockstride.operators.friends import COMBINE

    kinds = dict(g.edges.dtypes)
    if kinds["src"] in INTEGRAL and kinds["src"] == kinds["dst"] and kinds["weight"] == "double":
        blocks = EdgeBlocks(g.edges.where("src <> dst"), "one" if combine == "count" else "sum")
        if not blocks.nulls:
            out = adjacent_sums(blocks, SYMMETRIC[combine])
            return out.select(F.col("dst").cast(kinds["dst"]).alias("a"), F.col("b").cast(kinds["src"]).alias("b"), "score", "mutual")
        blocks.discard()
    e = g.edges.select("src", "dst", "weight").persist(StorageLevel.DISK_ONLY)
    lists = e.select("src", F.col("dst").alias("x"), F.col("weight").alias("wb"))
    sent = e.select("src", F.col("dst").alias("a")).join(lists, "src").withColumnRenamed("src", "b")
    path = f"{shared_dir(e.sparkSession).rstrip('/')}/messages-{uuid.uuid4().hex}"
    sent.write.parquet(path)
    m = e.sparkSession.read.parquet(path)
    own = e.select(F.col("src").alias("a"), F.col("dst").alias("x"), F.col("weight").alias("wa"))
    out = cut(m.join(own, ["a", "x"]).groupBy("a", "b").agg(F.sum(COMBINE[combine](F.col("wa"), F.col("wb"))).alias("score"), F.count("*").alias("mutual")), "disk")
    e.unpersist()
    return out


def disk_two_hop(g: PropertyGraph, combine: str = "product") -> DataFrame:
    """The two-hop scores with every message written out in one piece before any is summed."""
    from lockstride.operators.friends import COMBINE

    e = g.edges.select("src", "dst", "weight")
    to, lists = e.select("src", F.col("dst").alias("a"), F.col("weight").alias("wa")), e.select("src", F.col("dst").alias("b"), F.col("weight").alias("wb"))
    sent = cut(to.join(lists, "src").where("a <> b").select("a", "b", COMBINE[combine](F.col("wa"), F.col("wb")).alias("s")), "messages")
    return sent.groupBy("a", "b").agg(F.sum("s").alias("score"), F.count("*").alias("mutual"))


def phase_branch(vectors: DataFrame, g: PropertyGraph, k: int, iters: int, cut_every: int) -> list[dict]:
    """k-means with edge cut as one computation that branches on a phase held by the driver.

    All messages share one type whose fields are null in the other phase, the graph is
    joined with it in every phase, and nothing of it can be used in another composition:
    the form that stages, masters and a combiner per stage replace.
    """
    vectors = vectors.persist()
    first = vectors.orderBy("id").limit(k)
    cents = cut(first.select((F.row_number().over(W.orderBy("id")) - 1).alias("k"), F.col("v").alias("c")), "c")
    a, trace, t, phase = None, [], 0, "kmeans"
    while True:
        if phase == "kmeans":
            if t == iters:
                break
            if a is not None and t % cut_every == 0 and trace[-1]["kind"] != "cut":
                phase = "start_cut"
                continue
            a = cut(km.assign(vectors, cents), "a")
            trace.append({"step": t, "kind": "error", "value": a.agg(F.sum(F.sqrt("sq"))).first()[0]})
            sums = a.groupBy(F.col("cluster").alias("k")).agg(F.count("*").alias("n"), km.summed("v", len(vectors.first()["v"])).alias("s"))
            cents = cut(cents.join(sums, "k", "left").select("k", F.coalesce(F.transform("s", lambda x: x / F.col("n")), "c").alias("c")), "c")
            t += 1
        elif phase == "start_cut":
            # the union type carries fields that only the other phase would fill
            sent = cut(g.edges.join(a.select(F.col("id").alias("src"), "cluster"), "src")
                       .select("dst", F.lit(None).cast("array<double>").alias("centroid"), "cluster", F.col("weight").alias("w")), "m")
            phase = "end_cut"
        else:
            own = a.select(F.col("id").alias("dst"), F.col("cluster").alias("own"))
            c = sent.join(own, "dst").agg(F.coalesce(F.sum(F.when(F.col("cluster") != F.col("own"), F.col("w"))), F.lit(0.0))).first()[0]
            trace.append({"step": t, "kind": "cut", "value": c})
            phase = "kmeans"
    vectors.unpersist()
    return trace
