"""Ways of holding out-edges, and what they cost."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pack(edges: DataFrame, layout: str = "array") -> DataFrame:
    """'rows' as they are, 'array' one row per source, 'binary' ids and weights as two byte strings, 'object' a map per edge (baseline)."""
    if layout == "rows":
        return edges.select("src", "dst", "weight")
    if layout == "object":
        return edges.select("src", F.create_map(F.lit("dst"), F.col("dst").cast("string"), F.lit("weight"), F.col("weight").cast("string")).alias("edge"))
    a = edges.groupBy("src").agg(F.array_sort(F.collect_list(F.struct("dst", "weight"))).alias("neighbours"))
    if layout == "array":
        return a

    def to_bytes(batches):
        import numpy as np

        for b in batches:
            lists = b.column(1)
            offs = np.asarray(lists.offsets)
            flat = lists.values
            dst, w = (np.ascontiguousarray(flat.field(i).to_numpy(zero_copy_only=False)) for i in range(2))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([dst[i:j].tobytes() for i, j in zip(offs, offs[1:])], pa.binary()),
                                              pa.array([w[i:j].tobytes() for i, j in zip(offs, offs[1:])], pa.binary())], names=["src", "dsts", "weights"])

    return a.mapInArrow(to_bytes, "src bigint, dsts binary, weights binary")


def unpack(packed: DataFrame, layout: str = "array") -> DataFrame:
    if layout == "rows":
        return packed
    if layout == "object":
        return packed.select("src", F.col("edge")["dst"].cast("bigint").alias("dst"), F.col("edge")["weight"].cast("double").alias("weight"))
    if layout == "array":
        return packed.select("src", F.inline("neighbours"))

    def to_rows(batches):
        import numpy as np

        for b in batches:
            d = [np.frombuffer(x, dtype=np.int64) for x in b.column(1).to_pylist()]
            w = [np.frombuffer(x, dtype=np.float64) for x in b.column(2).to_pylist()]
            n = [len(x) for x in d]
            src = np.repeat(b.column(0).to_numpy(), n)
            yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(np.concatenate(d) if d else np.zeros(0, np.int64)), pa.array(np.concatenate(w) if w else np.zeros(0))], names=["src", "dst", "weight"])

    return packed.mapInArrow(to_rows, "src bigint, dst bigint, weight double")


def degree_stats(edges: DataFrame) -> DataFrame:
    """(edges, sources, max_degree, wedges): what decides memory and the need for splitting."""
    d = edges.groupBy("src").agg(F.count("*").alias("d"))
    return d.agg(F.sum("d").alias("edges"), F.count("*").alias("sources"), F.max("d").alias("max_degree"), F.sum(F.col("d") * F.col("d")).alias("wedges"))
