"""Cutting lineage with tables in the cluster's shared folder."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; where none is named, a folder of our own, in local mode only."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    own = sc._jsc.sc().getCheckpointDir()
    if own.isDefined():
        return own.get()
    if sc.master.split("[")[0] != "local":
        raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
    sc.setCheckpointDir(tempfile.mkdtemp(prefix="lockstride-"))
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame, name: str = "step") -> DataFrame:
    """df written once and read back; survives lost executors, keeps plans short."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*dfs: DataFrame) -> None:
    """Deletes the files behind tables that cut() made, once nothing reads them any more; other frames are left alone."""
    for df in dfs:
        path = getattr(df, "_scratch", None) if df is not None else None
        if path:
            remove(df.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
