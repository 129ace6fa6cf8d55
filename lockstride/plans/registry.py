"""Every query of the graph engine, and its SQL where there is one."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import method_queries, operator_queries

QUERIES = method_queries.QUERIES | operator_queries.QUERIES
ORACLES = method_queries.ORACLES | operator_queries.ORACLES


def entry(spark: SparkSession, sf_dir: str = "/root/testdata/sf0.001") -> DataFrame:
    return QUERIES["pagerank_weighted"](spark, sf_dir)
