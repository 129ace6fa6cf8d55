"""The named graphs over the given tables, and the SQL that defines the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import PropertyGraph, symmetric


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def copurchase(spark, sf_dir) -> PropertyGraph:
    """Parts bought in one order; weight = orders that hold both."""
    # moved once, by order; a pair is counted in one direction and then given in both
    pl = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p")).repartition("o").distinct()
    half = (pl.alias("a").join(pl.alias("b"), (F.col("a.o") == F.col("b.o")) & (F.col("a.p") < F.col("b.p")))
            .groupBy(F.col("a.p").alias("x"), F.col("b.p").alias("y")).agg(F.count("*").cast("double").alias("weight")))
    both = F.array(F.struct(F.col("x").alias("src"), F.col("y").alias("dst"), "weight"), F.struct(F.col("y").alias("src"), F.col("x").alias("dst"), "weight"))
    e = half.select(F.inline(both))
    v = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), "p_brand", "p_type")
    return PropertyGraph(v, e)


COPURCHASE = """pl AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem),
e AS (SELECT a.p AS src, b.p AS dst, CAST(count(*) AS DOUBLE) AS weight FROM pl a JOIN pl b ON a.o = b.o AND a.p <> b.p GROUP BY a.p, b.p),
v AS (SELECT p_partkey AS id FROM part)"""


def purchase_pairs(spark, sf_dir) -> DataFrame:
    li, od = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    return (li.select("l_orderkey", "l_partkey", "l_quantity").join(od.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
            .groupBy("o_custkey", "l_partkey").agg(F.sum("l_quantity").alias("weight")))


def purchase(spark, sf_dir) -> PropertyGraph:
    """Customers (even ids) and parts (odd ids), both directions; weight = quantity bought."""
    e = symmetric(purchase_pairs(spark, sf_dir).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst"), "weight"))
    v = (table(spark, sf_dir, "customer").select((F.col("c_custkey") * 2).alias("id"), F.col("c_nationkey").alias("nation"))
         .unionAll(table(spark, sf_dir, "part").select((F.col("p_partkey") * 2 + 1).alias("id"), F.lit(None).cast("int").alias("nation"))))
    return PropertyGraph(v, e)


PURCHASE = """cp AS (SELECT o_custkey AS c, l_partkey AS p, sum(l_quantity) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey, l_partkey),
e AS (SELECT c * 2 AS src, p * 2 + 1 AS dst, w AS weight FROM cp UNION ALL SELECT p * 2 + 1, c * 2, w FROM cp),
v AS (SELECT c_custkey * 2 AS id FROM customer UNION ALL SELECT p_partkey * 2 + 1 FROM part)"""


def supply(spark, sf_dir) -> PropertyGraph:
    """Parts (odd) and suppliers (even), one direction; weight = revenue."""
    e = (table(spark, sf_dir, "lineitem").groupBy((F.col("l_partkey") * 2 + 1).alias("src"), (F.col("l_suppkey") * 2).alias("dst"))
         .agg(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("weight")))
    v = (table(spark, sf_dir, "part").select((F.col("p_partkey") * 2 + 1).alias("id"))
         .unionAll(table(spark, sf_dir, "supplier").select((F.col("s_suppkey") * 2).alias("id"))))
    return PropertyGraph(v, e)


def geo(spark, sf_dir) -> PropertyGraph:
    """Customer -> nation -> region, ids 3k, 3k+1, 3k+2: regions have no out-edge."""
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    one = F.lit(1.0).alias("weight")
    big = lambda c: F.col(c).cast("bigint")
    e = (c.select((big("c_custkey") * 3).alias("src"), (big("c_nationkey") * 3 + 1).alias("dst"), one)
         .unionAll(n.select((big("n_nationkey") * 3 + 1).alias("src"), (big("n_regionkey") * 3 + 2).alias("dst"), one)))
    v = (c.select((big("c_custkey") * 3).alias("id")).unionAll(n.select((big("n_nationkey") * 3 + 1).alias("id"))).unionAll(r.select((big("r_regionkey") * 3 + 2).alias("id"))))
    return PropertyGraph(v, e)


GEO = """e AS (SELECT CAST(c_custkey AS BIGINT) * 3 AS src, CAST(c_nationkey AS BIGINT) * 3 + 1 AS dst, 1e0 AS weight FROM customer
  UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 3 + 1, CAST(n_regionkey AS BIGINT) * 3 + 2, 1e0 FROM nation),
v AS (SELECT CAST(c_custkey AS BIGINT) * 3 AS id FROM customer UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 3 + 1 FROM nation UNION ALL SELECT CAST(r_regionkey AS BIGINT) * 3 + 2 FROM region)"""


def overlap_graph(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", df_min: int = 2, df_max: int = 20) -> PropertyGraph:
    """Documents that share words held by df_min..df_max documents; weight = such words. No pair of a common word is ever built."""
    w = docs.select(F.col(id_col).alias("id"), F.explode(F.array_distinct(F.expr(f"regexp_extract_all(lower({text_col}), '[a-zà-ÿ]{{4,}}', 0)"))).alias("w"))
    df = w.groupBy("w").agg(F.count("*").alias("n")).where(F.col("n").between(df_min, df_max)).select("w")
    k = w.join(df, "w")
    e = (k.alias("a").join(k.alias("b"), (F.col("a.w") == F.col("b.w")) & (F.col("a.id") != F.col("b.id")))
         .groupBy(F.col("a.id").alias("src"), F.col("b.id").alias("dst")).agg(F.count("*").cast("double").alias("weight")))
    return PropertyGraph(docs.select(F.col(id_col).alias("id"), "lang"), e)


DOC_OVERLAP = """tok AS (SELECT DISTINCT doc_id AS id, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]{4,}')) AS w FROM documents),
dfr AS (SELECT w FROM tok GROUP BY w HAVING count(*) BETWEEN 2 AND 20),
kt AS (SELECT tok.* FROM tok JOIN dfr USING (w)),
e AS (SELECT a.id AS src, b.id AS dst, CAST(count(*) AS DOUBLE) AS weight FROM kt a JOIN kt b ON a.w = b.w AND a.id <> b.id GROUP BY a.id, b.id),
v AS (SELECT doc_id AS id, lang FROM documents)"""


def doc_overlap(spark, sf_dir) -> PropertyGraph:
    return overlap_graph(table(spark, sf_dir, "documents"))


def dialogue(spark, sf_dir) -> PropertyGraph:
    """Turns of conversations with composite ids, each to the next."""
    c = table(spark, sf_dir, "conversations").select(F.struct(F.col("conv_id").alias("conv"), "turn").alias("id"), "conv_id", "turn")
    e = c.alias("a").join(c.alias("b"), (F.col("a.conv_id") == F.col("b.conv_id")) & (F.col("b.turn") == F.col("a.turn") + 1))
    return PropertyGraph(c.select("id"), e.select(F.col("a.id").alias("src"), F.col("b.id").alias("dst"), F.lit(1.0).alias("weight")))
