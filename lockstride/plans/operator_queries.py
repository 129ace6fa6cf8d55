"""One query for each relational, streaming and format operator that the methods build on."""

from __future__ import annotations

import uuid

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from lockstride.functions.hashing import portable_bucket, portable_bucket_sql, quantise, quantise_sql
from lockstride.functions.scratch import shared_dir
from lockstride.operators import kmeans, layout
from lockstride.sources import named as N
from lockstride.sources.named import table
from lockstride.streaming import actions

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[f"op_{name}"] = f
        if sql:
            ORACLES[f"op_{name}"] = sql
        return f

    return keep


def _tables(s, d, *names):
    return [table(s, d, n) for n in names]


@query("scan_project_filter", f"SELECT l_orderkey, l_partkey, {quantise_sql('l_extendedprice * (1 - l_discount)', '1e4')} AS revenue FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def _(s, d):
    li = table(s, d, "lineitem").where("l_quantity > 45 and l_returnflag = 'R'")
    return li.select("l_orderkey", "l_partkey", quantise(F.col("l_extendedprice") * (1 - F.col("l_discount")), 1e4).alias("revenue"))


@query("join_inner", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def _(s, d):
    o, c = _tables(s, d, "orders", "customer")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("join_left", "SELECT n_name, count(s_suppkey) AS suppliers FROM nation LEFT JOIN supplier ON n_nationkey = s_nationkey GROUP BY n_name")
def _(s, d):
    n, u = _tables(s, d, "nation", "supplier")
    return n.join(u, F.col("n_nationkey") == F.col("s_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("suppliers"))


@query("join_full", "SELECT coalesce(c_custkey, -1) AS c_custkey, coalesce(user_id, -1) AS user_id FROM customer FULL JOIN (SELECT DISTINCT user_id FROM events) ON c_custkey = user_id")
def _(s, d):
    c, e = _tables(s, d, "customer", "events")
    return c.select("c_custkey").join(e.select("user_id").distinct(), F.col("c_custkey") == F.col("user_id"), "full").fillna(-1)


_SOLD = "SELECT p_partkey FROM part WHERE p_partkey {} (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 45)"


def _sold(s, d, how):
    p, li = _tables(s, d, "part", "lineitem")
    return p.join(li.where("l_returnflag = 'R' and l_quantity > 45"), F.col("p_partkey") == F.col("l_partkey"), how).select("p_partkey")


query("join_semi", _SOLD.format("IN"))(lambda s, d: _sold(s, d, "left_semi"))
query("join_anti", _SOLD.format("NOT IN"))(lambda s, d: _sold(s, d, "left_anti"))


def theta_range(part):
    """(a, b) of parts of one brand whose sizes differ by 1 at most: the size is part of the key, a row meets its own size and the one above.

    Two sizes meet once and give their pairs in order of the keys. The keys are many, the
    rows few and the pairs more than both: the partitions are not to be merged by their bytes.
    """
    n = int(part.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    p = part.select(F.col("p_partkey").alias("y"), "p_brand", F.col("p_size").cast("bigint").alias("k"))
    low = p.select(F.col("y").alias("x"), "p_brand", F.explode(F.array(F.struct(F.lit(0).alias("up"), "k"), F.struct(F.lit(1).alias("up"), (F.col("k") + 1).alias("k")))).alias("m"))
    low = low.select("x", "p_brand", "m.up", "m.k")
    pairs = low.repartition(n, "p_brand", "k").join(p.repartition(n, "p_brand", "k"), ["p_brand", "k"]).where("x < y or (up = 1 and x > y)")
    return pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))


@query("join_theta_range", "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_brand = b.p_brand AND abs(a.p_size - b.p_size) <= 1 AND a.p_partkey < b.p_partkey")
def _(s, d):
    return theta_range(table(s, d, "part"))


@query("join_asof", """SELECT event_id, (SELECT max(b.ts) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'signup' AND b.ts < a.ts) AS signup FROM events a""")
def _(s, d):
    # one sort per user instead of a join: the latest earlier value, ignoring nulls; equal times don't count
    w = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(W.unboundedPreceding, -1)
    e = table(s, d, "events").select("event_id", "user_id", "event_type", "ts")
    return e.select("event_id", F.max(F.when(F.col("event_type") == "signup", F.col("ts"))).over(w).alias("signup"))


@query("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch(b.ts) - epoch(a.ts)) <= 600")
def _(s, d):
    # equal buckets of ten minutes or neighbouring ones hold all pairs
    e = table(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").cast("double").alias("t")).withColumn("k", F.floor(F.col("t") / 600))
    b = e.select("event_id", "user_id", "t", F.explode(F.array(F.col("k") - 1, F.col("k"), F.col("k") + 1)).alias("k"))
    on = (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.k") == F.col("b.k")) & (F.col("a.event_id") < F.col("b.event_id")) & (F.abs(F.col("a.t") - F.col("b.t")) <= 600)
    return e.alias("a").join(b.alias("b"), on).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b"))


@query("join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(s, d):
    u, n, r = _tables(s, d, "supplier", "nation", "region")
    places = n.join(r, F.col("n_regionkey") == F.col("r_regionkey"))  # 25 rows, whatever the scale
    return u.join(F.broadcast(places), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name", "r_name")


@query("join_cross_blocked", f"""WITH x AS (SELECT vec_id AS id, list_transform(embedding, lambda y: CAST(y AS DOUBLE)) AS v FROM embeddings), c AS (SELECT id AS k, v AS c FROM x ORDER BY id LIMIT 8)
SELECT id, k, {quantise_sql('list_sum(list_transform(range(1, 65), lambda i: pow(v[i] - c[i], 2)))', '1e6')} AS sq FROM x CROSS JOIN c""")
def _(s, d):
    v = kmeans.vectors_from(table(s, d, "embeddings"), "vec_id", "embedding")
    c = v.orderBy("id").limit(8).select(F.col("id").alias("k"), F.col("v").alias("c"))
    return v.crossJoin(F.broadcast(c)).select("id", "k", quantise(kmeans.sq_distance(F.col("v"), F.col("c")), 1e6).alias("sq"))


@query("agg_partial_final", f"SELECT l_partkey, count(*) AS n, {quantise_sql('sum(l_quantity)', '1e4')} AS s, min(l_quantity) AS lo, max(l_quantity) AS hi, {quantise_sql('avg(l_quantity)', '1e6')} AS mean FROM lineitem GROUP BY l_partkey")
def _(s, d):
    q = "l_quantity"
    return table(s, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"), quantise(F.sum(q), 1e4).alias("s"), F.min(q).alias("lo"), F.max(q).alias("hi"), quantise(F.avg(q), 1e6).alias("mean"))


@query("agg_distinct", "SELECT l_orderkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_orderkey")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_orderkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


def _event_days(s, d):
    return table(s, d, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))


_DAYS = "(SELECT event_type, strftime(ts, '%Y-%m-%d') AS day FROM events)"
query("agg_rollup", f"SELECT event_type, day, count(*) AS n, CAST(grouping(event_type) * 2 + grouping(day) AS BIGINT) AS gid FROM {_DAYS} GROUP BY ROLLUP (event_type, day)")(
    lambda s, d: _event_days(s, d).rollup("event_type", "day").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("gid")))
query("agg_cube", f"SELECT event_type, day, count(*) AS n, CAST(grouping(event_type) * 2 + grouping(day) AS BIGINT) AS gid FROM {_DAYS} GROUP BY CUBE (event_type, day)")(
    lambda s, d: _event_days(s, d).cube("event_type", "day").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("gid")))


@query("agg_grouping_sets", f"SELECT event_type, day, count(*) AS n FROM {_DAYS} GROUP BY GROUPING SETS ((event_type), (day))")
def _(s, d):
    e = _event_days(s, d)
    return e.groupingSets([["event_type"], ["day"]], "event_type", "day").agg(F.count("*").alias("n"))


@query("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 15")
def _(s, d):
    return table(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 15")


@query("agg_collect_sorted", "SELECT l_suppkey, string_agg(CAST(p AS VARCHAR), ',' ORDER BY p) AS parts FROM (SELECT DISTINCT l_suppkey, l_partkey AS p FROM lineitem) GROUP BY l_suppkey")
def _(s, d):
    li = table(s, d, "lineitem").groupBy("l_suppkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("p"))
    return li.select("l_suppkey", F.array_join(F.col("p").cast("array<string>"), ",").alias("parts"))


@query("agg_filter_clause", "SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, count(*) FILTER (WHERE value <= 50) AS low FROM events GROUP BY event_type")
def _(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.count_if(F.col("value") <= 50).alias("low"))


@query("agg_percentile", f"SELECT event_type, {quantise_sql('quantile_cont(value, 0.5)', '1e6')} AS median FROM events GROUP BY event_type")
def _(s, d):
    return table(s, d, "events").groupBy("event_type").agg(quantise(F.percentile("value", 0.5), 1e6).alias("median"))


_OW = "OVER (PARTITION BY o_custkey ORDER BY {} o_orderdate, o_orderkey)"
def _win():
    return W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


query("window_rank", f"SELECT o_orderkey, CAST(rank() {_OW.format('')} AS INTEGER) AS r FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.rank().over(_win()).alias("r")))
query("window_lag", f"SELECT o_orderkey, lag(o_totalprice) {_OW.format('')} AS before FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.lag("o_totalprice").over(_win()).alias("before")))
query("window_ntile", f"SELECT o_orderkey, CAST(ntile(4) {_OW.format('')} AS INTEGER) AS q FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.ntile(4).over(_win()).alias("q")))
query("window_frame_sum", f"SELECT o_orderkey, {quantise_sql('sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)', '1e2')} AS s FROM orders")(
    lambda s, d: table(s, d, "orders").select("o_orderkey", quantise(F.sum("o_totalprice").over(_win().rowsBetween(-2, 0)), 1e2).alias("s")))


@query("window_topk", "SELECT o_custkey, o_orderkey, rn FROM (SELECT o_custkey, o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS rn FROM orders) WHERE rn <= 3")
def _(s, d):
    r = F.row_number().over(W.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))
    return table(s, d, "orders").select("o_custkey", "o_orderkey", r.alias("rn")).where("rn <= 3")


@query("topk_global", f"WITH {N.COPURCHASE} SELECT src AS id, count(*) AS degree FROM e GROUP BY src ORDER BY degree DESC, id LIMIT 20")
def _(s, d):
    return N.copurchase(s, d).edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree")).orderBy(F.col("degree").desc(), "id").limit(20)


def _flag(s, d, f):
    return table(s, d, "lineitem").where((F.col("l_returnflag") == f) & (F.col("l_quantity") > 40)).select("l_partkey")


_SET = "SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 40 {} SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A' AND l_quantity > 40"
query("set_union", _SET.format("UNION"))(lambda s, d: _flag(s, d, "R").union(_flag(s, d, "A")).distinct())
query("set_intersect", _SET.format("INTERSECT"))(lambda s, d: _flag(s, d, "R").intersect(_flag(s, d, "A")))
query("set_except", _SET.format("EXCEPT"))(lambda s, d: _flag(s, d, "R").subtract(_flag(s, d, "A")))


@query("scalar_string", "SELECT page_id, regexp_extract(url, '//([^/]+)', 1) AS host, regexp_extract(url, '//[^/]+/([a-z]+)/', 1) AS lang, CAST(len(string_split(regexp_replace(url, '[?#].*$', ''), '/')) - 3 AS INTEGER) AS depth FROM pages")
def _(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("url", "//([^/]+)", 1).alias("host"), F.regexp_extract("url", "//[^/]+/([a-z]+)/", 1).alias("lang"),
                                       (F.size(F.split(F.regexp_replace("url", "[?#].*$", ""), "/")) - 3).alias("depth"))


@query("scalar_date", "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, CAST(min(date_diff('day', f, CAST(o_orderdate AS DATE))) AS INTEGER) AS days FROM orders, (SELECT CAST(min(o_orderdate) AS DATE) AS f FROM orders) GROUP BY ALL")
def _(s, d):
    o = table(s, d, "orders")
    first = o.agg(F.to_date(F.min("o_orderdate")).alias("f"))
    return o.crossJoin(F.broadcast(first)).groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.min(F.datediff(F.to_date("o_orderdate"), "f")).alias("days"))


@query("scalar_math", f"SELECT vec_id, {quantise_sql('sqrt(pow(CAST(embedding[1] AS DOUBLE), 2) + pow(CAST(embedding[2] AS DOUBLE), 2) + pow(CAST(embedding[3] AS DOUBLE), 2))', '1e6')} AS norm, {quantise_sql('ln(1 + abs(CAST(embedding[1] AS DOUBLE)))', '1e6')} AS lg FROM embeddings")
def _(s, d):
    x = [F.element_at("embedding", i).cast("double") for i in (1, 2, 3)]
    return table(s, d, "embeddings").select("vec_id", quantise(F.sqrt(F.pow(x[0], 2) + F.pow(x[1], 2) + F.pow(x[2], 2)), 1e6).alias("norm"), quantise(F.log1p(F.abs(x[0])), 1e6).alias("lg"))


@query("scalar_array", f"WITH x AS (SELECT vec_id, list_transform(embedding, lambda y: CAST(y AS DOUBLE)) AS v FROM embeddings) SELECT a.vec_id, {quantise_sql('list_dot_product(a.v, a.v)', '1e6')} AS sq, {quantise_sql('list_dot_product(a.v, b.v)', '1e6')} AS next_dot FROM x a LEFT JOIN x b ON b.vec_id = a.vec_id + 1")
def _(s, d):
    x = kmeans.vectors_from(table(s, d, "embeddings"), "vec_id", "embedding")
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s_, t: s_ + t)
    j = x.alias("a").join(x.alias("b"), F.col("b.id") == F.col("a.id") + 1, "left")
    return j.select(F.col("a.id").alias("vec_id"), quantise(dot("a.v", "a.v"), 1e6).alias("sq"), quantise(F.when(F.col("b.id").isNotNull(), dot("a.v", "b.v")), 1e6).alias("next_dot"))


@query("scalar_map", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def _(s, d):
    e = table(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size("m").cast("bigint").alias("kinds"))


@query("scalar_json", "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS INTEGER)) AS BIGINT) AS k FROM events GROUP BY event_type")
def _(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k int")["k"]).alias("k"))


@query("pivot", "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS \"{t}\"" for t in ("click", "purchase", "signup", "view")) + " FROM events WHERE event_type IN ('click', 'purchase', 'signup', 'view') GROUP BY user_id")
def _(s, d):
    kinds = ["click", "purchase", "signup", "view"]
    return table(s, d, "events").where(F.col("event_type").isin(kinds)).groupBy("user_id").pivot("event_type", kinds).agg(F.count(F.lit(1))).fillna(0)


@query("sample_portable", f"SELECT c_custkey FROM customer WHERE {portable_bucket_sql('c_custkey', 10, 3)} = 0")
def _(s, d):
    return table(s, d, "customer").where(portable_bucket("c_custkey", 10, 3) == 0).select("c_custkey")


@query("udf_pandas", f"SELECT item_id, {quantise_sql("length(text) / (1e0 + length(text) - length(replace(text, ' ', '')))", '1e6')} AS score FROM benchmark")
def _(s, d):
    @F.pandas_udf("double")
    def mean_word(t: pd.Series) -> pd.Series:
        return t.str.len() / (1.0 + t.str.count(" "))

    return table(s, d, "benchmark").select("item_id", quantise(mean_word("text"), 1e6).alias("score"))


@query("udaf_pandas", f"SELECT event_type, {quantise_sql('count(*) / sum(1 / (value + 1))', '1e6')} AS harmonic FROM events WHERE value >= 0 GROUP BY event_type")
def _(s, d):
    @F.pandas_udf("double")
    def harmonic(v: pd.Series) -> float:
        return len(v) / (1 / (v + 1)).sum()

    return table(s, d, "events").where("value >= 0").groupBy("event_type").agg(harmonic("value").alias("h")).select("event_type", quantise("h", 1e6).alias("harmonic"))


@query("udtf_neighbours", f"WITH {N.COPURCHASE} SELECT src, dst FROM e")
def _(s, d):
    @F.udtf(returnType="dst bigint")
    class Neighbours:
        def eval(self, neighbours):
            for n in neighbours or []:
                yield (n["dst"],)

    s.udtf.register("lockstride_neighbours", Neighbours)
    name = f"packed_{uuid.uuid4().hex}"
    layout.pack(N.copurchase(s, d).edges).createOrReplaceTempView(name)
    return s.sql(f"SELECT p.src, t.dst FROM {name} p, LATERAL lockstride_neighbours(p.neighbours) t")


@query("map_in_arrow", f"WITH {N.COPURCHASE} SELECT src, dst, {quantise_sql('weight * 2.5e0')} AS weight FROM e")
def _(s, d):
    def scale(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pc.multiply(b.column(2), 2.5)], names=["src", "dst", "weight"])

    return N.copurchase(s, d).edges.select("src", "dst", "weight").mapInArrow(scale, "src bigint, dst bigint, weight double").select("src", "dst", quantise("weight").alias("weight"))


def _stream(s, d):
    return actions.read_actions(s, f"{d}/event[s].parquet")  # a pattern, since the table may be one file


def _text(df, *cols):
    return df.select(*[F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) if c == "start" else c for c in cols])


_FMT = "'%Y-%m-%d %H:%M:%S'"
query("stream_tumbling", f"SELECT strftime(date_trunc('day', ts), {_FMT}) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")(
    lambda s, d: _text(actions.replay(actions.windowed(_stream(s, d))), "start", "event_type", "n"))
query("stream_sliding", f"SELECT strftime(date_trunc('day', ts) - to_days(k), {_FMT}) AS start, event_type, count(*) AS n FROM events, (SELECT CAST(unnest([0, 1]) AS INTEGER) AS k) GROUP BY ALL")(
    lambda s, d: _text(actions.replay(actions.windowed(_stream(s, d), "2 days", "1 day")), "start", "event_type", "n"))
query("stream_session", f"""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
c AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), {_FMT}) AS start, count(*) AS n FROM c GROUP BY user_id, k""")(
    lambda s, d: _text(actions.replay(actions.sessions(_stream(s, d))), "user_id", "start", "n"))
query("stream_dedup", "SELECT DISTINCT event_id, user_id FROM events")(lambda s, d: actions.drained(actions.deduplicated(_stream(s, d))).select("event_id", "user_id"))
query("stream_static_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")(
    lambda s, d: actions.drained(actions.enriched(_stream(s, d), table(s, d, "customer").select("c_custkey", "c_mktsegment"))).select("event_id", "c_mktsegment"))
query("stream_distinct_actors", f"SELECT strftime(date_trunc('day', ts), {_FMT}) AS start, event_type, count(DISTINCT user_id) AS actors FROM events GROUP BY ALL")(
    lambda s, d: _text(_last(actions.replay(actions.distinct_actors_stream(_stream(s, d)), "update")), "start", "event_type", "actors"))
query("stream_stateful", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")(
    lambda s, d: actions.replay(actions.running_counts(_stream(s, d)), "update").groupBy("user_id").agg(F.max("n").alias("n")))


def _last(df):
    return df.groupBy("start", "event_type").agg(F.max("actors").alias("actors"))


@query("formats_roundtrip", "SELECT c_custkey, c_name, c_nationkey, fmt FROM customer, (SELECT unnest(['csv', 'json', 'orc']) AS fmt)")
def _(s, d):
    c = table(s, d, "customer").select("c_custkey", "c_name", "c_nationkey")
    root, out = f"{shared_dir(s).rstrip('/')}/formats-{uuid.uuid4().hex}", None
    for fmt in ("csv", "json", "orc"):
        c.write.format(fmt).save(f"{root}/{fmt}")
        r = s.read.format(fmt).schema(c.schema).load(f"{root}/{fmt}").withColumn("fmt", F.lit(fmt))
        out = r if out is None else out.unionByName(r)
    return out
