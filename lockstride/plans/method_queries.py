"""The paper's methods, baselines and measures as queries over the given tables, with SQL that gives the same rows."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from lockstride.baselines import alternatives, staged_sql
from lockstride.functions import ranking
from lockstride.functions.hashing import portable_bucket, portable_bucket_sql, quantise, quantise_sql
from lockstride.operators import friends, kmeans, label_propagation, layout, learning, pagerank, partitioning, relational
from lockstride.sources import graph as G
from lockstride.sources import named as N
from lockstride.sources.inputs import AdjacencySource, EdgeSource, VertexSource, load_graph
from lockstride.sources.named import table

from . import aggregators, metrics, splitting
from .engine import Every

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def _rank(df):
    return df.select("id", quantise("rank").alias("rank"))


# PageRank -----------------------------------------------------------------------------

@query("pagerank_unweighted", pagerank.oracle(N.COPURCHASE, 3))
def pagerank_unweighted(s, d):
    return _rank(pagerank.pagerank(N.copurchase(s, d), 3))


@query("pagerank_weighted", pagerank.oracle(N.PURCHASE, 3, weighted=True))
def pagerank_weighted(s, d):
    return _rank(pagerank.pagerank(N.purchase(s, d), 3, weighted=True))


@query("pagerank_dangling", pagerank.oracle(N.GEO, 3, dangling="redistribute"))
def pagerank_dangling(s, d):
    return _rank(pagerank.pagerank(N.geo(s, d), 3, dangling="redistribute"))


_RESET = "SELECT p_partkey AS id, 1e0 / count(*) OVER () AS mass FROM part WHERE p_brand = (SELECT min(p_brand) FROM part)"


@query("pagerank_personalised", pagerank.oracle(N.COPURCHASE, 2, reset_sql=_RESET))
def pagerank_personalised(s, d):
    p = table(s, d, "part")
    brand = p.agg(F.min("p_brand").alias("b"))
    mine = p.join(F.broadcast(brand), F.col("p_brand") == F.col("b")).select(F.col("p_partkey").alias("id"))
    n = mine.count()
    return _rank(pagerank.pagerank(N.copurchase(s, d), 2, reset=mine.withColumn("mass", F.lit(1.0 / n))))


@query("pagerank_no_combiner", pagerank.oracle(N.COPURCHASE, 3))
def pagerank_no_combiner(s, d):
    return _rank(pagerank.pagerank(N.copurchase(s, d), 3, combiner=None))


@query("pagerank_vote", pagerank.oracle(N.COPURCHASE, 3))
def pagerank_vote(s, d):
    return _rank(pagerank.pagerank(N.copurchase(s, d), 3, halting="vote"))


@query("pagerank_async", pagerank.oracle(N.COPURCHASE, 2, blocks=4))
def pagerank_async(s, d):
    return _rank(pagerank.pagerank(N.copurchase(s, d), 2, schedule="blocked_async", blocks=4))


@query("pagerank_tolerance", pagerank.oracle(N.COPURCHASE, 20, tol="1e-3"))
def pagerank_tolerance(s, d):
    return _rank(pagerank.pagerank(N.copurchase(s, d), 20, tol=1e-3))


@query("pagerank_staged_sql", pagerank.oracle(N.PURCHASE, 3, weighted=True))
def pagerank_staged_sql(s, d):
    g = N.purchase(s, d)
    return _rank(staged_sql.run_staged(s, {"bl_v": g.vertices.select("id"), "bl_e": g.edges}, staged_sql.pagerank_stages(3, True)))


_TOP10 = f"""fof AS (SELECT x.dst AS a, y.dst AS b, sum(x.weight * y.weight) AS score FROM e0 x JOIN e0 y ON x.src = y.src AND x.dst <> y.dst WHERE x.dst % 2 = 0 GROUP BY x.dst, y.dst),
e AS (SELECT a AS src, b AS dst, score AS weight FROM (SELECT a, b, score, row_number() OVER (PARTITION BY a ORDER BY {quantise_sql('score')} DESC, b) AS rn FROM fof) WHERE rn <= 10)"""
_CUSTOMERS = "v AS (SELECT c_custkey * 2 AS id FROM customer)"


def _customer_fof(s, d, **kw):
    e = N.purchase(s, d).edges
    # only customers are targets: their lists come from parts
    return friends.fof_score(G.PropertyGraph(None, e.where("dst % 2 = 0")), "two_hop", **kw)


@query("pagerank_scored_weights", pagerank.oracle(N.PURCHASE.rsplit(",\nv AS", 1)[0].replace("\ne AS", "\ne0 AS") + ",\n" + _TOP10 + ",\n" + _CUSTOMERS, 2, weighted=True))
def pagerank_scored_weights(s, d):
    e = _customer_fof(s, d, top_k=10).select(F.col("a").alias("src"), F.col("b").alias("dst"), F.col("score").alias("weight"))
    v = table(s, d, "customer").select((F.col("c_custkey") * 2).alias("id"))
    return _rank(pagerank.pagerank(G.PropertyGraph(v, e), 2, weighted=True))


# Label propagation ----------------------------------------------------------------------

_BRAND = f"SELECT p_partkey AS id, p_brand AS label, 1e0 AS score FROM part WHERE {portable_bucket_sql('p_partkey', 5)} = 0"
_LANG = f"SELECT doc_id AS id, lang AS label, 1e0 AS score FROM documents WHERE {portable_bucket_sql('doc_id', 5)} = 0"


def _brand(s, d, **kw):
    seeds = table(s, d, "part").where(portable_bucket("p_partkey", 5) == 0).select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("label"), F.lit(1.0).alias("score"))
    out = label_propagation.label_propagation(N.copurchase(s, d), seeds, 2, **kw)
    return out.select("id", "label", quantise("score").alias("score"), F.col("rank").cast("int").alias("rank"))


def _lang(s, d, **kw):
    g = N.doc_overlap(s, d)
    seeds = g.vertices.where(portable_bucket("id", 5) == 0).select("id", F.col("lang").alias("label"), F.lit(1.0).alias("score"))
    return g, label_propagation.label_propagation(g, seeds, 2, top_n=2, **kw)


for _name, _kw, _o in (("labelprop_brand", {"top_n": 3}, {"top_n": 3}), ("labelprop_untrimmed", {"top_n": None}, {"top_n": None}),
                       ("labelprop_clamped", {"top_n": 3, "clamp_seeds": True}, {"top_n": 3, "clamp": True}),
                       ("labelprop_by_target", {"top_n": 3, "exchange": "by_target"}, {"top_n": 3}),
                       ("labelprop_async", {"top_n": 3, "schedule": "blocked_async", "blocks": 3}, {"top_n": 3, "blocks": 3})):
    query(_name, label_propagation.oracle(N.COPURCHASE, _BRAND, 2, **_o))(lambda s, d, kw=_kw: _brand(s, d, **kw))


@query("labelprop_staged_sql", label_propagation.oracle(N.COPURCHASE, _BRAND, 2, 3, final=f"SELECT id, label, {quantise_sql('score')} AS score FROM s2"))
def labelprop_staged_sql(s, d):
    seeds = table(s, d, "part").where(portable_bucket("p_partkey", 5) == 0).select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("label"), F.lit(1.0).alias("score"))
    out = staged_sql.run_staged(s, {"bl_e": N.copurchase(s, d).edges, "bl_seed": seeds}, staged_sql.label_stages(2, 3))
    return out.select("id", "label", quantise("score").alias("score"))


@query("labelprop_lang", label_propagation.oracle(N.DOC_OVERLAP, _LANG, 2, 2))
def labelprop_lang(s, d):
    return _lang(s, d)[1].select("id", "label", quantise("score").alias("score"), F.col("rank").cast("int").alias("rank"))


@query("labelprop_lang_accuracy", label_propagation.oracle(N.DOC_OVERLAP, _LANG, 2, 2, final=f"""SELECT count(*) AS held_out, count(p.label) AS reached, count(*) FILTER (WHERE p.label = v.lang) AS correct,
  {quantise_sql('count(*) FILTER (WHERE p.label = v.lang) * 1e0 / nullif(count(p.label), 0)')} AS accuracy
FROM v LEFT JOIN (SELECT id, label FROM (SELECT id, label, row_number() OVER (PARTITION BY id {{order}}) AS rn FROM {{last}}) WHERE rn = 1) p ON v.id = p.id WHERE {portable_bucket_sql('v.id', 5)} <> 0"""))
def labelprop_lang_accuracy(s, d):
    g, out = _lang(s, d)
    truth = g.vertices.where(portable_bucket("id", 5) != 0).select("id", F.col("lang").alias("label"))
    return metrics.accuracy(label_propagation.classify(out), truth).select("held_out", "reached", "correct", quantise("accuracy").alias("accuracy"))


# Friends --------------------------------------------------------------------------------

@query("mutual_friends", f"""WITH {N.COPURCHASE}, w AS (SELECT x.src AS a, y.src AS b, count(*) AS n FROM e x JOIN e y ON x.dst = y.dst AND x.src <> y.src GROUP BY x.src, y.src)
SELECT e.src AS a, e.dst AS b, coalesce(w.n, 0) AS mutual FROM e LEFT JOIN w ON e.src = w.a AND e.dst = w.b""")
def mutual_friends(s, d):
    return friends.mutual_friends(N.copurchase(s, d))


_ADJ = f"""WITH {N.COPURCHASE}, w AS (SELECT x.src AS a, y.src AS b, sum(x.weight * y.weight) AS score, count(*) AS mutual FROM e x JOIN e y ON x.dst = y.dst AND x.src <> y.src GROUP BY x.src, y.src)
SELECT w.a, w.b, {quantise_sql('w.score')} AS score, w.mutual FROM w JOIN e ON e.src = w.b AND e.dst = w.a"""


def _scores(df):
    return df.select("a", "b", quantise("score").alias("score"), "mutual")


@query("fof_adjacent", _ADJ)
def fof_adjacent(s, d):
    return _scores(friends.fof_score(N.copurchase(s, d), "adjacent"))


@query("fof_adjacent_split", _ADJ)
def fof_adjacent_split(s, d):
    return _scores(friends.fof_score(N.copurchase(s, d), "adjacent", n_splits=4))


@query("fof_disk_messages", _ADJ)
def fof_disk_messages(s, d):
    return _scores(alternatives.disk_messages(N.copurchase(s, d)))


@query("fof_staged_sql", _ADJ)
def fof_staged_sql(s, d):
    return _scores(staged_sql.run_staged(s, {"bl_e": N.copurchase(s, d).edges}, staged_sql.fof_stages()))


@query("fof_two_hop", f"""WITH {N.PURCHASE} SELECT x.dst AS a, y.dst AS b, {quantise_sql('sum(x.weight * y.weight)')} AS score, count(*) AS mutual
FROM e x JOIN e y ON x.src = y.src AND x.dst <> y.dst WHERE x.dst % 2 = 0 GROUP BY x.dst, y.dst""")
def fof_two_hop(s, d):
    return _scores(_customer_fof(s, d))


@query("fof_split_profile", f"""WITH {N.PURCHASE}, dg AS (SELECT src, count(*) AS dg FROM e GROUP BY src)
SELECT {portable_bucket_sql('e.dst', 8)} AS split, CAST(sum(dg) AS BIGINT) AS messages FROM e JOIN dg ON e.src = dg.src GROUP BY 1""")
def fof_split_profile(s, d):
    return splitting.split_profile(N.purchase(s, d).edges, 8)


_PEAK = " UNION ALL ".join(f"SELECT {n} AS splits, CAST(max(m) AS BIGINT) AS peak FROM (SELECT sum(dg) AS m FROM e JOIN dg ON e.src = dg.src GROUP BY {portable_bucket_sql('e.dst', n)})" for n in (1, 2, 4, 8))


@query("fof_split_peak", f"WITH {N.PURCHASE}, dg AS (SELECT src, count(*) AS dg FROM e GROUP BY src) {_PEAK}")
def fof_split_peak(s, d):
    """List entries delivered at once, by number of splits; bench/scaling.py measures the bytes."""
    e = N.purchase(s, d).edges
    per = [splitting.split_profile(e, n).agg(F.lit(n).alias("splits"), F.max("messages").alias("peak")) for n in (1, 2, 4, 8)]
    return reduce(lambda a, b: a.unionByName(b), per)


# k-means and edge cut ---------------------------------------------------------------------

def _kmeans_sql(vectors: str, k: int, iters: int, dim: int, final: str, init: str = "SELECT CAST(row_number() OVER (ORDER BY id) - 1 AS INTEGER) AS k, v AS c FROM (SELECT * FROM x ORDER BY id LIMIT {k})", extra: str = "") -> str:
    sq = "list_sum(list_transform(range(1, {n}), lambda i: pow(x.v[i] - c.c[i], 2)))".replace("{n}", str(dim + 1))
    parts = [f"x AS ({vectors})"] + ([extra] if extra else []) + [f"c0 AS ({init.replace('{k}', str(k))})"]
    for t in range(iters):
        parts.append(f"a{t} AS (SELECT id, v, k AS cluster, sq FROM (SELECT x.id, x.v, c.k, {sq} AS sq, row_number() OVER (PARTITION BY x.id ORDER BY {quantise_sql(sq, '1e12')}, c.k) AS rn FROM x CROSS JOIN c{t} c) WHERE rn = 1)")
        means = ", ".join(f"avg(v[{i + 1}])" for i in range(dim))
        parts.append(f"c{t + 1} AS (SELECT c.k, coalesce(m.c, c.c) AS c FROM c{t} c LEFT JOIN (SELECT cluster, [{means}] AS c FROM a{t} GROUP BY cluster) m ON c.k = m.cluster)")
    return "WITH " + ",\n".join(parts) + "\n" + final


_EMB = "SELECT vec_id AS id, list_transform(embedding, lambda y: CAST(y AS DOUBLE)) AS v FROM embeddings"
_CENT = "SELECT k, CAST(i AS INTEGER) AS i, {q} AS x FROM (SELECT k, unnest(range(1, {n})) AS i, c FROM c{t})"


def _embeddings(s, d):
    return kmeans.vectors_from(table(s, d, "embeddings"), "vec_id", "embedding")


def _centroids(df, scale=1e6):
    return df.select(F.col("k").cast("int").alias("k"), F.posexplode("c").alias("i", "x")).select("k", (F.col("i") + 1).cast("int").alias("i"), quantise("x", scale).alias("x"))


@query("kmeans_centroids", _kmeans_sql(_EMB, 8, 3, 64, _CENT.format(q=quantise_sql("c[i]", "1e6"), n=65, t=3)))
def kmeans_centroids(s, d):
    return _centroids(kmeans.kmeans(_embeddings(s, d), 8, 3, "first").centroids)


@query("kmeans_sharded", _kmeans_sql(_EMB, 8, 3, 64, _CENT.format(q=quantise_sql("c[i]", "1e6"), n=65, t=3)))
def kmeans_sharded(s, d):
    return _centroids(kmeans.kmeans(_embeddings(s, d), 8, 3, "first", centroid_store="sharded").centroids)


@query("kmeans_per_distance", _kmeans_sql(_EMB, 8, 3, 64, _CENT.format(q=quantise_sql("c[i]", "1e6"), n=65, t=3)))
def kmeans_per_distance(s, d):
    return _centroids(kmeans.kmeans(_embeddings(s, d), 8, 3, "first", centroid_eval="per_distance").centroids)


_ERR = " UNION ALL ".join(f"SELECT {t} AS step, {quantise_sql('sum(sqrt(sq))', '1e6')} AS error, {quantise_sql('sum(sq)', '1e6')} AS sq_error FROM a{t}" for t in range(3))


def _trace(s, trace, cols):
    df = s.createDataFrame([tuple(r[c] for c in cols) for r in trace], ", ".join(f"{c} {'int' if c == 'step' else 'string' if c == 'kind' else 'double'}" for c in cols))
    return df.select(*[quantise(c, 1e6).alias(c) if c in ("error", "sq_error", "value") else c for c in cols])


@query("kmeans_error", _kmeans_sql(_EMB, 8, 3, 64, _ERR))
def kmeans_error(s, d):
    return _trace(s, kmeans.kmeans(_embeddings(s, d), 8, 3, "first").trace, ("step", "error", "sq_error"))


_CUST = "SELECT c_custkey AS id, [c_acctbal / 1e4, c_nationkey / 25e0] AS v FROM customer"


@query("kmeans_customer", _kmeans_sql(_CUST, 4, 3, 2, _CENT.format(q=quantise_sql("c[i]", "1e6"), n=3, t=3)))
def kmeans_customer(s, d):
    v = table(s, d, "customer").select(F.col("c_custkey").alias("id"), F.array(F.col("c_acctbal") / 1e4, F.col("c_nationkey") / 25.0).alias("v"))
    return _centroids(kmeans.kmeans(v, 4, 3, "first").centroids)


_KNN = f"knn AS (SELECT src, dst, sim FROM (SELECT p.id AS src, q.id AS dst, list_cosine_similarity(p.v, q.v) AS sim, row_number() OVER (PARTITION BY p.id ORDER BY {quantise_sql('list_cosine_similarity(p.v, q.v)')} DESC, q.id) AS rn FROM x p JOIN x q ON p.id <> q.id) WHERE rn <= 10)"
_H = portable_bucket_sql


def _knn(s, d):
    return kmeans.knn_graph(_embeddings(s, d), 10)


@query("knn_graph", f"WITH x AS ({_EMB}), {_KNN} SELECT src, dst, {quantise_sql('sim', '1e6')} AS sim FROM knn")
def knn_graph(s, d):
    return _knn(s, d).select("src", "dst", quantise("sim", 1e6).alias("sim"))


@query("kmeans_friends_init", f"""WITH x AS ({_EMB}), {_KNN},
sd AS (SELECT CAST(row_number() OVER (ORDER BY {_H('id', 1 << 30)}, id) - 1 AS INTEGER) AS k, id FROM x ORDER BY {_H('id', 1 << 30)}, id LIMIT 8),
told AS (SELECT dst AS id, min(k) AS k FROM (SELECT knn.dst, sd.k, row_number() OVER (PARTITION BY knn.src ORDER BY {_H('knn.dst', 1 << 30)}, knn.dst) AS rn FROM knn JOIN sd ON knn.src = sd.id) WHERE rn <= 5 GROUP BY dst),
mem AS (SELECT k, id FROM sd UNION ALL SELECT k, id FROM told WHERE id NOT IN (SELECT id FROM sd))
SELECT k, CAST(i AS INTEGER) AS i, {quantise_sql('avg(v[i])', '1e6')} AS x, count(*) AS size FROM (SELECT mem.k, x.v, unnest(range(1, 65)) AS i FROM mem JOIN x ON mem.id = x.id) GROUP BY k, i""")
def kmeans_friends_init(s, d):
    v = _embeddings(s, d)
    f = kmeans.friends_init(v, _knn(s, d).select("src", "dst"), 8, 5)
    return f.select(F.col("k").cast("int").alias("k"), F.posexplode("centroid").alias("i", "x"), "size").select("k", (F.col("i") + 1).cast("int").alias("i"), quantise("x", 1e6).alias("x"), "size")


for _name, _col in (("edge_cut_brand", "p_brand"), ("edge_cut_type", "p_type")):
    @query(_name, f"""WITH {N.COPURCHASE} SELECT {quantise_sql(f'coalesce(sum(weight) FILTER (WHERE s.{_col} <> t.{_col}), 0)')} AS cut_weight,
  count(*) FILTER (WHERE s.{_col} <> t.{_col}) AS cut_edges, {quantise_sql('sum(weight)')} AS total_weight,
  {quantise_sql(f'coalesce(sum(weight) FILTER (WHERE s.{_col} <> t.{_col}), 0) / sum(weight)')} AS fraction FROM e JOIN part s ON e.src = s.p_partkey JOIN part t ON e.dst = t.p_partkey""")
    def _edge_cut(s, d, col=_col):
        g = N.copurchase(s, d)
        c = kmeans.edge_cut(g, g.vertices.select("id", F.col(col).alias("cluster")))
        return c.select(quantise("cut_weight").alias("cut_weight"), "cut_edges", quantise("total_weight").alias("total_weight"), quantise("fraction").alias("fraction"))


def _cut_trace_sql():
    parts = []
    for t in range(4):
        if t and t % 2 == 0:
            parts.append(f"SELECT {t} AS step, 'cut' AS kind, {quantise_sql('coalesce(sum(knn.w) FILTER (WHERE s.cluster <> t.cluster), 0)', '1e6')} AS value FROM (SELECT src, dst, 1e0 AS w FROM knn) knn JOIN a{t - 1} s ON knn.src = s.id JOIN a{t - 1} t ON knn.dst = t.id")
        parts.append(f"SELECT {t} AS step, 'error' AS kind, {quantise_sql('sum(sqrt(sq))', '1e6')} AS value FROM a{t}")
    return _kmeans_sql(_EMB, 8, 4, 64, " UNION ALL ".join(parts), extra=_KNN)


@query("kmeans_cut_trace", _cut_trace_sql())
def kmeans_cut_trace(s, d):
    v = _embeddings(s, d)
    g = G.PropertyGraph(v.select("id"), _knn(s, d).select("src", "dst", F.lit(1.0).alias("weight")))
    return _trace(s, kmeans.kmeans_with_cut(v, g, 8, 4, Every(steps=2))[1], ("step", "kind", "value"))


@query("kmeans_phase_branch", _cut_trace_sql())
def kmeans_phase_branch(s, d):
    v = _embeddings(s, d)
    g = G.PropertyGraph(v.select("id"), _knn(s, d).select("src", "dst", F.lit(1.0).alias("weight")))
    return _trace(s, alternatives.phase_branch(v, g, 8, 4, 2), ("step", "kind", "value"))


# Partitioning, affinity -------------------------------------------------------------------

_ORDER = ranking.rank_order_sql("gain", "id")


def _balanced_sql(parts: int, iters: int, slack: str = "0.05e0", final: str | None = None) -> str:
    c = [N.COPURCHASE, f"p0 AS (SELECT id, CAST({portable_bucket_sql('id', parts)} AS INTEGER) AS part FROM v)", "nn AS (SELECT count(*) AS n FROM v)"]
    for t in range(iters):
        c += [f"""pl{t} AS (SELECT e.src AS id, p.part, sum(e.weight) AS a FROM e JOIN p{t} p ON e.dst = p.id GROUP BY e.src, p.part)""",
              f"""b{t} AS (SELECT id, src, dst, best - now AS gain FROM (SELECT l.id, o.part AS src, first(l.part ORDER BY l.a DESC, l.part) AS dst, max(l.a) AS best, coalesce(sum(l.a) FILTER (WHERE l.part = o.part), 0e0) AS now
  FROM pl{t} l JOIN p{t} o ON l.id = o.id GROUP BY l.id, o.part) WHERE best - now > 0 AND src <> dst)""",
              f"f{t} AS (SELECT src, dst, count(*) AS n FROM b{t} GROUP BY src, dst)",
              f"q{t} AS (SELECT x.src, x.dst, least(x.n, coalesce(y.n, 0)) AS swap FROM f{t} x LEFT JOIN f{t} y ON x.src = y.dst AND x.dst = y.src)",
              f"m{t} AS (SELECT b.*, q.swap, row_number() OVER (PARTITION BY b.src, b.dst ORDER BY {_ORDER}) AS r FROM b{t} b JOIN q{t} q ON b.src = q.src AND b.dst = q.dst)",
              f"z{t} AS (SELECT part, count(*) AS size FROM p{t} GROUP BY part)",
              f"""x{t} AS (SELECT m.id, m.dst, coalesce(zd.size, 0) + row_number() OVER (PARTITION BY m.dst ORDER BY {_ORDER}) AS into_, zs.size - row_number() OVER (PARTITION BY m.src ORDER BY {_ORDER}) AS outof
  FROM m{t} m LEFT JOIN z{t} zd ON m.dst = zd.part JOIN z{t} zs ON m.src = zs.part WHERE r > swap)""",
              f"g{t} AS (SELECT id, dst FROM m{t} WHERE r <= swap UNION ALL SELECT id, dst FROM x{t}, nn WHERE into_ <= (1 + {slack}) * n / {parts} AND outof >= (1 - {slack}) * n / {parts})",
              f"p{t + 1} AS (SELECT p.id, coalesce(g.dst, p.part) AS part FROM p{t} p LEFT JOIN g{t} g ON p.id = g.id)"]
    return "WITH " + ",\n".join(c) + "\n" + (final or f"SELECT id, part FROM p{iters}")


@query("balanced_partition", _balanced_sql(4, 2))
def balanced_partition(s, d):
    return partitioning.balanced_partition(N.copurchase(s, d), 4, 2)


_MESSAGES = " UNION ALL ".join(f"""SELECT '{name}' AS how, CAST(coalesce(sum(n) FILTER (WHERE p = q), 0) AS BIGINT) AS local, CAST(coalesce(sum(n) FILTER (WHERE p <> q), 0) AS BIGINT) AS remote, count(*) FILTER (WHERE p <> q) AS remote_combined
FROM (SELECT x.part AS p, e.dst, any_value(y.part) AS q, count(*) AS n FROM e JOIN {t} x ON e.src = x.id JOIN {t} y ON e.dst = y.id GROUP BY x.part, e.dst)""" for name, t in (("hash", "p0"), ("balanced", "p2")))


@query("partition_messages", _balanced_sql(4, 2, final=_MESSAGES))
def partition_messages(s, d):
    """Messages of a step under hashed and under balanced parts."""
    g = N.copurchase(s, d)
    g = G.PropertyGraph(g.vertices, g.edges.persist())
    hashed = g.vertices.select("id", portable_bucket("id", 4).cast("int").alias("part"))
    rows = [partitioning.messages_between(g, a).select(F.lit(n).alias("how"), "*") for n, a in (("hash", hashed), ("balanced", partitioning.balanced_partition(g, 4, 2)))]
    return rows[0].unionByName(rows[1])


def _affinity_sql(iters: int) -> str:
    c = [f"x AS ({_EMB})", _KNN,
         f"z0 AS (SELECT src AS i, dst AS k, {quantise_sql('sim - 1e0', '1e6')} AS s, 0e0 AS r, 0e0 AS a FROM knn UNION ALL SELECT id, id, -1.5e0, 0e0, 0e0 FROM x)"]
    for t in range(iters):
        c += [f"o{t} AS (SELECT *, a + s AS vv, row_number() OVER (PARTITION BY i ORDER BY a + s DESC, k) AS o FROM z{t})",
              f"h{t} AS (SELECT *, max(vv) FILTER (WHERE o = 1) OVER (PARTITION BY i) AS m1, max(vv) FILTER (WHERE o = 2) OVER (PARTITION BY i) AS m2 FROM o{t})",
              f"y{t} AS (SELECT i, k, s, a, 0.5e0 * r + 0.5e0 * (s - CASE WHEN o = 1 THEN coalesce(m2, 0e0) ELSE m1 END) AS r FROM h{t})",
              f"w{t} AS (SELECT *, sum(CASE WHEN i <> k THEN greatest(r, 0e0) ELSE 0e0 END) OVER (PARTITION BY k) AS p, max(r) FILTER (WHERE i = k) OVER (PARTITION BY k) AS rkk FROM y{t})",
              f"z{t + 1} AS (SELECT i, k, s, r, 0.5e0 * a + 0.5e0 * CASE WHEN i = k THEN p ELSE least(0e0, coalesce(rkk, 0e0) + p - greatest(r, 0e0)) END AS a FROM w{t})"]
    return "WITH " + ",\n".join(c) + f""",
ev AS (SELECT k AS e, r + a AS evidence FROM z{iters} WHERE i = k), ex AS (SELECT e FROM ev WHERE {quantise_sql('evidence')} > 0),
bst AS (SELECT i, first(k ORDER BY {quantise_sql('s')} DESC, k) AS k FROM z{iters} JOIN ex ON k = e GROUP BY i)
SELECT ev.e AS id, coalesce(ex.e, bst.k) AS exemplar, {quantise_sql('evidence', '1e6')} AS evidence FROM ev LEFT JOIN bst ON ev.e = bst.i LEFT JOIN ex ON ev.e = ex.e"""


@query("affinity_exemplars", _affinity_sql(5))
def affinity_exemplars(s, d):
    sim = _knn(s, d).select(F.col("src").alias("i"), F.col("dst").alias("k"), quantise(F.col("sim") - 1.0, 1e6).alias("s"))
    out = partitioning.affinity_propagation(sim, -1.5, 0.5, 5)
    return out.select("id", "exemplar", quantise("evidence", 1e6).alias("evidence"))


# Relational jobs --------------------------------------------------------------------------

@query("join_edge_vertex", f"SELECT l_orderkey AS e_src, l_partkey AS e_dst, o_custkey AS s_customer, count(*) AS n, {quantise_sql('sum(l_quantity)', '1e4')} AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
def join_edge_vertex(s, d):
    e = table(s, d, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"), F.col("l_quantity").alias("q"))
    v = table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_custkey").alias("customer"))
    return relational.edge_vertex_join(e, v).groupBy("e_src", "e_dst", "s_customer").agg(F.count("*").alias("n"), quantise(F.sum("e_q"), 1e4).alias("quantity"))


_DOUBLE = "SELECT o_custkey AS src, l_partkey AS dst, c_mktsegment AS s_value, p_brand AS d_value, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY ALL"


def _connections(s, d):
    li = table(s, d, "lineitem").select("l_orderkey", F.col("l_partkey").alias("dst"))
    e = li.join(table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("src")), "l_orderkey").select("src", "dst")
    c = table(s, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("value"))
    p = table(s, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("value"))
    return e, c, p


@query("join_double", _DOUBLE)
def join_double(s, d):
    j = relational.double_join(*_connections(s, d))
    return j.groupBy(F.col("e_src").alias("src"), F.col("e_dst").alias("dst"), "s_value", "d_value").agg(F.count("*").alias("n"))


@query("join_double_staged_sql", _DOUBLE)
def join_double_staged_sql(s, d):
    e, c, p = _connections(s, d)
    return staged_sql.run_staged(s, {"bl_e": e, "bl_s": c, "bl_d": p}, staged_sql.double_join_stages()).groupBy("src", "dst", "s_value", "d_value").agg(F.count("*").alias("n"))


def _events_log(s, d):
    return table(s, d, "events").select("user_id", F.get_json_object("props", "$.k").cast("int").alias("k"), "event_type")


def _parts_log(s, d):
    li = table(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag")
    return li.join(table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")


_EV = "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS object, event_type AS action, count(DISTINCT user_id) AS actors FROM events GROUP BY ALL"
_PT = "SELECT l_partkey AS object, l_returnflag AS action, count(DISTINCT o_custkey) AS actors FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"
query("distinct_actors_events", _EV)(lambda s, d: relational.distinct_actors(_events_log(s, d), "user_id", "k", "event_type", "exact"))
query("distinct_actors_parts", _PT)(lambda s, d: relational.distinct_actors(_parts_log(s, d), "o_custkey", "l_partkey", "l_returnflag"))
query("distinct_actors_two_phase", _EV)(lambda s, d: relational.distinct_actors(_events_log(s, d), "user_id", "k", "event_type", "two_phase"))
query("distinct_actors_graph", _PT)(lambda s, d: relational.distinct_actors(_parts_log(s, d), "o_custkey", "l_partkey", "l_returnflag", "graph"))
query("distinct_actors_approx")(lambda s, d: relational.distinct_actors(_events_log(s, d), "user_id", "k", "event_type", "approx"))


@query("distinct_actors_staged_sql", _PT)
def distinct_actors_staged_sql(s, d):
    log = _parts_log(s, d).select(F.col("l_partkey").alias("object"), F.col("l_returnflag").alias("action"), F.col("o_custkey").alias("actor"))
    return staged_sql.run_staged(s, {"bl_log": log}, staged_sql.actor_stages())


@query("vertex_map", "SELECT p_partkey AS id, p_size * 2 AS doubled FROM part")
def vertex_map(s, d):
    v = table(s, d, "part").select(F.col("p_partkey").alias("id"), "p_size")
    return relational.vertex_map(G.PropertyGraph(v, None), (F.col("p_size") * 2).alias("doubled"))


@query("graph_query_per_edge", f"SELECT l_orderkey AS src, count(*) AS n, {quantise_sql('sum(l_quantity * o_totalprice)', '1e2')} AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey")
def graph_query_per_edge(s, d):
    e = table(s, d, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"), F.col("l_quantity").alias("q"))
    v = table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("price"))
    j = relational.graph_query(e, v_src=v, per_edge=[(F.col("e_q") * F.col("s_price")).alias("x")])
    return j.groupBy(F.col("e_src").alias("src")).agg(F.count("*").alias("n"), quantise(F.sum("x"), 1e2).alias("x"))


# Loading, graph surface ----------------------------------------------------------------------

@query("load_multi_source", """WITH e AS (SELECT o_custkey * 4 AS src, o_orderkey * 4 + 1 AS dst FROM orders UNION SELECT l_orderkey * 4 + 1, l_partkey * 4 + 2 FROM lineitem)
SELECT 'edges' AS what, count(*) AS n FROM e UNION ALL SELECT 'customers', count(*) FROM customer UNION ALL SELECT 'orders', count(*) FROM orders
UNION ALL SELECT 'parts', count(*) FROM part UNION ALL SELECT 'suppliers', count(*) FROM supplier""")
def load_multi_source(s, d):
    t = lambda n: table(s, d, n)
    g = load_graph(
        [EdgeSource(t("orders"), "o_custkey * 4", "o_orderkey * 4 + 1"), EdgeSource(t("lineitem"), "l_orderkey * 4 + 1", "l_partkey * 4 + 2", weight="l_quantity")],
        [VertexSource(t("customer"), "c_custkey * 4", {"balance": "c_acctbal"}), VertexSource(t("supplier"), "s_suppkey * 4 + 3", {"balance": "s_acctbal"}),
         VertexSource(t("part"), "p_partkey * 4 + 2", {"size": "p_size"})])
    kinds = F.element_at(F.array(*[F.lit(x) for x in ("customers", "orders", "parts", "suppliers")]), (F.col("id") % 4 + 1).cast("int"))
    return g.edges.agg(F.lit("edges").alias("what"), F.count("*").alias("n")).unionByName(g.vertices.groupBy(kinds.alias("what")).agg(F.count("*").alias("n")))


_EDGES = f"WITH {N.COPURCHASE} SELECT src, dst, {quantise_sql('weight')} AS weight FROM e"


def _edges(df):
    return df.select("src", "dst", quantise("weight").alias("weight"))


query("load_adjacency_roundtrip", _EDGES)(lambda s, d: _edges(AdjacencySource(layout.pack(N.copurchase(s, d).edges), id="src").edges()))
query("layout_binary_roundtrip", _EDGES)(lambda s, d: _edges(layout.unpack(layout.pack(N.copurchase(s, d).edges, "binary"), "binary")))
query("layout_object_edges", _EDGES)(lambda s, d: _edges(layout.unpack(layout.pack(N.copurchase(s, d).edges, "object"), "object")))


@query("load_pregrouped", _EDGES)
def load_pregrouped(s, d):
    g = N.copurchase(s, d)
    return _edges(alternatives.pregrouped_input(g.edges, g.vertices).edges)


@query("induced_country", f"""WITH {N.PURCHASE}, k AS (SELECT c_custkey * 2 AS id FROM customer WHERE c_nationkey = 0 UNION ALL SELECT p_partkey * 2 + 1 FROM part)
SELECT src, dst, {quantise_sql('weight', '1e4')} AS weight FROM e WHERE src IN (SELECT id FROM k) AND dst IN (SELECT id FROM k)""")
def induced_country(s, d):
    g = G.induced_subgraph(N.purchase(s, d), "nation = 0 or nation is null")
    return g.edges.select("src", "dst", quantise("weight", 1e4).alias("weight"))


@query("degree_stats", f"WITH {N.COPURCHASE}, g AS (SELECT src, count(*) AS d FROM e GROUP BY src) SELECT CAST(sum(d) AS BIGINT) AS edges, count(*) AS sources, max(d) AS max_degree, CAST(sum(d * d) AS BIGINT) AS wedges FROM g")
def degree_stats(s, d):
    return layout.degree_stats(N.copurchase(s, d).edges)


@query("memory_estimate", f"WITH {N.COPURCHASE} SELECT l.layout, count(*) * 20 * 1.5e0 * l.times AS bytes FROM e, (VALUES ('packed', 1e0), ('object', 10e0)) l(layout, times) GROUP BY l.layout, l.times")
def memory_estimate(s, d):
    n = N.copurchase(s, d).edges.count()
    return s.createDataFrame([(x, metrics.estimate_memory(n, 20, x)) for x in ("packed", "object")], "layout string, bytes double")


_AGG = f"SELECT l_partkey AS agg_key, count(*) AS n, {quantise_sql('sum(l_quantity)', '1e4')} AS value FROM lineitem GROUP BY l_partkey"
_AGGS = [F.count, F.sum]


def _aggregated(s, d, how, **kw):
    li = table(s, d, "lineitem").select(F.col("l_partkey").alias("agg_key"), "l_quantity")
    out = how(li, ["agg_key"], [F.count("*").alias("n"), F.sum("l_quantity").alias("value")], **kw)
    return out.select("agg_key", "n", quantise("value", 1e4).alias("value"))


query("aggregators_sharded", _AGG)(lambda s, d: _aggregated(s, d, aggregators.sharded))
query("aggregators_central", _AGG)(lambda s, d: _aggregated(s, d, aggregators.central, max_value_bytes=1 << 20))


@query("halting_vote", f"""WITH RECURSIVE {N.GEO}, reach(id, value) AS (SELECT id, id FROM v UNION SELECT e.dst, reach.value FROM reach JOIN e ON e.src = reach.id)
SELECT id, max(value) AS value FROM reach GROUP BY id""")
def halting_vote(s, d):
    return pagerank.max_value(N.geo(s, d)).state.select("id", "value")


@query("mutate_graph", f"""WITH e AS (SELECT l_partkey * 2 + 1 AS src, l_suppkey * 2 AS dst, sum(l_extendedprice * (1 - l_discount)) AS weight FROM lineitem GROUP BY ALL)
SELECT src, dst, {quantise_sql('weight', '1e2')} AS weight FROM e WHERE dst <> (SELECT min(s_suppkey) * 2 FROM supplier)""")
def mutate_graph(s, d):
    gone = table(s, d, "supplier").agg((F.min("s_suppkey") * 2).alias("id"))
    g = G.mutate(N.supply(s, d), drop_vertices=gone)
    return g.edges.select("src", "dst", quantise("weight", 1e2).alias("weight"))


@query("dialogue_steps", "SELECT count(*) AS edges, count(DISTINCT conv_id) AS conversations FROM (SELECT a.conv_id FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1)")
def dialogue_steps(s, d):
    return N.dialogue(s, d).edges.agg(F.count("*").alias("edges"), F.count_distinct("src.conv").alias("conversations"))


# Learning -----------------------------------------------------------------------------------

def _factor_sql(rank: int, iters: int, lr: str = "1e-5", reg: str = "0.01e0") -> str:
    init = lambda side: ", ".join(f"((({portable_bucket_sql(f'{side} * {rank} + {i}', 1000)}) + 1) / 1000e0 - 0.5e0) / {rank}" for i in range(rank))
    c = ["r AS (SELECT o_custkey AS u, l_partkey AS i, sum(l_quantity) AS y FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)",
         f"u0 AS (SELECT u AS id, [{init('u')}] AS p FROM (SELECT DISTINCT u FROM r))", f"i0 AS (SELECT i AS id, [{init('i')}] AS p FROM (SELECT DISTINCT i FROM r))"]
    for t in range(iters):
        for own, a, b, oa, ob in (("u", f"u{t}", f"i{t}", "p", "q"), ("i", f"u{t + 1}", f"i{t}", "q", "p")):
            err = "(r.y - list_dot_product(x.p, z.p))"
            other = "z" if own == "u" else "x"
            g = ", ".join(f"sum({err} * {other}.p[{k + 1}]) AS g{k}" for k in range(rank))
            new = ", ".join(f"o.p[{k + 1}] + {lr} * (g{k} - {reg} * o.p[{k + 1}])" for k in range(rank))
            c.append(f"{own}{t + 1} AS (SELECT o.id, [{new}] AS p FROM {own}{t} o JOIN (SELECT r.{own} AS id, {g} FROM r JOIN {a} x ON r.u = x.id JOIN {b} z ON r.i = z.id GROUP BY r.{own}) g ON o.id = g.id)")
    rows = lambda s, n: f"SELECT '{s}' AS side, id, CAST(f AS INTEGER) AS f, {quantise_sql('p[f + 1]', '1e6')} AS x FROM (SELECT id, p, unnest(range(0, {rank})) AS f FROM {n})"
    return "WITH " + ",\n".join(c) + "\n" + rows("user", f"u{iters}") + " UNION ALL " + rows("item", f"i{iters}")


@query("factorize_gd", _factor_sql(4, 2))
def factorize_gd(s, d):
    r = N.purchase_pairs(s, d).toDF("user", "item", "rating")
    out, _ = learning.factorize(r, 4, 2, lr=1e-5, reg=0.01)
    return out.select("side", "id", F.col("f").cast("int").alias("f"), quantise("x", 1e6).alias("x"))


@query("factorize_als")
def factorize_als(s, d):
    out, _ = learning.factorize(N.purchase_pairs(s, d).toDF("user", "item", "rating"), 4, 3, solver="als")
    return out.select("side", "id", F.col("f").cast("int").alias("f"), "x")


_SAMPLES = """tok AS (SELECT DISTINCT doc_id AS sample, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]{4,}')) AS feature FROM documents),
y AS (SELECT doc_id AS sample, CASE WHEN max(quality) = 1 THEN 1 ELSE -1 END AS y FROM labels WHERE quality IS NOT NULL GROUP BY doc_id),
sz AS (SELECT max(n) AS m FROM (SELECT count(*) AS n FROM tok JOIN y USING (sample) GROUP BY sample)),
d AS (SELECT tok.sample, tok.feature, 1e0 / greatest(m, 1) AS x, y.y FROM tok JOIN y USING (sample), sz),
w0 AS (SELECT DISTINCT feature, 0e0 AS weight FROM d)"""


def _logit_sql(iters: int, update: str) -> str:
    c = [_SAMPLES]
    for t in range(iters):
        c.append(f"q{t} AS (SELECT sample, 1 / (1 + exp(y * m)) AS q FROM (SELECT d.sample, d.y, sum(d.x * w.weight) AS m FROM d JOIN w{t} w ON d.feature = w.feature GROUP BY d.sample, d.y))")
        c.append(f"w{t + 1} AS (SELECT w.feature, {update} AS weight FROM w{t} w JOIN (SELECT d.feature, coalesce(sum(q.q * d.x) FILTER (WHERE d.y > 0), 0) AS p, coalesce(sum(q.q * d.x) FILTER (WHERE d.y < 0), 0) AS m, sum(d.y * q.q * d.x) AS g FROM d JOIN q{t} q ON d.sample = q.sample GROUP BY d.feature) g ON w.feature = g.feature)")
    return "WITH " + ",\n".join(c) + f"\nSELECT feature, {quantise_sql('weight', '1e6')} AS weight FROM w{iters}"


def _samples(s, d):
    tok = table(s, d, "documents").select(F.col("doc_id").alias("sample"), F.explode(F.array_distinct(F.expr("regexp_extract_all(lower(text), '[a-zà-ÿ]{4,}', 0)"))).alias("feature")).withColumn("x", F.lit(1.0))
    y = table(s, d, "labels").where("quality is not null").groupBy(F.col("doc_id").alias("sample")).agg(F.when(F.max("quality") == 1, 1).otherwise(-1).alias("y"))
    return learning.scaled(tok.join(y.select("sample"), "sample", "left_semi")), y


@query("boosted_logistic", _logit_sql(2, "w.weight + 0.5e0 * ln((g.p + 0.001e0) / (g.m + 0.001e0))"))
def boosted_logistic(s, d):
    return learning.boosted_logistic(*_samples(s, d), 2, smoothing=0.001)[0].select("feature", quantise("weight", 1e6).alias("weight"))


@query("logistic_gd", _logit_sql(2, "w.weight + 10e0 * (g.g / (SELECT count(DISTINCT sample) FROM d))"))
def logistic_gd(s, d):
    return learning.logistic_gd(*_samples(s, d), 2, lr=10.0)[0].select("feature", quantise("weight", 1e6).alias("weight"))
