"""Sharding by balanced label propagation.

Documents are linked through the lines they share: a line (of at least `least_words`
words) that n documents hold is a hub and gives each pair of them the weight 1/(n - 1).
Hubs stay hubs, so a line of very many documents costs one row per document and one
histogram. Documents start dealt out evenly by hash. In each round a document looks for
the shard to which its links pull most; between two shards as many documents may move
one way as the other, those of greatest gain first, and whatever room is left under
(1 + slack) * N / shards is given to the remaining movers in order of gain. Gains are
compared in bins of a 64th of an octave, ties broken by a hash of the id: counts by bin tell
how far a quota reaches, so no flow between two shards is ever sorted in one task. No shard
ever leaves its quota. Rounds end when the cut stops falling.

Null and empty texts, and lines that no other document has, make no links; such documents
stay where they were dealt. Rows with a null id get no shard. Of shards that pull alike the
lower one is taken. Rows that repeat an id are one document, which holds the lines of all
of them and counts once; each row of the input gives one row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from lockstride.functions.ranking import within_quota

from .line_dedup import line_rows
from .support import discard, staged

SHARDS = 8
ROUNDS = 6
SLACK = 0.05
LEAST_WORDS = 3
DEAL_BUCKETS = 1024


def links(docs: DataFrame, id_col: str, text_col: str, least_words: int) -> DataFrame:
    """(doc, hub, w): documents and the shared lines they hold."""
    held = line_rows(docs, id_col, text_col, least_words).select("doc", F.col("k0").alias("hub")).distinct()
    held = staged(held, "held")
    size = held.groupBy("hub").agg(F.count("*").alias("n")).where("n > 1")
    return held.join(size, "hub").select("doc", "hub", (1 / (F.col("n") - 1)).alias("w"))


def deal(ids: DataFrame, shards: int) -> DataFrame:
    """(doc, part): shards of sizes that differ by one at most, in the order of a hash of the id.

    The global rank comes from counts of hash buckets, so no single task sorts all ids.
    """
    h = ids.select("doc", F.pmod(F.xxhash64("doc"), F.lit(DEAL_BUCKETS)).alias("bucket"))
    count = h.groupBy("bucket").agg(F.count("*").alias("n"))
    before = count.select("bucket", (F.sum("n").over(W.orderBy("bucket")) - F.col("n")).alias("base"))
    rank = F.row_number().over(W.partitionBy("bucket").orderBy(F.xxhash64("doc", F.lit(7)), "doc"))
    return (h.withColumn("r", rank).join(F.broadcast(before), "bucket")
            .select("doc", F.pmod(F.col("r") + F.col("base"), F.lit(shards)).cast("int").alias("part")))


def cut_weight(link: DataFrame, parts: DataFrame) -> float:
    """Summed weight of the pairs of linked documents that lie in different shards."""
    per = link.join(parts, "doc").groupBy("hub", "part").agg(F.count("*").alias("c"), F.first("w").alias("w"))
    hub = per.groupBy("hub").agg(F.sum("c").alias("n"), F.sum(F.col("c") * F.col("c")).alias("s"), F.first("w").alias("w"))
    return float(hub.agg(F.sum((F.col("n") * F.col("n") - F.col("s")) / 2 * F.col("w"))).first()[0] or 0.0)


def _movers(link: DataFrame, parts: DataFrame, shards: int) -> DataFrame:
    """(doc, src, dst, gain) of the documents that some other shard pulls harder."""
    at = link.join(parts, "doc")
    hist = at.groupBy("hub").agg(*[F.count(F.when(F.col("part") == p, 1)).alias(f"c{p}") for p in range(shards)])
    pull = at.join(hist, "hub").groupBy("doc", "part").agg(*[F.sum(F.col("w") * (F.col(f"c{p}") - (F.col("part") == p).cast("int"))).alias(f"a{p}") for p in range(shards)])
    best = F.array_max(F.array(*[F.struct(F.round(f"a{p}", 9).alias("a"), F.lit(-p).alias("p")) for p in range(shards)]))
    own = F.element_at(F.array(*[F.round(f"a{p}", 9) for p in range(shards)]), F.col("part") + 1)
    return pull.select("doc", F.col("part").alias("src"), (-best["p"]).alias("dst"), (best["a"] - own).alias("gain")).where("gain > 0 and src <> dst")


def tie(doc):
    return F.pmod(F.xxhash64(doc), F.lit(1 << 40))


def one_round(link: DataFrame, parts: DataFrame, shards: int, capacity: int) -> DataFrame:
    """New (doc, part) after the moves that the quotas allow."""
    m = staged(_movers(link, parts, shards), "movers")
    flow = {(r["src"], r["dst"]): r["n"] for r in m.groupBy("src", "dst").agg(F.count("*").alias("n")).collect()}  # shards**2 rows
    size = {r["part"]: r["n"] for r in parts.groupBy("part").agg(F.count("*").alias("n")).collect()}
    # equal numbers go both ways; then each shard's room is dealt out by the waiting flows
    quota = {p: min(n, flow.get((p[1], p[0]), 0)) for p, n in flow.items()}
    for dst in range(shards):
        room = capacity - size.get(dst, 0)
        left = {p: n - quota[p] for p, n in flow.items() if p[1] == dst and n > quota[p]}
        total = sum(left.values())
        for p, n in sorted(left.items()):
            give = min(n, room * n // total) if room > 0 else 0
            quota[p] += give
    rows = [(a, b, q) for (a, b), q in quota.items() if q > 0]
    if not rows:
        return parts
    q = parts.sparkSession.createDataFrame(rows, "src int, dst int, q long")
    go = within_quota(m.withColumn("h", tie(F.col("doc"))), ["src", "dst"], "gain", "h", q).select("doc", "dst")
    return parts.join(go, "doc", "left").select("doc", F.coalesce("dst", "part").alias("part"))


def shard_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = SHARDS, rounds: int = ROUNDS, slack: float = SLACK,
                    least_words: int = LEAST_WORDS) -> DataFrame:
    """(id, shard, first_shard) of every row."""
    link = staged(links(docs, id_col, text_col, least_words), "links")
    start = staged(deal(docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("doc")).distinct(), shards), "parts")
    capacity = int((1 + slack) * start.count() / shards) + 1
    parts, cut = start, cut_weight(link, start)
    for _ in range(rounds):
        nxt = staged(one_round(link, parts, shards, capacity), "parts")
        now = cut_weight(link, nxt)
        if now >= cut:
            break
        if parts is not start:
            discard(parts)
        parts, cut = nxt, now
    out = parts.join(start.withColumnRenamed("part", "first"), "doc").select(F.col("doc").alias("__doc"), "part", "first")
    return docs.select(id_col).join(out, F.col(id_col) == F.col("__doc"), "left").select(id_col, F.col("part").alias("shard"), F.col("first").alias("first_shard"))
