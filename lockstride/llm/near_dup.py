"""SimHash near-duplicate documents by multi-index hashing.

A document's features are its distinct lower-cased words; the fingerprint has 128 bits.
Documents within Hamming distance `radius` are near duplicates. With `segments` parts,
two such fingerprints differ by at most radius // segments bits in some part. Each part's table
is asked with a small Hamming ball: half of its radius is enumerated on the stored side,
half on the asking side, so the two meet at a common value exactly when they lie within
the ball. Every meeting is then verified by the distance of the whole fingerprints.
The search is exact for any number of segments; near-duplicate groups are the connected
components of the verified pairs.

Equal fingerprints are folded before the search. Null and blank texts have no
fingerprint and stay alone; a text without any word is represented by its trimmed
characters. Rows with a null id stay alone. Rows that repeat an id are one document: the least
fingerprint among them stands for it, they share its group and fate, and each row of the
input gives one row.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import simhash
from .bpe import text_batches
from .support import components, runs, staged, without

BITS = 128
RADIUS = 20
SEGMENTS = 7
GROUP_ROWS = 40_000
PAIR_CHUNK = 2_000_000


def fingerprint(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, f0, f1) of all rows with a text that isn't blank; one pass, no shuffle."""
    schema = T.StructType([T.StructField("id", docs.schema[id_col].dataType), T.StructField("f0", T.LongType()), T.StructField("f1", T.LongType())])

    def run(batches):
        for batch in batches:
            for lo, hi, texts in text_batches(batch):
                no, _, _, h = simhash.words(texts)
                keep = simhash.distinct_per_text(no, h)
                f, some = simhash.fingerprints(no[keep], h[keep], np.ones(len(keep), dtype=np.int16), hi - lo, 2)
                for i in np.flatnonzero(~some).tolist():
                    t = texts[i].strip()
                    if t:
                        f[i] = np.frombuffer(hashlib.blake2b(t.encode(), digest_size=16).digest(), dtype=np.uint64)
                        some[i] = True
                f = f.view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(f[:, 0].copy()), pa.array(f[:, 1].copy())],
                                                 names=["id", "f0", "f1"]).filter(pa.array(some))

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def _ball(width: int, radius: int) -> list[int]:
    flips, layer = [0], {0}
    for _ in range(radius):
        layer = {x ^ (1 << b) for x in layer for b in range(width)} - set(flips)
        flips += sorted(layer)
    return flips


def _pieces(bits: int, segments: int):
    """(number, width, expression) of the parts of the fingerprint in f0, f1."""
    cuts = [bits * s // segments for s in range(segments + 1)]
    for s, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
        piece = None
        for lane in range(bits // 64):
            a, b = max(lo, 64 * lane), min(hi, 64 * lane + 64)
            if a < b:
                x = F.shiftrightunsigned(F.col(f"f{lane}"), a - 64 * lane).bitwiseAND(F.lit((1 << (b - a)) - 1))
                x = F.shiftleft(x, a - lo)
                piece = x if piece is None else piece.bitwiseOR(x)
        yield s, hi - lo, piece


def _meet(low: np.ndarray, used: np.ndarray, width: int, reach: int):
    """Positions (x, y), x < y, of rows whose balls in the low bits share a value; a row that used up flips has fewer left."""
    masks = np.array(_ball(width, reach), dtype=np.int64)
    cost = np.bitwise_count(masks)
    key, row = [], []
    for m, c in zip(masks.tolist(), cost.tolist()):
        ok = np.flatnonzero(used + c <= reach)
        key.append(low[ok] ^ m)
        row.append(ok)
    key, row = np.concatenate(key), np.concatenate(row)
    order = np.argsort(key, kind="stable")
    key, row = key[order], row[order]
    n = len(key)
    edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    size = np.diff(np.concatenate([edge, [n]]))
    count = np.repeat(edge + size, size) - np.arange(n) - 1
    total = np.cumsum(count)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + PAIR_CHUNK, side="right")))
        c = count[lo:hi]
        left = np.repeat(np.arange(lo, hi), c)
        right = np.arange(len(left)) - np.repeat(np.cumsum(c) - c, c) + left + 1
        yield row[left], row[right]
        lo = hi


def near_pairs(prints: DataFrame, radius: int = RADIUS, segments: int = SEGMENTS, bits: int = BITS, rows: int | None = None) -> DataFrame:
    """(a, b, distance) with a < b of all fingerprints (id, f0, f1) within the radius; ids must be unique.

    A part's value is split into head and tail. Flips of the head are enumerated before the
    shuffle, which brings rows of one (part, head) together; flips of the tail are
    enumerated there, on arrays, so the shuffle carries a row per head flip and not per
    ball value. The head grows with the number of rows: groups keep their size.
    """
    reach = -(-(radius // segments) // 2)
    n = prints.count() if rows is None else rows
    head = max(0, math.ceil(math.log2(max(n, 1) / GROUP_ROWS)))
    sent, tails = [], []
    for s, width, piece in _pieces(bits, segments):
        top = min(head, width)
        tail = width - top
        tails.append(tail)
        high = F.shiftrightunsigned(piece, tail)
        low = piece.bitwiseAND(F.lit((1 << tail) - 1)).cast("int").alias("low")
        sent += [F.struct(high.bitwiseXOR(F.lit(m)).bitwiseOR(F.lit(s << 40)).alias("g"), low, F.lit(m.bit_count()).alias("used")) for m in _ball(top, reach)]
    near = prints.select(F.explode(F.array(*sent)).alias("e"), "id", "f0", "f1").select("e.*", "id", "f0", "f1")
    near = near.repartition("g").sortWithinPartitions("g")
    id_type = prints.schema["id"].dataType

    def run(batches):
        for g, cols in runs(batches):
            low, used, f0, f1 = (cols[i].to_numpy() for i in (1, 2, 4, 5))
            f0, f1 = f0.view(np.uint64), f1.view(np.uint64)
            for x, y in _meet(low.astype(np.int64), used, tails[g >> 40], reach):
                d = np.bitwise_count(f0[x] ^ f0[y])
                ok = d <= radius
                x, y = x[ok], y[ok]
                d = d[ok] + np.bitwise_count(f1[x] ^ f1[y])
                ok = d <= radius
                if ok.any():
                    yield pa.RecordBatch.from_arrays([cols[3].take(pa.array(x[ok])), cols[3].take(pa.array(y[ok])), pa.array(d[ok].astype(np.int32))], names=["x", "y", "distance"])

    schema = T.StructType([T.StructField("x", id_type), T.StructField("y", id_type), T.StructField("distance", T.IntegerType())])
    return near.mapInArrow(run, schema).where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "distance").distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS, segments: int = SEGMENTS) -> DataFrame:
    """(id, group_id, group_size, keep) of every row: the group's least id is kept."""
    prints = fingerprint(docs.where(F.col(id_col).isNotNull()), id_col, text_col)
    prints = staged(prints.groupBy("id").agg(F.min(F.struct("f0", "f1")).alias("f")).select("id", "f.f0", "f.f1"), "prints")
    folded = staged(prints.groupBy("f0", "f1").agg(F.min("id").alias("id")), "folded")
    root = components(near_pairs(folded, radius, segments)).select(F.col("id").alias("rep"), "root")
    member = (prints.join(folded.select("f0", "f1", F.col("id").alias("rep")), ["f0", "f1"])
              .join(root, "rep", "left").select("id", F.coalesce("root", "rep").alias("group_id")))
    size = member.groupBy("group_id").agg(F.count("*").alias("n")).where("n > 1")
    grouped = member.join(size, "group_id").select(F.col("id").alias("__id"), "group_id", "n")
    return (docs.select(id_col).join(grouped, F.col(id_col) == F.col("__id"), "left")
            .select(id_col, F.coalesce("group_id", F.col(id_col)).alias("group_id"), F.coalesce("n", F.lit(1)).alias("group_size"),
                    F.coalesce(F.col("group_id") == F.col(id_col), F.lit(True)).alias("keep")))


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kw) -> DataFrame:
    """The rows of docs with one of each group, all columns."""
    return without(docs, near_duplicates(docs, id_col, text_col, **kw).where("not keep").select(id_col), id_col)
