"""Benchmark decontamination by Wu-Manber multi-pattern search.

Texts are lower-cased and every run of other characters than letters and numbers becomes
one space. The patterns are the windows of `n` words of each benchmark item (the whole
item where it has fewer words). The search reads the Arrow buffer of a batch of texts as
bytes: a table gives, for the block of bytes that ends a window, how far the window may
move without missing a pattern; where it may not move, the patterns in the block's bucket
are compared directly. All stripes of the buffer advance together.

Patterns of very different lengths are searched apart, so that a short one doesn't shorten
the shifts of all. Null and empty texts contain nothing. Items of fewer than `least` words
are no evidence and are left out. Rows with one item id, null being an id too, are one item,
whatever the type of the id; repeated documents count one by one. A match must begin and
end at word bounds inside one document.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from .support import discard, staged, without

N_WORDS = 8
LEAST_WORDS = 4
PATTERN_BYTES = 32 << 20
# patterns shorter than these bytes are searched apart
LENGTH_STEPS = (12, 24)
_TABLE_BITS = 20
_MUL = np.uint64(0x9E3779B97F4A7C15)


def normalised(text):
    return F.trim(F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " "))


def windows(bench: DataFrame, item_col: str = "item_id", text_col: str = "text", n: int = N_WORDS, least: int = LEAST_WORDS) -> DataFrame:
    """(item_id, pattern): the distinct word windows of every item."""
    words = F.split(normalised(F.col(text_col)), " ")
    many = F.greatest(F.size("w") - F.lit(n), F.lit(0))
    return (bench.where(F.col(text_col).isNotNull()).select(F.col(item_col).alias("item_id"), words.alias("w"))
            .where(F.size("w") >= least)
            .select("item_id", F.explode(F.transform(F.sequence(F.lit(0), many), lambda i: F.array_join(F.slice("w", i + 1, n), " "))).alias("pattern"))
            .distinct())


class WuManber:
    """Shift and bucket tables over byte patterns; find() gives every (end position, pattern number)."""

    def __init__(self, patterns: list[bytes]):
        self.patterns = patterns
        self.m = min(map(len, patterns))
        self.block = b = min(8, self.m)
        self.mask = np.uint64((1 << (8 * b)) - 1) if b < 8 else np.uint64(0xFFFFFFFFFFFFFFFF)
        self.shift = np.full(1 << _TABLE_BITS, self.m - b + 1, dtype=np.int32)
        self.bucket: dict[int, list[int]] = {}
        heads = np.frombuffer(b"".join(p[:self.m] for p in patterns), dtype=np.uint8).reshape(-1, self.m)
        for q in range(b, self.m + 1):
            part = np.zeros((len(patterns), 8), dtype=np.uint8)
            part[:, :b] = heads[:, q - b:q]
            h = self._hash(part.view("<u8").ravel())
            np.minimum.at(self.shift, h, self.m - q)
            if q == self.m:
                for i, x in enumerate(h.tolist()):
                    self.bucket.setdefault(x, []).append(i)

    def _hash(self, x: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return (((x & self.mask) * _MUL) >> np.uint64(64 - _TABLE_BITS)).astype(np.int64)

    def find(self, data: np.ndarray, stripe: int = 2048):
        n, m, b = len(data), self.m, self.block
        if n < m:
            return []
        padded = np.concatenate([data, np.zeros(8, dtype=np.uint8)])
        blocks = np.ndarray((n,), dtype="<u8", buffer=padded.data, strides=(1,))
        at = np.arange(m - 1, n, stripe, dtype=np.int64)
        last = np.minimum(at + stripe, n)
        stops = []
        while len(at):
            h = self._hash(blocks[at - (b - 1)])
            s = self.shift[h]
            hit = s == 0
            if hit.any():
                stops.append((at[hit], h[hit]))
            at = at + np.maximum(s, 1)
            on = at < last
            at, last = at[on], last[on]
        found = []
        raw = data.tobytes() if stops else b""
        for ends, hs in stops:
            for e, x in zip(ends.tolist(), hs.tolist()):
                begin = e - m + 1
                for i in self.bucket.get(x, ()):
                    if raw.startswith(self.patterns[i], begin):
                        found.append((begin, i))
        return found


def _schema(docs: DataFrame, id_col: str, item: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("item_id", item),
                         T.StructField("windows_found", T.IntegerType()), T.StructField("windows", T.IntegerType())])


def _by_length(patterns: list[bytes]) -> list[list[int]]:
    """Numbers of the patterns, apart where the shortest would keep the shifts of the others small."""
    groups: dict[int, list[int]] = {}
    for i, p in enumerate(patterns):
        groups.setdefault(int(np.searchsorted(LENGTH_STEPS, len(p), side="right")), []).append(i)
    return list(groups.values())


def _scan(norm: DataFrame, schema: T.StructType, item: T.DataType, patterns: list[bytes], owners: list[list[int]], names: list, of: list[int]) -> DataFrame:
    """Documents and items that share windows, by one pass over rows (id, normalised text); items are numbers into `names` and `of`."""
    build: list[tuple[WuManber, list[int]]] = []
    item_type = to_arrow_type(item)

    def run(batches):
        if not build:
            build.extend((WuManber([patterns[i] for i in own]), own) for own in _by_length(patterns))
        for batch in batches:
            col = batch.column(1)
            col = col.cast(pa.large_binary()) if not pa.types.is_large_string(col.type) else col.view(pa.large_binary())
            offs = np.frombuffer(col.buffers()[1], dtype=np.int64)[col.offset:col.offset + len(col) + 1]
            if col.buffers()[2] is None:
                continue
            data = np.frombuffer(col.buffers()[2], dtype=np.uint8)[offs[0]:offs[-1]]
            bounds = offs - offs[0]
            hits: dict[tuple[int, int], set[int]] = {}
            for wm, own in build:
                for begin, k in wm.find(data):
                    end = begin + len(wm.patterns[k])
                    d = int(np.searchsorted(bounds, begin, side="right")) - 1
                    lo, hi = bounds[d], bounds[d + 1]
                    if end <= hi and (begin == lo or data[begin - 1] == 32) and (end == hi or data[end] == 32):
                        for one in owners[own[k]]:
                            hits.setdefault((d, one), set()).add(own[k])
            if hits:
                keys = sorted(hits)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array([d for d, _ in keys])), pa.array([names[k] for _, k in keys], item_type),
                     pa.array([len(hits[k]) for k in keys], pa.int32()), pa.array([of[k] for _, k in keys], pa.int32())],
                    names=[f.name for f in schema])

    return norm.mapInArrow(run, schema)


def find_leaks(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id",
               n: int = N_WORDS, least: int = LEAST_WORDS, pattern_bytes: int = PATTERN_BYTES) -> DataFrame:
    """(id, item_id, windows_found, windows): every document and item that share a word window.

    The search is one pass over the texts without a shuffle for about every `pattern_bytes`
    of benchmark windows, split by a hash of the item; the driver holds the windows of one
    pass at a time, and several passes read the normalised texts from one table.
    """
    item = bench.schema[item_col].dataType
    schema = _schema(docs, id_col, item)
    norm = docs.select(id_col, normalised(F.col(text_col)).alias("__norm")).where("__norm <> ''")
    found = windows(bench, item_col, "text", n, least)
    total = found.agg(F.sum(F.length("pattern") + 1)).first()[0]
    if not total:
        return docs.sparkSession.createDataFrame([], schema)
    passes = -(-int(total) // pattern_bytes)
    if passes > 1:
        norm, found = staged(norm, "norm"), staged(found.withColumn("__pass", F.pmod(F.xxhash64("item_id"), F.lit(passes))), "windows")
    out = None
    for k in range(passes):
        owners: dict[bytes, list[int]] = {}
        names, of, number = [], [], {}
        for r in (found if passes == 1 else found.where(F.col("__pass") == k)).select("item_id", "pattern").toLocalIterator():
            if r[0] not in number:
                number[r[0]] = len(names)
                names.append(r[0])
                of.append(0)
            i = number[r[0]]
            of[i] += 1
            owners.setdefault(r[1].encode(), []).append(i)
        if owners:
            one = _scan(norm, schema, item, list(owners), list(owners.values()), names, of)
            # a pass is done before the next one's windows are fetched
            one = staged(one, "leaks") if passes > 1 else one
            out = one if out is None else out.unionByName(one)
    if passes > 1:
        discard(norm, found)
    return out


def drop_leaks(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", **kw) -> DataFrame:
    """The rows of docs that share no window with any item; rows with null id are kept."""
    return without(docs, find_leaks(docs, bench, id_col, **kw).select(id_col).distinct(), id_col)


ORACLE = r"""
WITH item AS (
  SELECT item_id, string_split(trim(regexp_replace(lower(text), '[^\p{L}\p{N}]+', ' ', 'g')), ' ') AS w
  FROM benchmark WHERE text IS NOT NULL),
win AS (
  SELECT DISTINCT item_id, array_to_string(list_slice(w, i + 1, i + 8), ' ') AS pattern
  FROM (SELECT item_id, w, unnest(range(0, greatest(len(w) - 8, 0) + 1)) AS i FROM item WHERE len(w) >= 4)),
many AS (SELECT item_id, count(*) AS windows FROM win GROUP BY item_id),
doc AS (
  SELECT doc_id, ' ' || trim(regexp_replace(lower(text), '[^\p{L}\p{N}]+', ' ', 'g')) || ' ' AS t
  FROM documents WHERE text IS NOT NULL),
dw AS (SELECT doc_id, string_split(trim(t), ' ') AS w FROM doc),
dwin AS (
  SELECT DISTINCT doc_id, array_to_string(list_slice(w, i + 1, i + 8), ' ') AS pattern
  FROM (SELECT doc_id, w, unnest(range(0, greatest(len(w) - 8, 0) + 1)) AS i FROM dw)),
hit AS (
  SELECT d.doc_id, w.item_id, w.pattern FROM dwin d JOIN win w USING (pattern)
  UNION
  SELECT d.doc_id, w.item_id, w.pattern FROM doc d JOIN win w ON contains(d.t, ' ' || w.pattern || ' ')
  WHERE len(string_split(w.pattern, ' ')) < 8)
SELECT h.doc_id, h.item_id, CAST(count(*) AS INTEGER) AS windows_found, CAST(any_value(m.windows) AS INTEGER) AS windows
FROM hit h JOIN many m USING (item_id) GROUP BY h.doc_id, h.item_id
"""
