"""Edges packed by hash classes of both ends, and common neighbours counted where two classes meet.

A block holds the edges from one class to another as sorted lists; it is written once, to
the shared folder, and read by every task that needs it. No wedge and no partial sum is
shuffled: a task has one pair of classes, goes through all classes of the third vertex and
ends with the whole sums of its edges. The classes grow with the edges, so that a task's
memory doesn't.
"""

from __future__ import annotations

import gc
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockstride.functions.scratch import cut, discard

INTEGRAL = ("tinyint", "smallint", "int", "bigint")
BLOCK_EDGES = 1_000_000
CHUNK = 1 << 15

SYMMETRIC = {"product": np.multiply, "count": lambda a, b: np.ones(len(a)), "min": np.minimum, "sum": np.add}


def mixed(ids: np.ndarray, seed: int = 0) -> np.ndarray:
    """A hash whose high half is well mixed, as numbers under 2**31."""
    x = ids.astype(np.uint64) + np.uint64(seed) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return (x >> np.uint64(33)).astype(np.int64)


def _planes(a: np.ndarray) -> bytes:
    """Equal bytes of all numbers side by side, squeezed."""
    return pa.compress(np.ascontiguousarray(a.view(np.uint8).reshape(len(a), a.itemsize).T).tobytes(), codec="zstd", asbytes=True)


def _unplanes(raw: bytes, n: int, dtype) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    flat = np.frombuffer(pa.decompress(raw, n * size, codec="zstd", asbytes=True), dtype=np.uint8) if n else np.empty(0, np.uint8)
    return np.ascontiguousarray(flat.reshape(size, n).T).view(dtype).reshape(n)


LISTS = "n bigint, srcs binary, n_src bigint, lens binary, dsts binary, n_dst bigint, codes binary, weights binary"


def pack(src: np.ndarray, dst: np.ndarray, w: np.ndarray, parallel: str = "keep") -> dict:
    """Lists by source: the sources, their lengths, the different targets, each list as steps between the targets' places, weights.

    `parallel` edges are kept, made one by the 'sum' of their weights, or one of weight 'one'.
    """
    dsts, code = np.unique(dst, return_inverse=True)
    srcs, at = np.unique(src, return_inverse=True)
    key = at.astype(np.int64) * len(dsts) + code
    order = np.argsort(key, kind="stable")
    at, code, w = at[order], code[order].astype(np.int32), w[order]
    new = np.flatnonzero(np.diff(key[order], prepend=-1))
    if parallel != "keep" and len(new) < len(w):
        at, code, w = at[new], code[new], np.add.reduceat(w, new) if parallel == "sum" else w[new]
    steps = np.diff(code, prepend=np.int32(0))
    first = np.flatnonzero(np.diff(at, prepend=-1))
    steps[first] = code[first]
    return {"n": len(w), "srcs": _planes(np.diff(srcs, prepend=0)), "n_src": len(srcs), "lens": _planes(np.bincount(at, minlength=len(srcs)).astype(np.int32)),
            "dsts": _planes(np.diff(dsts, prepend=0)), "n_dst": len(dsts), "codes": _planes(steps), "weights": _planes(w)}


class Lists:
    """A packed block in memory: targets of the i-th source are dsts[code[ptr[i]:ptr[i + 1]]]."""

    def __init__(self, r: dict | None):
        if r is None:
            r = pack(*(np.empty(0, t) for t in (np.int64, np.int64, np.float64)))
        n, k = r["n"], r["n_src"]
        self.srcs, self.dsts = np.cumsum(_unplanes(r["srcs"], k, np.int64)), np.cumsum(_unplanes(r["dsts"], r["n_dst"], np.int64))
        self.lens = _unplanes(r["lens"], k, np.int32).astype(np.int64)
        self.ptr = np.concatenate(([0], np.cumsum(self.lens)))
        steps = _unplanes(r["codes"], n, np.int32)
        run = np.cumsum(steps, dtype=np.int64)
        before = np.concatenate(([0], run))[self.ptr[:-1]]  # what the lists before have added up to
        self.code = (run - np.repeat(before, self.lens)).astype(np.int64)
        self.w = _unplanes(r["weights"], n, np.float64)

    def edges(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return np.repeat(self.srcs, self.lens), self.dsts[self.code], self.w


def _arrays(batch: pa.RecordBatch) -> list[np.ndarray]:
    return [batch.column(k).to_numpy(zero_copy_only=False) for k in range(batch.num_columns)]


def _row(**values) -> pa.RecordBatch:
    kinds = {bytes: pa.binary(), int: pa.int64()}
    return pa.RecordBatch.from_arrays([pa.array([v], kinds[type(v)]) for v in values.values()], names=list(values))


def _gathered(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[list[np.ndarray]]:
    """Columns of the batches, joined into runs of about `most` rows."""
    held, n = [], 0
    for b in batches:
        held.append(_arrays(b))
        n += b.num_rows
        if n >= most:
            yield [np.concatenate(c) for c in zip(*held)]
            held, n = [], 0
    if n:
        yield [np.concatenate(c) for c in zip(*held)]


class EdgeBlocks:
    """The edges (src, dst, weight) of integral ids, packed by (class of src, class of dst) or, with `by_target`, by class of dst alone; `parallel` as in pack."""

    def __init__(self, edges: DataFrame, parallel: str = "keep", by_target: bool = False, block_edges: int | None = None, classes: Callable[[int], int] | None = None):
        most = block_edges or BLOCK_EDGES
        spark = self.spark = edges.sparkSession
        e = edges.select(F.col("src").cast("bigint").alias("src"), F.col("dst").cast("bigint").alias("dst"), F.col("weight").cast("double").alias("weight")).where("src is not null and dst is not null")

        def packed(batches):
            for src, dst, w, null in _gathered(batches, most):
                yield _row(nulls=int(null.sum()), **pack(src, dst, w, parallel))

        runs = cut(e.withColumn("null", F.col("weight").isNull()).mapInArrow(packed, f"nulls bigint, {LISTS}"), "runs")
        n, nulls = runs.agg(F.sum("n"), F.sum("nulls")).first()
        self.n, self.nulls = n, nulls = n or 0, nulls or 0
        _collect(spark)
        # a class by target alone holds all edges to it
        self.p = p = classes(n) if classes else max(1, math.ceil(n / (2 * most) if by_target else math.sqrt(n / most)))

        def split(batches):
            for b in batches:
                for r in b.to_pylist():
                    src, dst, w = Lists(r).edges()
                    key = mixed(dst) % p if by_target else mixed(src) % p * p + mixed(dst) % p
                    order = np.argsort(key, kind="stable")
                    src, dst, w, key = src[order], dst[order], w[order], key[order]
                    ends = np.flatnonzero(np.diff(key, append=-1)) + 1
                    for lo, hi in zip(np.concatenate(([0], ends[:-1])), ends):
                        yield _row(block=int(key[lo]), **pack(src[lo:hi], dst[lo:hi], w[lo:hi]))

        def merged(batches):
            block, held = None, []

            def done():
                return _row(block=block, **pack(*(np.concatenate(c) for c in zip(*(Lists(r).edges() for r in held))), parallel))

            for b in batches:
                for r in b.to_pylist():
                    if r["block"] != block and held:
                        yield done()
                        held = []
                    block = r["block"]
                    held.append(r)
            if held:
                yield done()

        count = p if by_target else p * p
        parts = max(1, min(count, int(spark.conf.get("spark.sql.shuffle.partitions"))))
        small = runs.mapInArrow(split, f"block bigint, {LISTS}").repartition(parts, "block").sortWithinPartitions("block")
        self.table = cut(small.mapInArrow(merged, f"block bigint, {LISTS}"), "blocks")
        discard(runs)
        _collect(spark)
        self.files = {r["block"]: r["f"] for r in self.table.select("block", F.input_file_name().alias("f")).collect()}

    def reader(self) -> Callable[[int], Lists]:
        files = self.files

        def read(block: int) -> Lists:
            if block not in files:
                return Lists(None)
            import urllib.parse

            import pyarrow.parquet as pq
            from pyarrow import fs

            uri = files[block]
            f, path = fs.FileSystem.from_uri(uri) if not uri.startswith("file:") else (fs.LocalFileSystem(), urllib.parse.unquote(urllib.parse.urlparse(uri).path))
            return Lists(pq.read_table(path, filesystem=f, filters=[("block", "=", block)]).to_pylist()[0])

        return read

    def run(self, tasks: list, work: Callable, ddl: str) -> DataFrame:
        """work(*task) gives tuples of arrays; each task of the list is one of Spark's."""
        if not tasks:
            return self.spark.createDataFrame([], ddl)
        names = [x.split()[0] for x in ddl.split(",")]

        def each(batches):
            for b in batches:
                for t in b.column(0).to_pylist():
                    for columns in work(*tasks[t]):
                        for lo in range(0, len(columns[0]), 1 << 16):
                            yield pa.RecordBatch.from_arrays([pa.array(c[lo : lo + (1 << 16)]) for c in columns], names=names)

        return self.spark.range(0, len(tasks), 1, len(tasks)).mapInArrow(each, ddl)

    def discard(self) -> None:
        discard(self.table)


def _collect(spark) -> None:
    """Shuffles that no frame needs any more leave the disk."""
    gc.collect()
    spark._jvm.System.gc()


def _spread(starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """The places starts[i], ..., starts[i] + lens[i] - 1 of all i in one array."""
    ends = np.cumsum(lens)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - lens), lens)


def _cuts(lens: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Ranges whose lengths sum to about `most`."""
    ends, lo = np.cumsum(lens), 0
    while lo < len(lens):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, "right")))
        yield lo, hi
        lo = hi


def _places(ids: np.ndarray, among: np.ndarray) -> np.ndarray:
    """Place of each id in a sorted array, -1 where it isn't there."""
    if not len(among):
        return np.full(len(ids), -1)
    at = np.minimum(np.searchsorted(among, ids), len(among) - 1)
    return np.where(among[at] == ids, at, -1)


class _Table:
    """Membership of (list, target) pairs: some hashed flags for each list, side by side, tell most others apart; a search settles the rest."""

    def __init__(self, lists: np.ndarray, codes: np.ndarray, n_lists: int, wide: int):
        self.wide, self.keys = wide, lists * wide + codes
        self.room = 1 << max(4, (16 * len(lists) // max(1, n_lists)).bit_length())
        self.flags = np.zeros(n_lists * self.room, np.bool_)
        self.flags[lists * self.room + self.slots(codes)] = True

    def slots(self, codes: np.ndarray) -> np.ndarray:
        return ((codes.astype(np.uint32) * np.uint32(0x9E3779B1)) >> np.uint32(8)).astype(np.int64) & (self.room - 1)

    def find(self, lists: np.ndarray, lens: np.ndarray, slots: np.ndarray, codes: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of the targets codes[at], in runs that belong to `lists`: which are in their list, the runs they are of, and their places among the keys."""
        maybe = np.flatnonzero(self.flags[np.repeat(lists * self.room, lens) + slots[at]])
        run = np.searchsorted(np.cumsum(lens), maybe, "right")
        code = codes[at[maybe]]
        found = _places(lists[run] * self.wide + code, self.keys)
        found[code < 0] = -1
        there = found >= 0
        return maybe[there], run[there], found[there]


def _common(a: np.ndarray, b: np.ndarray, x: Lists, y: Lists, f, total: np.ndarray, count: np.ndarray) -> None:
    """Adds to total and count what the lists a[i] of x and b[i] of y have in common; -1 is no list. The shorter list is gone through."""
    code_y = _places(y.dsts, x.dsts)[y.code] if len(y.code) else y.code
    wide = max(1, len(x.dsts))
    known = np.flatnonzero((a >= 0) & (b >= 0))
    la, lb = x.lens[a[known]], y.lens[b[known]]
    here = np.flatnonzero(code_y >= 0)  # the other targets of y are none of x
    in_y = np.repeat(np.arange(len(y.srcs)), y.lens)[here], code_y[here], len(y.srcs), wide
    in_x = np.repeat(np.arange(len(x.srcs)), x.lens), x.code, len(x.srcs), wide
    for mine, own, code, ptr, lens, other, there, place, w_own, w_other in (
        (known[la <= lb], a, x.code, x.ptr, x.lens, b, in_y, here, x.w, y.w),
        (known[la > lb], b, code_y, y.ptr, y.lens, a, in_x, None, y.w, x.w),
    ):
        if not len(mine) or not len(there[0]):
            continue
        table = _Table(*there)
        slots = table.slots(code)
        mine = mine[np.argsort(other[mine], kind="stable")]  # look-ups of one list follow each other
        length = lens[own[mine]]
        for lo, hi in _cuts(length, CHUNK):
            part, n = mine[lo:hi], length[lo:hi]
            at = _spread(ptr[own[part]], n)
            hit, pair, found = table.find(other[part], n, slots, code, at)
            if len(hit):
                s = f(w_own[at[hit]], w_other[found if place is None else place[found]])
                total[part] += np.bincount(pair, s, len(part))
                count[part] += np.bincount(pair, minlength=len(part))


def adjacent_sums(blocks: EdgeBlocks, f, splits: int = 1, s: int = 0, empty: bool = False) -> DataFrame:
    """(dst, b, score, mutual) of all edges b -> dst: sum of f(w(dst, x), w(b, x)) over the x that both have an edge to, and their number.

    f is symmetric, so the two edges of a pair share one pass. Edges without an x are left
    out unless `empty`. With `splits` only targets of one class.
    """
    p, read = blocks.p, blocks.reader()

    def work(i, j):
        # pairs {a of class i, b of class j} and which of the two directions have an edge
        ends = []
        for block, back in ((i * p + j, False), (j * p + i, True)):
            src, dst, _ = read(block).edges()
            ends.append((dst, src) if back else (src, dst))
        a, b = (np.concatenate(c) for c in zip(*ends))
        if i == j:
            a, b = np.minimum(a, b), np.maximum(a, b)
        if not len(a):
            return
        (av, a), (bv, b) = (np.unique(c, return_inverse=True) for c in (a, b))
        pair, at = np.unique(a.astype(np.int64) * len(bv) + b, return_inverse=True)
        # of a -> b the target is b
        to_b, to_a = np.zeros(len(pair), bool), np.zeros(len(pair), bool)
        half = len(ends[0][0])
        if i == j:
            rising = ends[0][0] < ends[0][1]
            to_b[at[:half][rising]] = True
            to_a[at[:half][~rising]] = True
        else:
            to_b[at[:half]] = True
            to_a[at[half:]] = True
        a, b = pair // len(bv), pair % len(bv)
        if splits > 1:
            to_a &= (mixed(av, 1) % splits == s)[a]
            to_b &= (mixed(bv, 1) % splits == s)[b]
            keep = to_a | to_b
            a, b, to_a, to_b = a[keep], b[keep], to_a[keep], to_b[keep]
        total, count = np.zeros(len(a)), np.zeros(len(a), np.int64)
        for k in range(p):
            x, y = read(i * p + k), read(j * p + k)
            _common(_places(av, x.srcs)[a], _places(bv, y.srcs)[b], x, y, f, total, count)
        for t, o, tv, ov, there in ((a, b, av, bv, to_a), (b, a, bv, av, to_b)):
            there = there if empty else there & (count > 0)
            yield tv[t[there]], ov[o[there]], total[there], count[there]

    return blocks.run([(i, j) for i in range(p) for j in range(i, p)], work, "dst bigint, b bigint, score double, mutual bigint")


def two_hop_sums(blocks: EdgeBlocks, f, top_k: int | None = None, splits: int = 1, s: int = 0, rounding: Callable | None = None) -> DataFrame:
    """(dst, b, score, mutual) of all dst <> b that a vertex u has an edge to: sum of f(w(u, dst), w(u, b)) over these u, and their number.

    The blocks are those by target. A task has one class of targets and a slice of it after
    another meets all classes; with `top_k` only the best b of each target by rounded score, then b, leave it.
    """
    p, read = blocks.p, blocks.reader()
    rounding = rounding or (lambda v: v)

    def grouped(key, v):
        order = np.argsort(key, kind="stable")
        key, v = key[order], v[order]
        first = np.flatnonzero(np.diff(key, prepend=-1))
        return key[first], np.add.reduceat(v, first) if len(v) else v, np.diff(first, append=len(key))

    def best(a, b, score, n):
        q = rounding(score)
        order = np.lexsort((b, -q, a))
        a = a[order]
        first = np.flatnonzero(np.diff(a, prepend=-1))
        rank = np.arange(len(a)) - np.repeat(first, np.diff(first, append=len(a)))
        keep = order[rank < top_k]
        return b[keep], score[keep], n[keep], a[rank < top_k]

    def work(i, part, parts):
        u, t, w = read(i).edges()
        mine = mixed(t, 2) % parts == part
        if splits > 1:
            mine &= mixed(t, 1) % splits == s
        u, t, w = u[mine], t[mine], w[mine]
        av, a = np.unique(t, return_inverse=True)
        kept = None
        for j in range(p):
            y = read(j)
            at = _places(u, y.srcs)
            known = np.flatnonzero(at >= 0)
            known = known[np.argsort(a[known], kind="stable")]
            lens = y.lens[at[known]]
            wide = max(1, len(y.dsts))
            # all pairs of one target fall into one round
            ends = np.flatnonzero(np.diff(a[known], append=-1)) + 1
            sizes = np.add.reduceat(lens, np.concatenate(([0], ends[:-1]))) if len(ends) else lens[:0]
            for lo, hi in _cuts(sizes, 1 << 21):
                rows = slice(ends[lo - 1] if lo else 0, ends[hi - 1])
                k, n = known[rows], lens[rows]
                here = _spread(y.ptr[at[k]], n)
                key, v, count = grouped(np.repeat(a[k] * wide, n) + y.code[here], f(np.repeat(w[k], n), y.w[here]))
                x, b = key // wide, y.dsts[key % wide]
                other = av[x] != b
                x, b, v, count = x[other], b[other], v[other], count[other]
                if top_k is None:
                    yield av[x], b, v, count
                else:
                    b, v, count, x = best(x, b, v, count)
                    kept = [np.concatenate(c) for c in zip(kept, (x, b, v, count))] if kept else [x, b, v, count]
            if kept and j + 1 < p:
                b, v, count, x = best(*kept)
                kept = [x, b, v, count]
        if kept:
            b, v, count, x = best(*kept)
            yield av[x], b, v, count

    # each task reads all blocks: no more parts than keep its own edges few
    parts = max(1, math.ceil(24 / p)) if blocks.n > 1_000_000 else 1
    return blocks.run([(i, q, parts) for i in range(p) for q in range(parts)], work, "dst bigint, b bigint, score double, mutual bigint")
