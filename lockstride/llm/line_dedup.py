"""Fuzzy line deduplication: pigeonhole blocks of words, edit similarity, one line kept per group.

A line is what stands between newlines. It is normalised to its lower-cased words. Lines
with equal words form a class at once. A pair of classes counts when its edit similarity
(1 - Levenshtein distance / longer length, over normalised characters) reaches
`similarity`, so it may cost t edits, t following from the longer length. Candidates
share one of S(t) blocks of whole words: the first half of the blocks is counted from the
line's head, the second half from its tail. Every pair that keeps its number of words and
changes fewer than S(t) of them is sure to be found; S(t) is t + 1 on lines of up to 79
characters, so there the search is exact. On longer lines it grows more slowly: a
pair that spends all its t edits on places drawn at random is found with a chance of at
least 1 - `missed`. Where a word is split, joined, put in or left out, the blocks before
the change still agree from the head and those behind it from the tail. Candidates whose
letter counts differ by more than t edits could change are dropped before the distance
is taken. Lines that share a block with many others are not paired up: they meet in one
place with their texts, where no two that are connected already are compared, so rows grow
with the lines and no link is lost. Groups are connected components; of each group the
occurrence with the least (document, line) stays.

Lines of fewer than `least_words` words (blank ones too) are no evidence and always stay.
Null and empty texts have no lines to drop. Repeated rows of one document id count as one
document. Other columns are carried along untouched.
"""

from __future__ import annotations

from functools import lru_cache
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import edit, simhash
from .bpe import text_batches
from .support import BROADCAST_IDS, chunks, codepoints, components, discard, free_shuffles, fresh, mix64, runs, staged

LEAST_WORDS = 3
SIMILARITY = 0.95
MISSED = 0.1
PAIR_CHUNK = 4_000_000
# from so many different lines on, the lines of a block are connected in one place instead of being paired up
CROWD = 32
# pairs looked at in one go among the lines of such a block
CROWD_PAIRS = 500_000
# texts are gone over in pieces that fit the cache
PIECE_CHARS = 100_000
# a block row is 40 bits of hash over the line's length, so one sort brings a block's lines together by length
LENGTH_BITS = 23
# letters are counted in so many classes, half of them packed into each of two numbers, in so many bits each
LETTER_CLASSES, LETTER_BITS = 24, 5
VERIFY_BYTES = 20_000_000
# blocks packed at once by a task, blocks a bucket should hold, blocks a line has on average
PACK_ROWS, BUCKET_ROWS, BLOCKS_A_LINE = 1_500_000, 250_000, 12
LEAST_BUCKETS = 256
_EXACT_T = 40


def edits(length, similarity: float) -> np.ndarray:
    return np.floor(np.asarray(length) * (1 - similarity) + 1e-9).astype(np.int64)


@lru_cache(maxsize=4)
def _block_table(missed: float):
    """S(t) for t up to _EXACT_T by inclusion and exclusion; beyond it, the largest t that so many blocks serve."""
    few = [1]
    for t in range(1, _EXACT_T + 1):
        s = 2
        while s <= t and sum((-1) ** j * comb(s, j) * (1 - j / s) ** t for j in range(s + 1)) > missed:
            s += 1
        few.append(max(s, few[-1]))
    s = np.arange(few[-1], 200_000)
    return np.array(few), s, s * np.log(s / -np.log(missed))


def blocks_needed(t: np.ndarray, missed: float = MISSED) -> np.ndarray:
    """S(t): the fewest blocks of which t random places leave one alone with a chance of 1 - missed; t + 1 leave one for sure."""
    few, s, serves = _block_table(missed)
    many = s[np.minimum(np.searchsorted(serves, t), len(s) - 1)]
    return np.where(t <= _EXACT_T, few[np.clip(t, 0, _EXACT_T)], many)


@lru_cache(maxsize=2)
def _letter_table(half: int) -> np.ndarray:
    cp = np.arange(len(simhash.word_table()), dtype=np.uint64)
    own = cp % np.uint64(LETTER_CLASSES) // np.uint64(LETTER_CLASSES // 2) == half
    return np.where(simhash.word_table() & own, np.uint64(1) << np.uint64(LETTER_BITS) * (cp % np.uint64(LETTER_CLASSES // 2)), np.uint64(0))


class Lines:
    """All lines of some texts: text and line number, words, characters, keys, letter counts."""

    def __init__(self, texts: list[str]):
        cp = codepoints("\n".join([t.lower() for t in texts]))
        ends = np.flatnonzero(cp == 10)
        own = np.fromiter((t.count("\n") + 1 for t in texts), dtype=np.int64, count=len(texts))
        self.text = np.repeat(np.arange(len(texts)), own)
        self.number = (np.arange(len(self.text)) - np.repeat(np.cumsum(own) - own, own)).astype(np.int32)
        inside = np.zeros(len(cp) + 2, dtype=bool)
        inside[1:-1] = simhash.word_table()[cp]
        edges = np.flatnonzero(inside[1:] != inside[:-1])
        a, b = edges[::2], edges[1::2]
        power, inverse = simhash.powers(len(cp) + 1)
        with np.errstate(over="ignore"):
            prefix = prefix_sums(cp + np.uint64(1), power[:len(cp)])
            self.h = mix64((prefix[b] - prefix[a]) * inverse[a])
        upto = np.concatenate([[0], np.searchsorted(a, ends), [len(a)]])[:len(self.text) + 1]
        self.begin, self.count = upto[:-1], np.diff(upto)
        chars = np.concatenate([[0], np.cumsum(b - a)])
        self.length = chars[self.begin + self.count] - chars[self.begin] + np.maximum(self.count - 1, 0)
        self.rank = np.arange(len(a)) - np.repeat(self.begin, self.count)
        self.cp, self.ends = cp, ends

    def letters(self, half: int) -> np.ndarray:
        """Letter counts of the lines by class, packed: a sum of powers that other counts share only beyond a class's bits."""
        if not len(self.text):
            return np.zeros(0, np.int64)
        upto = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_letter_table(half)[self.cp], dtype=np.uint64)])
        return np.diff(upto[np.concatenate([[0], self.ends, [len(self.cp)]])]).view(np.int64)

    def key(self, k: int) -> np.ndarray:
        """Order-sensitive keys of the lines' word sequences, on the k-th base."""
        s = prefix_sums(self.h, simhash.line_powers(k, int(self.count.max(initial=0)) + 1)[self.rank])
        return mix64(s[self.begin + self.count] - s[self.begin]).view(np.int64)


def prefix_sums(h: np.ndarray, power: np.ndarray) -> np.ndarray:
    out = np.zeros(len(h) + 1, np.uint64)
    with np.errstate(over="ignore"):
        np.cumsum(h * power, dtype=np.uint64, out=out[1:])
    return out


def _present(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(id_col, text_col)


def _field(df: DataFrame, col: str, name: str) -> T.StructField:
    return T.StructField(name, df.schema[col].dataType)


def line_rows(docs: DataFrame, id_col: str, text_col: str, least_words: int) -> DataFrame:
    """(doc, line, k0, k1) of every line with enough words; one pass, no shuffle."""
    schema = T.StructType([_field(docs, id_col, "doc"), T.StructField("line", T.IntegerType()),
                           *(T.StructField(c, T.LongType()) for c in ("k0", "k1"))])

    def run(batches):
        for batch in batches:
            for lo, _, texts in text_batches(batch, most=PIECE_CHARS):
                x = Lines(texts)
                ok = x.count >= least_words
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(x.text[ok] + lo)), *(pa.array(c[ok]) for c in (x.number, x.key(0), x.key(1)))], names=[f.name for f in schema])

    return _present(docs, id_col, text_col).mapInArrow(run, schema)


def letter_gap(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """At most the summed differences of the letter counts a and b, of one half.

    Of all differences by class that give the same packed one, the digits nearest to 0
    have the least sum, but for one at most for each digit that lies in the middle.
    """
    left, gap, half = a - b, np.zeros(len(a), dtype=np.int64), 1 << LETTER_BITS - 1
    for _ in range(LETTER_CLASSES // 2 - 1):
        d = ((left + half) & 2 * half - 1) - half
        gap += np.abs(d) - (d == -half)
        left = (left - d) >> LETTER_BITS
    return gap + np.abs(left)


def could_be_near(a, b, t: np.ndarray) -> np.ndarray:
    """False where t edits can't turn letter counts a (both halves) into b: an edit moves two counts by one at most."""
    return letter_gap(a[0], b[0]) + letter_gap(a[1], b[1]) <= 2 * t


def block_keys(h, rank, begin, count, length, similarity: float, missed: float = MISSED):
    """(line, key) of the blocks of lines begin, count, length: hash and length, see LENGTH_BITS.

    A partner may have a word more or less and be shorter or longer, which moves S and
    with it the words a block has; blocks of all these sizes are given.
    """
    most = edits(np.floor(length / similarity + 1e-9), similarity)
    few, many = blocks_needed(np.maximum(edits(length, similarity), 1), missed), blocks_needed(np.maximum(most, 1), missed)
    low, high = np.maximum((count - 1) // many, 1), np.maximum(count // few, 1)
    sizes = np.where((most > 0) & (count > 0), high - low + 1, 0)
    line = np.repeat(np.arange(len(count)), sizes)
    g = np.arange(len(line)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + low[line]
    parts = np.minimum(count[line] // g, many[line])
    place = np.arange(int(parts.sum())) - np.repeat(np.cumsum(parts) - parts, parts)
    line, g, head = np.repeat(line, parts), np.repeat(g, parts), np.repeat((parts + 1) // 2, parts)
    tail = place >= head
    place = np.where(tail, place - head, place)
    start = np.where(tail, count[line] - (place + 1) * g, place * g)
    power, inverse = simhash.powers(int(count.max(initial=0)) + 1)
    s, at = prefix_sums(h, power[rank]), begin[line] + start
    with np.errstate(over="ignore"):
        own = (s[at + g] - s[at]) * inverse[start]
        salt = mix64((g.astype(np.uint64) << np.uint64(33)) | (place.astype(np.uint64) << np.uint64(1)) | tail.astype(np.uint64))
        key = mix64(own ^ salt) >> np.uint64(24)
    return line, ((key << np.uint64(LENGTH_BITS)) | np.minimum(length[line], (1 << LENGTH_BITS) - 1).astype(np.uint64)).view(np.int64)


class Seen:
    """Keys met lately, one to a slot: tells repeats where it still holds them, and never a new key for a repeat."""

    SLOTS = 1 << 17

    def __init__(self):
        self.key = np.zeros(self.SLOTS, dtype=np.int64)
        self.at = np.zeros(self.SLOTS, dtype=np.int64)

    def new(self, key: np.ndarray) -> np.ndarray:
        slot, i = key & (self.SLOTS - 1), np.arange(len(key))
        fresh_ones = self.key[slot] != key
        self.key[slot], self.at[slot] = key, i
        return fresh_ones & ((self.at[slot] == i) | (self.key[slot] != key))


def blocks(docs: DataFrame, id_col: str, text_col: str, least_words: int, similarity: float, missed: float = MISSED, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """(bucket, keys, lines): the blocks of every line that can have a near-equal partner; a task leaves out most repeats of a line.

    A row holds the keys of one range of hashes and, beside each, the k0 of its line, both as
    packed numbers in the order of the keys, so the shuffle moves few rows of many blocks.
    """

    def run(batches):
        seen, held, size = Seen(), [], 0
        for batch in batches:
            for _, _, texts in text_batches(batch, most=PIECE_CHARS):
                x = Lines(texts)
                k0 = x.key(0)
                once = np.flatnonzero(x.count >= least_words)
                once = once[seen.new(k0[once])]
                line, key = block_keys(x.h, x.rank, x.begin[once], x.count[once], x.length[once], similarity, missed)
                held.append((key, k0[once][line]))
                size += len(key)
                if size > PACK_ROWS:
                    yield packed(held)
                    held, size = [], 0
        if size:
            yield packed(held)

    def packed(parts):
        key, k0 = (np.concatenate(c) for c in zip(*parts))
        order = np.argsort(key)
        key, k0 = key[order], k0[order]
        bucket = ((key >> LENGTH_BITS).astype(np.uint64) * np.uint64(buckets) >> np.uint64(40)).astype(np.int32)
        edge = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1], [True]])).astype(np.int32)
        cell = [pa.Array.from_buffers(pa.binary(), len(edge) - 1, [None, pa.py_buffer(edge * np.int32(8)), pa.py_buffer(c)]) for c in (key, k0)]
        return pa.RecordBatch.from_arrays([pa.array(bucket[edge[:-1]]), *cell], names=["bucket", "keys", "lines"])

    return _present(docs, id_col, text_col).mapInArrow(run, "bucket int, keys binary, lines binary")


def candidates(rows: DataFrame, similarity: float = SIMILARITY, crowd: int = CROWD) -> DataFrame:
    """(a, b, crowded): pairs of lines of the packed blocks that share one, with lengths in bounds; where crowded, a is a block and b one of its lines.

    Blocks of one bucket are brought together and sorted by hash and length, so each line meets
    only lines of its block and of a length within reach; the pairs are made on arrays. A block
    is cut where a length is out of reach of the one before; with `crowd` lines or more, what
    remains is given line by line.
    """
    rows = rows.repartition("bucket").sortWithinPartitions("bucket")

    def met(key, k0):
        """Rows of blocks that two different lines share, by block and length; most blocks have one line only."""
        shared = key[1:] >> LENGTH_BITS == key[:-1] >> LENGTH_BITS
        keep = np.append(shared, False) | np.insert(shared, 0, False)
        key, k0 = key[keep], k0[keep]
        order = np.lexsort((k0, key))
        key, k0 = key[order], k0[order]
        first = np.append(True, (key[1:] != key[:-1]) | (k0[1:] != k0[:-1]))[:len(key)]
        return key[first], k0[first]

    def pairs(key, k0):
        n, block, length = len(key), key >> LENGTH_BITS, key & (1 << LENGTH_BITS) - 1
        most = np.minimum(np.floor(length / similarity + 1e-9).astype(np.int64), (1 << LENGTH_BITS) - 1)
        start = np.flatnonzero(np.append(True, (block[1:] != block[:-1]) | (length[1:] > most[:-1]))[:n])
        lines = np.diff(np.append(start, n))
        begin, crowded = np.repeat(start, lines), np.repeat(lines >= crowd, lines)
        yield key[begin[crowded]], k0[crowded], True
        end = begin + np.repeat(lines, lines)
        upto = np.minimum(np.searchsorted(key, key - length + most, side="right"), end)
        count = np.where(crowded, 0, upto - np.arange(n) - 1)
        total = np.cumsum(count)
        lo = 0
        while lo < n:
            hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + PAIR_CHUNK, side="right")))
            left, right = _ahead(lo, count[lo:hi])
            yield np.minimum(k0[left], k0[right]), np.maximum(k0[left], k0[right]), False
            lo = hi

    def run(batches):
        held, own = [], None
        for batch in batches:
            for bucket, keys, lines in zip(*(batch.column(i).to_pylist() for i in range(3))):
                if bucket != own and held:
                    yield from out(held)
                    held = []
                own = bucket
                held.append((keys, lines))
        if held:
            yield from out(held)

    def out(parts):
        key, k0 = (np.frombuffer(b"".join(c), dtype=np.int64) for c in zip(*parts))
        order = np.argsort(key, kind="stable")
        for a, b, crowded in pairs(*met(key[order], k0[order])):
            if len(a):
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(np.full(len(a), crowded))], names=["a", "b", "crowded"])

    return rows.mapInArrow(run, "a long, b long, crowded boolean").distinct()


def _ahead(lo: int, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places lo, lo + 1, ... with each of the count[0], count[1], ... places next behind them."""
    left = np.repeat(np.arange(lo, lo + len(count)), count)
    return left, np.arange(len(left)) - np.repeat(np.cumsum(count) - count, count) + left + 1


def normalised_lines(lines: list[str]) -> list[str]:
    """Lower-cased words with one space between them."""
    cp = codepoints("\n".join([x.lower() for x in lines]))
    inside, end = simhash.word_table()[cp], cp == 10
    first_gap = np.concatenate([[False], inside[:-1]]) & ~inside & ~end
    cp = np.where(first_gap, np.uint32(32), cp)[inside | end | first_gap]
    return [x.rstrip(" ") for x in cp.tobytes().decode("utf-32-le", "surrogatepass").split("\n")]


def line_texts(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(k0, norm, letters of both halves, length) of the lines `wanted` (k0, doc, line).

    Documents without a wanted line are left out of the shuffle where their list is small
    enough for a broadcast; beyond BROADCAST_IDS the join alone sorts them out.
    """
    text = _present(docs, id_col, text_col).toDF("doc", "__text")
    ids = wanted.select("doc").distinct()
    if ids.count() <= BROADCAST_IDS:
        text = text.join(F.broadcast(ids), "doc", "left_semi")
    per = wanted.groupBy("doc").agg(F.collect_list(F.struct("line", "k0")).alias("at"))

    def run(batches):
        for batch in batches:
            lines, keys, size = [], [], 0
            for t, at in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                parts = t.split("\n")
                for x in at:
                    if x["line"] < len(parts):
                        lines.append(parts[x["line"]])
                        keys.append(x["k0"])
                        size += len(lines[-1])
                if size > PIECE_CHARS:
                    yield found(lines, keys)
                    lines, keys, size = [], [], 0
            if lines:
                yield found(lines, keys)

    def found(lines, keys):
        # rows that share an id may have other texts: only the line that was meant counts
        k0 = np.array(keys, dtype=np.int64)
        x = Lines(lines)
        cols = [pa.array(k0), pa.array(normalised_lines(lines), pa.string()), pa.array(x.letters(0)), pa.array(x.letters(1)), pa.array(x.length)]
        return pa.RecordBatch.from_arrays(cols, names=["k0", "norm", "l0", "l1", "length"]).filter(pa.array(x.key(0) == k0))

    return per.hint("merge").join(text, "doc").select("__text", "at").mapInArrow(run, "k0 long, norm string, l0 long, l1 long, length long").dropDuplicates(["k0"])


def plausible(cand: DataFrame, words: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose letter counts t edits could match."""
    meta = words.select("k0", F.struct("l0", "l1", "length").alias("m"))
    both = (cand.join(meta.toDF("a", "x").hint("merge"), "a").join(meta.toDF("b", "y").hint("merge"), "b")
            .select("a", "b", "x.l0", "x.l1", "y.l0", "y.l1", F.greatest("x.length", "y.length")).toDF("a", "b", "x0", "x1", "y0", "y1", "n"))

    def run(batches):
        for batch in batches:
            x0, x1, y0, y1, n = (batch.column(i).to_numpy() for i in range(2, 7))
            near = could_be_near((x0, x1), (y0, y1), edits(n, similarity))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(near))

    return both.mapInArrow(run, "a long, b long")


def spanning(a: list[int], b: list[int]) -> np.ndarray:
    """Positions of the pairs that join two trees of the pairs before them."""
    up: dict[int, int] = {}

    def root(x):
        r = x
        while (p := up.get(r, r)) != r:
            r = p
        while (p := up.get(x, x)) != r:
            up[x], x = r, p
        return r

    out = []
    for i, (x, y) in enumerate(zip(a, b)):
        x, y = root(x), root(y)
        if x != y:
            up[y] = x
            out.append(i)
    return np.array(out, dtype=np.int64)


def reaching(us: list[str], vs: list[str], similarity: float) -> np.ndarray:
    """True where us[i] and vs[i] reach the edit similarity; so many at once as VERIFY_BYTES allows."""
    longer = np.fromiter((max(len(u), len(v)) for u, v in zip(us, vs)), dtype=np.int64, count=len(us))
    ok = [edit.within(us[lo:hi], vs[lo:hi], edits(longer[lo:hi], similarity)) for lo, hi in chunks((2 * longer).tolist(), 2 * VERIFY_BYTES)]
    return np.concatenate(ok) if ok else np.zeros(0, dtype=bool)


def similar(pairs: DataFrame, similarity: float) -> DataFrame:
    """Of the pairs (a, b, u, v) whose texts reach the edit similarity enough (a, b) to connect all that they connect; many pairs are compared at once."""

    def run(batches):
        held, size = [], 0
        for batch in batches:
            held.append(batch)
            size += sum(batch.column(i).nbytes for i in (2, 3))
            if size > VERIFY_BYTES:
                yield near(held)
                held, size = [], 0
        if held:
            yield near(held)

    def near(batches):
        t = pa.Table.from_batches(batches)
        ok = np.flatnonzero(reaching(t.column("u").to_pylist(), t.column("v").to_pylist(), similarity))
        a, b = (t.column(c).to_numpy()[ok] for c in ("a", "b"))
        tree = spanning(a.tolist(), b.tolist())
        return pa.RecordBatch.from_arrays([pa.array(a[tree]), pa.array(b[tree])], names=["a", "b"])

    return pairs.select("a", "b", "u", "v").mapInArrow(run, "a long, b long")


def connecting(length: np.ndarray, letters, before: list[np.ndarray], similarity: float):
    """Places (i, j) of near lines that connect all that near pairs among these lines connect; yields the pairs to be compared and is sent which of them are near.

    Line by line in the order of lengths, each is held against those behind it that are within
    reach and not connected with it yet. Several lines go at once where that repeats little.
    `before` are the blocks of each line in which its pairs are compared instead: a pair with one
    in common is left out.
    """
    order = np.argsort(length, kind="stable")
    length, (p, q) = length[order], (x[order] for x in letters)
    other = _padded(before, -1)[order], _padded(before, -2)[order]
    n, most = len(length), edits(length, similarity)
    count = np.searchsorted(length, np.floor(length / similarity + 1e-9), side="right") - np.arange(n) - 1
    own, total, found = np.arange(n), np.cumsum(count), []
    lo, step = 0, 1
    while lo < n:
        within = int(np.searchsorted(total, (total[lo - 1] if lo else 0) + CROWD_PAIRS, side="right"))
        hi = max(lo + 1, min(n, lo + step, within))
        i, j = _ahead(lo, count[lo:hi])
        apart = own[i] != own[j]
        i, j = i[apart], j[apart]
        near = could_be_near((p[i], q[i]), (p[j], q[j]), most[j])
        i, j = i[near], j[near]
        here = np.ones(len(i), dtype=bool)
        left, right = other[0][i], other[1][j]
        for k in range(left.shape[1]):
            here &= (left != right[:, k:k + 1]).all(axis=1)
        i, j = i[here], j[here]
        if len(i):
            near = yield order[i], order[j]
            i, j = i[near], j[near]
        tree = spanning(own[i].tolist(), own[j].tolist())
        # more pairs than they connect: fewer lines at once, so that more pairs are known to be connected
        step = max(1, step // 4) if len(i) > 2 * len(tree) else 2 * step
        i, j, lo = i[tree], j[tree], hi
        if len(tree):
            found.append((order[i], order[j]))
            own = _merged(own, own[i].tolist(), own[j].tolist())
    return tuple(np.concatenate(c) for c in zip(*found)) if found else (np.zeros(0, np.int64),) * 2


def _padded(rows: list[np.ndarray], fill: int) -> np.ndarray:
    out = np.full((len(rows), max(map(len, rows), default=0)), fill, dtype=np.int64)
    for to, x in zip(out, rows):
        to[:len(x)] = x
    return out


def connected(crowd: list[tuple], similarity: float) -> list[tuple[np.ndarray, np.ndarray]]:
    """What connecting() gives for each of the blocks (texts, letters, lengths, before); they go on side by side, so that many pairs are compared at once."""
    out, going = [None] * len(crowd), {k: connecting(length, letters, before, similarity) for k, (_, letters, length, before) in enumerate(crowd)}
    answers = dict.fromkeys(going)
    while going:
        asked = {}
        for k, near in answers.items():
            try:
                asked[k] = going[k].send(near)
            except StopIteration as done:
                out[k] = done.value
                del going[k]
        us, vs = ([crowd[k][0][x] for k, pair in asked.items() for x in pair[side].tolist()] for side in (0, 1))
        parts = np.cumsum([len(i) for i, _ in asked.values()])
        answers = dict(zip(asked, np.split(reaching(us, vs, similarity), parts[:-1]))) if asked else {}
    return out


def _merged(own: np.ndarray, a: list[int], b: list[int]) -> np.ndarray:
    """The labels `own` after the labels a[i] and b[i], a forest, have become one."""
    up = np.arange(len(own))
    for x, y in zip(a, b):
        while up[x] != x:
            x = up[x]
        while up[y] != y:
            y = up[y]
        up[max(x, y)] = min(x, y)
    while (further := up[up]).tolist() != up.tolist():
        up = further
    return up[own]


def crowds(members: DataFrame, words: DataFrame, similarity: float) -> DataFrame:
    """(a, b): near pairs that connect all that near pairs within the blocks of `members` (a block, b line) connect.

    A pair that meets in several of these blocks is compared in the least of them.
    """
    per = members.groupBy(F.col("b").alias("k0")).agg(F.collect_set("a").alias("blocks"))
    rows = (per.join(words.hint("merge"), "k0").select(F.explode("blocks").alias("block"), "k0", "norm", "l0", "l1", "length", "blocks")
            .withColumn("blocks", F.filter("blocks", lambda x: x < F.col("block"))))
    # blocks take long for their bytes: as many tasks as the session has, not fewer by size
    rows = rows.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), "block").sortWithinPartitions("block")

    def run(batches):
        held, size = [], 0
        for _, (_, *cols) in runs(batches):
            held.append(cols)
            size += sum(c.nbytes for c in cols)
            if size > VERIFY_BYTES:
                yield near(held)
                held, size = [], 0
        if held:
            yield near(held)

    def near(held):
        crowd = [(norm.to_pylist(), (l0.to_numpy(), l1.to_numpy()), length.to_numpy(), [np.array(x, dtype=np.int64) for x in before.to_pylist()])
                 for _, norm, l0, l1, length, before in held]
        ends = [(k0.to_numpy()[i], k0.to_numpy()[j]) for (k0, *_), (i, j) in zip(held, connected(crowd, similarity))]
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*ends)], names=["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def near_lines(docs: DataFrame, classes: DataFrame, id_col: str, text_col: str, least_words: int, similarity: float, missed: float) -> DataFrame:
    """(id, root) of the classes that have a near-equal one."""
    spark = docs.sparkSession
    # the buckets grow in number with the lines, not in size
    buckets = max(LEAST_BUCKETS, min(1 << 22, classes.count() * BLOCKS_A_LINE // BUCKET_ROWS))
    raw = staged(candidates(blocks(docs, id_col, text_col, least_words, similarity, missed, buckets), similarity), "pairs")
    free_shuffles(spark)
    spot = classes.select("k0", "at.doc", "at.line")
    # merge joins at every size: no side that grows with the input is broadcast while it happens to be small
    wanted = staged(raw.select(F.explode(F.when(F.col("crowded"), F.array("b")).otherwise(F.array("a", "b"))).alias("k0")).distinct().join(spot.hint("merge"), "k0"), "wanted")
    words = staged(line_texts(docs, wanted, id_col, text_col), "words")
    discard(wanted)
    cand = staged(plausible(raw.where("not crowded").select("a", "b"), words, similarity), "plausible")
    free_shuffles(spark)
    crowded = crowds(raw.where("crowded"), words, similarity)
    near = staged(similar(cand.join(words.select(F.col("k0").alias("a"), F.col("norm").alias("u")).hint("merge"), "a")
                          .join(words.select(F.col("k0").alias("b"), F.col("norm").alias("v")).hint("merge"), "b"), similarity).union(crowded), "near")
    discard(raw, cand, words)
    free_shuffles(spark)
    root = components(near)
    discard(near)
    return root


def line_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_words: int = LEAST_WORDS,
                similarity: float = SIMILARITY, missed: float = MISSED) -> DataFrame:
    """(doc, line, first_doc, first_line, keep) of every line whose group has at least two occurrences."""
    lines = staged(line_rows(docs, id_col, text_col, least_words), "lines")
    classes = staged(lines.groupBy("k0", "k1").agg(F.min(F.struct("doc", "line")).alias("at"), F.count("*").alias("n")), "classes")
    free_shuffles(docs.sparkSession)
    root = near_lines(docs, classes, id_col, text_col, least_words, similarity, missed).withColumnRenamed("id", "k0")
    # classes joined by a fuzzy pair share a root; all others are told apart by both keys
    alone = F.col("root").isNull()
    grouped = staged(classes.select("k0", "k1", "at", "n").join(root.hint("merge"), "k0", "left").where(~alone | (F.col("n") > 1))
                     .select("k0", "k1", "at", "n", F.coalesce("root", "k0").alias("g0"), F.when(alone, F.col("k1")).otherwise(F.lit(0)).alias("g1")), "groups")
    first = grouped.groupBy("g0", "g1").agg(F.min("at").alias("first"), F.sum("n").alias("n")).where("n > 1")
    target = grouped.join(first.select("g0", "g1", "first"), ["g0", "g1"]).select("k0", "k1", "first")
    return (lines.select("doc", "line", "k0", "k1").join(target.hint("merge"), ["k0", "k1"])
            .select("doc", "line", F.col("first.doc").alias("first_doc"), F.col("first.line").alias("first_line"),
                    ((F.col("doc") == F.col("first.doc")) & (F.col("line") == F.col("first.line"))).alias("keep")))


def _masks(gone: DataFrame, doc: str, lost: str) -> DataFrame:
    """(doc, lost): per document, true at the numbers of the lines that go."""
    schema = T.StructType([_field(gone, "doc", doc), T.StructField(lost, T.ArrayType(T.BooleanType()))])

    def run(batches):
        for batch in batches:
            masks = []
            for at in batch.column(1).to_pylist():
                m = np.zeros(max(at) + 1, dtype=bool)
                m[at] = True
                masks.append(m.tolist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(masks, pa.list_(pa.bool_()))], names=[doc, lost])

    return gone.groupBy("doc").agg(F.collect_set("line").alias("at")).mapInArrow(run, schema)


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length_col: str | None = None, **kw) -> DataFrame:
    """docs with the repeated lines taken out of the text; a document that loses its last line with words goes.

    Documents that lose nothing are returned as they are, empty and null texts among them.
    `length_col`, where named, holds the characters of the text and follows its change.
    """
    doc, lost, rest = (fresh(docs, n) for n in ("__doc", "__lost", "__rest"))
    gone = _masks(line_groups(docs, id_col, text_col, **kw).where("not keep"), doc, lost)
    parts = F.split(F.col(text_col), "\n")
    left = F.filter(parts, lambda x, i: ~F.coalesce(F.get(F.col(lost), i), F.lit(False)))
    joined = docs.join(gone, F.col(id_col) == F.col(doc), "left")
    kept = joined.withColumn(rest, F.when(F.col(lost).isNotNull(), F.array_join(left, "\n")))
    kept = kept.where(F.col(lost).isNull() | F.col(rest).rlike(r"[\p{L}\p{N}]"))
    new = {text_col: F.coalesce(rest, text_col)}
    if length_col:
        new[length_col] = F.coalesce(F.length(rest).cast(docs.schema[length_col].dataType), length_col)
    return kept.select(*[new[c].alias(c) if c in new else F.col(c) for c in docs.columns])
