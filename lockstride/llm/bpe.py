"""Byte-level BPE encoding and decoding without regular expressions.

Pre-tokenisation works on whole batches: code points become small symbol classes, every
class is a function on the states of a finite automaton, and a scan with the composition
of these functions (an associative product over the automaton's finite transition monoid)
gives the state after every character at once. Slice boundaries follow from neighbouring
states. The slices of a batch are told apart as Arrow strings over one buffer; each distinct
slice is merged once per worker and kept in a bounded cache; the
slices' start offsets stay with the tokens, so that any part can be decoded on its own.

Null text gives null tokens, empty text an empty list. Rows with equal text or equal ids
are encoded each on its own. Only the two named columns are read, so further columns of
any name do no harm.
"""

from __future__ import annotations

import base64
import sys
import unicodedata
from array import array
from functools import lru_cache
from itertools import accumulate, chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .support import TOKENIZERS, chunks, codepoints

VOCAB = f"{TOKENIZERS}/byte_bpe_50k.tiktoken"
CACHE_SLICES = 250_000
CHUNK_CHARS = 1_000_000

# symbols
LET, ONE, R, V, LL, E, NUM, OTH, APO, SP, WS, END = range(12)
# states after a character
S0, SL, SN, SO, SSP, SWS, Q, QR, QV, QL, C = range(11)
N_STATES = 11


def _step(state: int, sym: int) -> int:
    if sym in (LET, ONE, R, V, LL, E):
        if state == Q:
            return {ONE: C, R: QR, V: QV, LL: QL}.get(sym, SL)
        if (state in (QR, QV) and sym == E) or (state == QL and sym == LL):
            return C
        return SL
    if sym == APO:
        return SO if state in (SSP, SO, Q) else Q
    return {NUM: SN, OTH: SO, SP: SSP, WS: SWS, END: S0}[sym]


@lru_cache(maxsize=1)
def _monoid():
    """All compositions of the symbol functions, their product table, and their action."""
    gens = [tuple(_step(s, y) for s in range(N_STATES)) for y in range(12)]
    ident = tuple(range(N_STATES))
    elems, todo = {}, []
    for g in [*gens, ident]:
        if g not in elems:
            elems[g] = len(elems)
            todo.append(g)
    while todo:
        f = todo.pop()
        for g in gens:
            h = tuple(g[f[s]] for s in range(N_STATES))
            if h not in elems:
                elems[h] = len(elems)
                todo.append(h)
    table = list(elems)
    m = len(table)
    prod = np.zeros((m, m), dtype=np.int16)
    for i, f in enumerate(table):
        for j, g in enumerate(table):
            prod[i, j] = elems[tuple(g[f[s]] for s in range(N_STATES))]
    act = np.array(table, dtype=np.uint8)
    return np.array([elems[g] for g in gens], dtype=np.int16), prod.ravel(), act.ravel(), m, elems[ident]


@lru_cache(maxsize=1)
def _symbols() -> np.ndarray:
    kind = np.full(sys.maxunicode + 1, OTH, dtype=np.uint8)
    for cp in range(sys.maxunicode + 1):
        k = unicodedata.category(chr(cp))[0]
        if k == "L":
            kind[cp] = LET
        elif k == "N":
            kind[cp] = NUM
    for cp in [*range(9, 14), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]:
        kind[cp] = WS
    kind[32] = SP
    kind[ord("'")] = APO
    for c in "stmd":
        kind[ord(c)] = ONE
    for c, y in (("r", R), ("v", V), ("l", LL), ("e", E)):
        kind[ord(c)] = y
    return kind


@lru_cache(maxsize=1)
def _openers() -> np.ndarray:
    """For (state before, state after): 0 no start, 1 start, 2 start unless a contraction ends next, 3 start if last of its white space."""
    a = np.ones((N_STATES, N_STATES), dtype=np.uint8)
    for s in (SL, QR, QV, QL, C):
        a[SL, s] = a[QR, s] = a[QV, s] = a[QL, s] = 0
        a[SSP, s] = 0
    a[Q, C] = 0
    a[Q, QR] = a[Q, QV] = a[Q, QL] = 2
    a[SN, SN] = a[SSP, SN] = 0
    a[SO, SO] = a[Q, SO] = a[SSP, SO] = 0
    for p in (SSP, SWS):
        a[p, SSP] = a[p, SWS] = 3
    return a.ravel()


def scan_states(symbols: np.ndarray, width: int = 256) -> np.ndarray:
    """State after every symbol, by a blocked scan of composed transition functions."""
    gen, prod, act, m, ident = _monoid()
    n = len(symbols)
    if n == 0:
        return np.zeros(0, dtype=np.uint8)
    k = -(-n // width)
    f = np.full(k * width, ident, dtype=np.int16)
    f[:n] = gen[symbols]
    f = np.ascontiguousarray(f.reshape(k, width).T)
    for j in range(1, width):
        f[j] = prod[f[j - 1].astype(np.int32) * m + f[j]]
    if k == 1:
        first = np.zeros(1, dtype=np.int32)
    elif k <= 64:
        first, s = np.zeros(k, dtype=np.int32), S0
        for b in range(1, k):
            s = act[int(f[-1, b - 1]) * N_STATES + s]
            first[b] = s
    else:
        first = np.zeros(k, dtype=np.int32)
        first[1:] = act[_scan_elements(f[-1])[:-1].astype(np.int32) * N_STATES + S0]
    out = act[f.astype(np.int32) * N_STATES + first[None, :]]
    return np.ascontiguousarray(out.T).ravel()[:n]


def _scan_elements(e: np.ndarray) -> np.ndarray:
    """Inclusive scan by doubling; the product is associative, so the order of pairing is free."""
    _, prod, _, m, _ = _monoid()
    e = e.copy()
    step = 1
    while step < len(e):
        e[step:] = prod[e[:-step].astype(np.int32) * m + e[step:]]
        step *= 2
    return e


def slice_starts(text: str, ends: np.ndarray) -> np.ndarray:
    """Starts of all slices of the joined text; `ends` are the positions of the separators."""
    sym = _symbols()[codepoints(text)]
    sym[ends] = END
    state = scan_states(sym)
    prev = np.empty_like(state)
    prev[:1] = S0
    prev[1:] = state[:-1]
    code = _openers()[prev.astype(np.int16) * N_STATES + state]
    code[ends] = 1
    nxt_c = np.zeros(len(state), dtype=bool)
    nxt_c[:-1] = state[1:] == C
    nxt_text = np.zeros(len(state), dtype=bool)
    nxt_text[:-1] = sym[1:] < SP
    return np.flatnonzero((code == 1) | ((code == 2) & ~nxt_c) | ((code == 3) & nxt_text))


def distinct_slices(text: str, starts: np.ndarray) -> tuple[list[str], np.ndarray]:
    """The different slices of the text that begin at `starts`, the first at 0, and for each slice its place among them."""
    data, at = text.encode("utf-8", "replace"), np.append(starts, len(text)).astype(np.int64)
    if len(data) > len(text):
        cp = codepoints(text)
        # what can't be encoded has become a question mark
        width = np.where(cp >> 11 == 0xD800 >> 11, 1, 1 + (cp >= 0x80) + (cp >= 0x800) + (cp >= 0x10000))
        at = np.append(0, np.cumsum(width))[at]
    told = pa.LargeStringArray.from_buffers(len(starts), pa.py_buffer(at), pa.py_buffer(data)).dictionary_encode()
    return told.dictionary.to_numpy(zero_copy_only=False).tolist(), told.indices.to_numpy()


class SliceCache(dict):
    """Slice -> row of the pool of merged tokens; a miss runs the pair merging, of one slice (`merge`) or of a list of them (`merge_all`)."""

    def __init__(self, merge, merge_all=None):
        super().__init__()
        self.merge, self.merge_all, self.pool = merge, merge_all, np.zeros(1 << 16, dtype=np.int32)
        self.drop()

    def __missing__(self, piece: str) -> int:
        self._add([piece])
        return len(self) - 1

    def rows(self, pieces: list[str]) -> np.ndarray:
        """The rows of different slices; those that aren't there are added together."""
        out = np.fromiter(map(self.get, pieces, repeat(-1)), dtype=np.int64, count=len(pieces))
        missed = np.flatnonzero(out < 0)
        out[missed] = np.arange(len(self), len(self) + len(missed))
        self._add([pieces[i] for i in missed.tolist()])
        return out

    def _add(self, pieces: list[str]) -> None:
        merge = self.merge
        ids = self.merge_all(pieces) if self.merge_all else [merge(x.encode("utf-8", "replace")) for x in pieces]
        size = list(map(len, ids))
        upto = list(accumulate(size, initial=self.used))
        while upto[-1] > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        self.pool[self.used:upto[-1]] = list(chain.from_iterable(ids))
        self.update(zip(pieces, range(len(self), len(self) + len(pieces))))
        self.size.extend(size)
        self.begin.extend(upto[:-1])
        self.used = upto[-1]

    def drop(self) -> None:
        self.clear()
        self.size, self.begin, self.used = array("q"), array("q"), 0


def pair_merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Plain pair merging: join the adjacent pair of least rank until none is left."""
    parts = [piece[i:i + 1] for i in range(len(piece))]
    while len(parts) > 1:
        at = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], 1 << 60))
        if parts[at] + parts[at + 1] not in ranks:
            break
        parts[at:at + 2] = [parts[at] + parts[at + 1]]
    return [ranks[p] for p in parts]


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class Encoder:
    def __init__(self, path: str = VOCAB):
        import tiktoken

        self.ranks = load_ranks(path)
        # only the native pair merging of one slice is used; slices come from slice_starts
        core = tiktoken.Encoding("own", pat_str=r"\S+|\s+", mergeable_ranks=self.ranks, special_tokens={})._core_bpe
        self.cache = SliceCache(core.encode_single_piece)
        self.vocab = [b""] * (max(self.ranks.values()) + 1)
        for b, r in self.ranks.items():
            self.vocab[r] = b

    def _slices(self, texts: list[str]):
        """(starts in the joined texts, ends of the texts, slice rows, slice bounds)."""
        joined = "\n".join(texts) + "\n"
        lens = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
        ends = np.cumsum(lens + 1) - 1
        starts = slice_starts(joined, ends)
        if len(self.cache) > CACHE_SLICES:
            self.cache.drop()
        is_end = np.zeros(len(joined), dtype=bool)
        is_end[ends] = True
        real = ~is_end[starts]
        pieces, place = distinct_slices(joined, starts)
        place, starts = place[real], starts[real]
        return starts, ends, self.cache.rows(pieces)[place], np.concatenate([[0], np.searchsorted(starts, ends)])

    def encode(self, texts: list[str]):
        """(ids, token bounds of the texts, slice starts within their text, slice bounds, slice rows)."""
        starts, ends, rows, slice_bounds = self._slices(texts)
        cache = self.cache
        size, begin = (np.frombuffer(c, dtype=np.int64)[rows] for c in (cache.size, cache.begin))
        upto = np.cumsum(size)
        ids = cache.pool[np.repeat(begin - (upto - size), size) + np.arange(upto[-1] if len(upto) else 0)]
        token_bounds = np.concatenate([[0], upto])[slice_bounds]
        starts = starts - np.repeat(np.concatenate([[0], ends[:-1] + 1]), np.diff(slice_bounds))
        return ids, token_bounds, starts, slice_bounds, rows

    def count(self, texts: list[str]) -> np.ndarray:
        """How many tokens each text has."""
        _, _, rows, slice_bounds = self._slices(texts)
        return np.diff(np.concatenate([[0], np.cumsum(np.frombuffer(self.cache.size, dtype=np.int64)[rows])])[slice_bounds])

    def decode(self, ids) -> str:
        vocab = self.vocab
        return b"".join([vocab[i] for i in ids]).decode("utf-8", "replace")


_encoders: dict[str, Encoder] = {}


def encoder(path: str = VOCAB) -> Encoder:
    """One encoder per worker process and vocabulary."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def text_batches(batch: pa.RecordBatch, column: int = 1, most: int = CHUNK_CHARS):
    """(row range, texts with null as '') in pieces of bounded size."""
    import pyarrow.compute as pc

    col = batch.column(column)
    lens = pc.fill_null(pc.utf8_length(col), 0).to_numpy(zero_copy_only=False).tolist()
    for lo, hi in chunks(lens, most):
        yield lo, hi, [t or "" for t in col.slice(lo, hi - lo).to_pylist()]


def _lists(values: np.ndarray, bounds: np.ndarray, valid: np.ndarray) -> pa.ListArray:
    out = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(values.astype(np.int32)))
    if valid.all():
        return out
    return pa.ListArray.from_buffers(out.type, len(out), [pa.py_buffer(np.packbits(valid, bitorder="little")), out.buffers()[1]], children=[out.values])


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocab: str = VOCAB) -> DataFrame:
    """(id, token_ids, slice_starts, round_trip) of every row; round_trip compares the decoded tokens with the text.

    `vocab` must lie at the same path on every executor. No shuffle: one pass over the scan.
    """
    id_type = docs.schema[id_col].dataType
    schema = T.StructType([
        T.StructField(id_col, id_type), T.StructField("token_ids", T.ArrayType(T.IntegerType(), False)),
        T.StructField("slice_starts", T.ArrayType(T.IntegerType(), False)), T.StructField("round_trip", T.BooleanType()),
    ])

    def run(batches):
        enc = encoder(vocab)
        for batch in batches:
            given = batch.column(1).is_valid().to_numpy(zero_copy_only=False)
            for lo, hi, texts in text_batches(batch):
                ids, tb, starts, sb, _ = enc.encode(texts)
                values, bounds = ids.tolist(), tb.tolist()
                same = [enc.decode(values[a:b]) == t for t, a, b in zip(texts, bounds, bounds[1:])]
                ok = given[lo:hi]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), _lists(ids, tb, ok), _lists(starts, sb, ok),
                     pa.array(same, mask=~ok)], names=[id_col, "token_ids", "slice_starts", "round_trip"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def decode(tokens: DataFrame, id_col: str = "doc_id", ids_col: str = "token_ids", vocab: str = VOCAB) -> DataFrame:
    """(id, text) from token lists; null stays null, an empty list gives empty text; ids outside the vocabulary fail."""
    schema = T.StructType([T.StructField(id_col, tokens.schema[id_col].dataType), T.StructField("text", T.StringType())])

    def run(batches):
        enc = encoder(vocab)
        for batch in batches:
            texts = [None if x is None else enc.decode(x) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[id_col, "text"])

    return tokens.select(id_col, ids_col).mapInArrow(run, schema)
