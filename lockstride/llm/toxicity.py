"""Toxicity after noisy-channel deobfuscation.

Three parts are learnt here. A character trigram model counts all texts. A word lexicon
is fitted on at most `fit_rows` labelled documents (by hash of the id, repeated texts
once): a word enters when its smoothed share of toxic documents is high, with the log
ratio of its rates as weight, and the threshold is the least one with the fewest errors
on the same rows. The channel rewrites letters as look-alike digits and
signs, puts separators between letters, and repeats letters.

Tokens with look-alikes, letters three times in a row or letters set apart have more than
one path in their lattice, and so has every run of words and pieces of words that spells a
lexicon word once separators and repeats are dropped; of all other tokens no path could
spell one. Viterbi decoding picks the path of least cost under trigram model and channel, and the
restored words are scored with the plain ones, span by span. The score sums the weights of all
occurrences, since a word that leans to toxic texts may stand once in a clean one; a
document that reaches the threshold is rejected.

Null and empty texts score 0 and are kept. Very long texts and texts without white space take time in
proportion to their length: a token is looked at once, and a path through more than LAG runs without
any two certain letters in a row is settled in pieces. A table without usable labels gives an empty
lexicon and rejects nothing. Rows are scored one by one, so repeated rows agree. Only the
named columns of either table are read.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bpe import text_batches
from .support import codepoints, staged, without

FIT_ROWS = 40_000
PRIOR = 3.0
PURITY = 0.6
LEAST_THRESHOLD, MARGIN = 2.0, 0.25
ALPHABET = "abcdefghijklmnopqrstuvwxyzàáâãäåæçèéêëìíîïñòóôõöøùúûüýßœ"
LOOK_ALIKE = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s",
              "!": "i", "|": "il", "+": "t", "€": "e", "£": "l", "(": "c", "*": "aeiou", "#": "h"}
SWAP_COST, DROP_COST, REPEAT_COST = 1.5, 0.3, 0.3
LAG = 1024
A = 64  # symbols of the character model: 0 word bound, 1 anything else, letters from 2

WORD = re.compile(r"[^\W_]+")
_SIGNS = re.escape("".join(LOOK_ALIKE))
# letters with a look-alike inside or at an end, a letter three times in a row, or single letters set apart
SUSPECT = re.compile(
    rf"(?:[^\W\d_][{_SIGNS}]|[{_SIGNS}][^\W\d_])|([^\W\d_])\1\1|(?<![^\W_])(?:[^\W_]|[{_SIGNS}])(?:[ .\-_*·]+(?:[^\W_]|[{_SIGNS}])){{2,}}(?![^\W_])")
SPACED = re.compile(rf"(?<![^\W_])(?:[^\W_]|[{_SIGNS}])(?:[ .\-_*·]{{1,3}}(?:[^\W_]|[{_SIGNS}])){{2,}}(?![^\W_])")
GAP_OUT = re.compile(r"\s")
# pieces of words, what may stand between two of them, and one letter for all that look like it
PIECE = re.compile(r"(?:[^\W_]|[@$€])+")
PIECE_PLAIN = re.compile(r"[\w@$€]+")  # the same where there is no underscore
GAP = re.compile(r"[ .\-_*·]{1,3}")
REPEATED = re.compile(r"(.)\1+")
ONE_LETTER = str.maketrans({**{c: x[0] for c, x in LOOK_ALIKE.items() if c != "*"}, "l": "i", "£": "i"})
TRIM = " \t\r\n.,;:?\"'()[]{}<>"


def symbol_table() -> np.ndarray:
    """Code point -> symbol; white space and punctuation bound words, digits count as other."""
    t = np.zeros(0x110000, dtype=np.uint8)
    import unicodedata

    for cp in range(0x3000):
        if unicodedata.category(chr(cp))[0] in "LN":
            t[cp] = 1
    t[0x3000:] = 1
    for i, ch in enumerate(ALPHABET):
        t[ord(ch)] = 2 + i
    return t


def trigram_counts(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """Counts of symbol trigrams over all texts, A**3 cells; every task sends only its own sums."""

    def run(batches):
        table, total = symbol_table(), np.zeros(A ** 3, dtype=np.int64)
        for batch in batches:
            for _, _, texts in text_batches(batch, 0):
                s = table[codepoints(" " + "  ".join(texts).lower() + " ")].astype(np.int32)
                s = s[np.concatenate([[True], (s[1:] != 0) | (s[:-1] != 0)])]
                if len(s) > 2:
                    total += np.bincount((s[:-2] * A + s[1:-1]) * A + s[2:], minlength=A ** 3)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], names=["cell", "n"])

    rows = docs.where(F.col(text_col).isNotNull()).select(text_col).mapInArrow(run, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n"))
    counts = np.zeros(A ** 3, dtype=np.int64)
    for r in rows.collect():  # at most A**3 cells whatever the input
        counts[r["cell"]] = r["n"]
    return counts


def trigram_costs(counts: np.ndarray) -> np.ndarray:
    """-log P(c | a, b), interpolated with the bigram and unigram."""
    tri = counts.reshape(A, A, A).astype(np.float64)
    bi, uni = tri.sum(0), tri.sum((0, 1))
    p1 = (uni + 0.5) / (uni.sum() + 0.5 * A)
    p2 = (bi + 20 * p1) / (bi.sum(1, keepdims=True) + 20)
    p3 = (tri + 10 * p2[None]) / (tri.sum(2, keepdims=True) + 10)
    return -np.log(p3).astype(np.float32)


class Decoder:
    """Viterbi over the lattice of one obfuscated token."""

    def __init__(self, costs: np.ndarray):
        self.costs, self.memory = costs, {}
        self.symbol = {c: 2 + i for i, c in enumerate(ALPHABET)}

    def _sym(self, c: str) -> int:
        return self.symbol.get(c, 1 if c.isalnum() else 0)

    def lattice(self, token: str):
        """Per run of the token: (options, cost); an option is the text written instead."""
        out, i = [], 0
        spaced = SPACED.fullmatch(token) is not None
        while i < len(token):
            c, j = token[i], i
            while j < len(token) and token[j] == c:
                j += 1
            n = j - i
            own = [(c * n, 0.0)]
            if c in LOOK_ALIKE:
                own += [(x * k, SWAP_COST * n + (REPEAT_COST if k < n else 0)) for x in LOOK_ALIKE[c] for k in {1, min(n, 2), n}]
            elif c.isalpha() and n >= 2:
                own += [(c * k, REPEAT_COST) for k in range(1, min(n, 3))]
            elif not c.isalnum():
                own = [("", DROP_COST), (c * n, 0.0)] if spaced or 0 < i and j < len(token) else own
            out.append(own)
            i = j
        return out

    def decode(self, token: str) -> str:
        """The text of the best path. Wherever all paths agree on the last two letters the best of them is settled; after LAG runs
        without such a place it is taken as settled too, so time and memory grow with the length only."""
        known = self.memory.get(token)
        if known is not None:
            return known
        costs, best, settled, open_ = self.costs, {(0, 0): (0.0, "")}, [], 0
        for options in self.lattice(token):
            nxt: dict[tuple[int, int], tuple[float, str]] = {}
            for (a, b), (cost, text) in best.items():
                for put, extra in options:
                    p, q, c = a, b, cost + extra
                    for ch in put:
                        s = self._sym(ch)
                        if s or q:
                            c += float(costs[p, q, s])
                            p, q = q, s
                    if (p, q) not in nxt or c < nxt[p, q][0]:
                        nxt[p, q] = (c, text + put)
            best, open_ = nxt, open_ + 1
            if len(best) == 1 or open_ == LAG:
                at, (c, text) = min(best.items(), key=lambda x: x[1])
                settled.append(text)
                best, open_ = {at: (0.0, "")}, 0
        ended = [(c + float(costs[p, q, 0]), t) for (p, q), (c, t) in best.items()]
        text = "".join(settled) + min(ended)[1]
        if len(self.memory) < 200_000 and len(token) < 200:
            self.memory[token] = text
        return text


def spans(low: str):
    """Obfuscation suspects of a lower-cased text, (from, to): spaced runs, then tokens with signs or repeats inside; a token once, whatever it holds."""
    done = 0
    for m in SUSPECT.finditer(low):
        a, b = m.span()
        if b <= done:
            continue
        if SPACED.fullmatch(low, a, b):
            yield a, b
            continue
        # what lies before `done` has been looked at, so a text without white space is gone over once
        while a > done and not low[a - 1].isspace():
            a -= 1
        m = GAP_OUT.search(low, b)
        b = m.start() if m else len(low)
        done = b
        t = low[a:b]
        a += len(t) - len(t.lstrip(TRIM))
        yield a, a + len(t.strip(TRIM))


class _Kept(dict):
    """What `make` gives for a key, remembered for so many keys."""

    def __init__(self, make, most: int = 500_000):
        super().__init__()
        self.make, self.most = make, most

    def __missing__(self, key):
        value = self.make(key)
        if len(self) < self.most:
            self[key] = value
        return value


class Spellings:
    """Finds runs of pieces that spell a term with letters repeated, look-alikes, or separators between pieces."""

    def __init__(self, terms: frozenset):
        self.terms = terms
        self.whole = {self.squeezed(t) for t in terms}
        self.heads = {w[:k] for w in self.whole for k in range(1, len(w))}
        self.key = _Kept(self.squeezed)
        self.start = _Kept(self._start)

    @staticmethod
    def squeezed(word: str) -> str:
        return REPEATED.sub(r"\1", word.translate(ONE_LETTER))

    def _start(self, word: str):
        """The squeezed word if a term can begin with it or be it in other letters, else None."""
        s = self.key[word]
        return s if s in self.heads or s in self.whole and word not in self.terms else None

    def spans(self, low: str, words: list[str] | None = None):
        """(from, to) in a lower-cased text; `words` are its words by WORD, where they are at hand."""
        piece = PIECE if "_" in low else PIECE_PLAIN
        if words is None or "@" in low or "$" in low or "€" in low:
            words = piece.findall(low)
        starts, gaps = list(map(self.start.__getitem__, words)), None
        if not any(starts):
            return
        heads, whole, key = self.heads, self.whole, self.key

        def begin(i):
            return sum(map(len, gaps[:i + 1])) + sum(map(len, words[:i]))

        for i, s in enumerate(starts):
            if s is None:
                continue
            j = i
            if s in whole and words[i] not in self.terms:
                gaps = gaps or piece.split(low)
                yield begin(i), begin(i) + len(words[i])
            checked = i
            while s in heads and j + 1 < len(words):
                # both are squeezed, so only the letters that meet can be one
                j += 1
                k = key[words[j]]
                s += k[1:] if k[:1] == s[-1] else k
                if s in whole:
                    # only now what stands between the pieces matters
                    gaps = gaps or piece.split(low)
                    if not all(GAP.fullmatch(g) for g in gaps[checked + 1:j + 1]):
                        break
                    checked = j
                    yield begin(i), begin(j) + len(words[j])


def joined_spans(found) -> list[tuple[int, int]]:
    """Spans in order; those that overlap become one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(found):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def fit_lexicon(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic",
                fit_rows: int = FIT_ROWS, prior: float = PRIOR, purity: float = PURITY) -> tuple[dict[str, float], float]:
    """(word -> log ratio of its rates in toxic and other documents, threshold), for words that point at toxic ones.

    At most about `fit_rows` labelled rows are used: when there are more, those whose id
    hashes under the matching share.
    """
    own = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1)).groupBy(id_col).agg(F.max(label_col).alias("__y"))
    n = own.count()
    if n > fit_rows:
        own = own.where(F.pmod(F.xxhash64(F.col(id_col)), F.lit(1_000_000)) < int(1_000_000 * fit_rows / n))
    own = own.withColumnRenamed(id_col, "__id")
    rows = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("__id"), F.col(text_col).alias("__t")).join(F.broadcast(own), "__id")

    rows = staged(rows.dropDuplicates(["__t"]).select("__t", "__y"), "fit")

    def counted(part, only):
        def run(batches):
            for batch in batches:
                seen: dict[str, list[int]] = {}
                for t, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    found = set(WORD.findall(t.lower()))
                    for w in found if only is None else found & only:
                        seen.setdefault(w, [0, 0])[y] += 1
                yield pa.RecordBatch.from_pydict({"w": list(seen), "oth": [c[0] for c in seen.values()], "tox": [c[1] for c in seen.values()]},
                                                 schema=pa.schema([("w", pa.string()), ("oth", pa.int64()), ("tox", pa.int64())]))

        return part.mapInArrow(run, "w string, oth long, tox long").groupBy("w").agg(F.sum("tox").alias("tox"), F.sum("oth").alias("oth"))

    base = rows.agg(F.sum("__y").alias("t"), F.count("*").alias("n")).first()
    tox, other = int(base["t"] or 0), int(base["n"]) - int(base["t"] or 0)
    if not tox or not other:
        return {}, LEAST_THRESHOLD
    share = (F.col("tox") + prior * tox / (tox + other)) / (F.col("tox") + F.col("oth") + prior)
    # toxic documents alone name the words that could pass; the others are then counted for these only
    maybe = frozenset(r["w"] for r in counted(rows.where("__y = 1"), None).where(share >= purity).collect())
    words = counted(rows, maybe).where(share >= purity)
    lexicon = {r["w"]: float(np.log((r["tox"] + 0.5) / (tox + 1)) - np.log((r["oth"] + 0.5) / (other + 1))) for r in words.collect()}
    return lexicon, fit_threshold(rows, lexicon)


def occurrences(low: str, terms: frozenset) -> list[str]:
    """Every occurrence of a lexicon word in a lower-cased text."""
    found = WORD.findall(low)
    return [w for w in found if w in terms] if terms.intersection(found) else []


def fit_threshold(rows: DataFrame, lexicon: dict[str, float]) -> float:
    """The least threshold with the fewest errors on the fitted rows, at most MARGIN above the score below it."""

    def run(batches):
        terms = frozenset(lexicon)
        for batch in batches:
            x = [round(sum(lexicon[w] for w in occurrences(t.lower(), terms)), 3) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.float64()), batch.column(1).cast(pa.int32())], names=["x", "y"])

    seen = rows.mapInArrow(run, "x double, y int").groupBy("x").agg(F.sum("y").alias("t"), F.count("*").alias("n")).orderBy("x").collect()
    x = np.array([r["x"] for r in seen])
    tox = np.array([r["t"] for r in seen])
    other = np.array([r["n"] for r in seen]) - tox
    cuts = x[:-1] + np.minimum((x[1:] - x[:-1]) / 2, MARGIN)
    errors = np.cumsum(tox)[:-1] + other.sum() - np.cumsum(other)[:-1]
    return max(LEAST_THRESHOLD, float(cuts[errors.argmin()])) if len(cuts) else LEAST_THRESHOLD


def score(docs: DataFrame, lexicon: dict[str, float], counts: np.ndarray, id_col: str = "doc_id", text_col: str = "text", threshold: float = LEAST_THRESHOLD) -> DataFrame:
    """(id, score, words, restored, toxic): the summed weights, the distinct lexicon words, those seen only after decoding."""
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("score", T.DoubleType()),
                           T.StructField("words", T.ArrayType(T.StringType())), T.StructField("restored", T.ArrayType(T.StringType())),
                           T.StructField("toxic", T.BooleanType())])
    costs = trigram_costs(counts)

    def run(batches):
        dec, terms = Decoder(costs), frozenset(lexicon)
        spell = Spellings(terms)
        for batch in batches:
            for lo, hi, texts in text_batches(batch):
                cols: list[list] = [[], [], [], []]
                for t in texts:
                    low = t.lower()
                    seen = WORD.findall(low)
                    every = [w for w in seen if w in terms] if terms.intersection(seen) else []
                    plain = set(every)
                    found: list[str] = []
                    if terms:
                        for a, b in joined_spans([*spans(low), *spell.spans(low, seen)]):
                            more = Counter(occurrences(dec.decode(low[a:b]), terms)) - Counter(occurrences(low[a:b], terms))
                            found += more.elements()
                    x = round(sum(lexicon[w] for w in sorted([*every, *found])), 6)
                    for c, v in zip(cols, (x, sorted(plain), sorted(set(found) - plain), x >= threshold)):
                        c.append(v)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(cols[0], pa.float64()), pa.array(cols[1], pa.list_(pa.string())),
                     pa.array(cols[2], pa.list_(pa.string())), pa.array(cols[3], pa.bool_())], names=[f.name for f in schema])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kw) -> DataFrame:
    """Fit on the labels, count all texts, score all rows."""
    lexicon, threshold = fit_lexicon(docs, labels, id_col, text_col, **kw)
    return score(docs, lexicon, trigram_counts(docs, text_col), id_col, text_col, threshold)


def drop_toxic(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kw) -> DataFrame:
    """The rows of docs that aren't rejected, all columns; rows with null id stay."""
    return without(docs, toxicity(docs, labels, id_col, text_col, **kw).where("toxic").select(id_col).distinct(), id_col)
