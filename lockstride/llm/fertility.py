"""Quality rules from tokeniser fertility.

Two public vocabularies read every document whole: one with byte fallback, one at byte
level. Measured are characters per token of both, the share of tokens that stand for
single bytes (fallback tokens of the first, line ends aside), and the entropy of the first's token counts
as a share of the greatest entropy that as many tokens could have. Bands come from all
documents: per language and power-of-two length class, quartiles widened by `reach`
times their distance (never narrower than `least_width` of the median). Where a class has
fewer than `least_docs` documents, the band of its whole language holds, and where that is
as thin, the band of all documents. A document outside a band is rejected.

Null and blank texts have no tokens: their measures are null and they are kept, as are
documents of fewer than `least_tokens` tokens and all of a table with fewer than
`least_docs` longer ones, where no band would mean anything. A null language is a language
of its own. Repeated rows are measured each.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import bpe
from .support import TOKENIZERS, codepoints, staged

PIECES = f"{TOKENIZERS}/piece_bpe_32k.model"
# target: at most 0.2 % of the documents labelled good are rejected (at sf0.1 6 of 3,409, and 223 of 571 labelled bad; 3.0: 4 and 103, 1.5: 13 and 260)
REACH = 2.0
LEAST_WIDTH = 0.1
LEAST_TOKENS = 32
LEAST_DOCS = 50
MEASURES = ("chars_per_piece", "chars_per_token", "fallback_share", "entropy_share")


class PieceEncoder:
    """Word-cached encoding with a sentence-piece model that marks words by their leading space.

    Merges of such a model never cross a space that follows another character nor a line
    end, so slices there are encoded on their own: the different ones of a batch that
    weren't seen before in one call of the model.
    """

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = self.model.get_piece_size()
        self.byte = np.fromiter((self.model.is_byte(i) for i in range(n)), dtype=bool, count=n)
        self.lead, self.newline = self.model.piece_to_id("▁"), self.model.piece_to_id("<0x0A>")
        self.mark = len(self.model.encode("\n"))
        self.cache = bpe.SliceCache(None, self._merged)

    def _merged(self, pieces: list[str]) -> list[list[int]]:
        """The tokens of all pieces, from one call of the model."""
        # first of a text, or behind its space: the model itself puts the word mark; others stand behind a line end
        marked = [p[0] in "\x02 " for p in pieces]
        out = self.model.encode([p[1:] if m else "\n" + p for p, m in zip(pieces, marked)], num_threads=1)
        for k, (p, m) in enumerate(zip(pieces, marked)):
            if not m:
                out[k] = out[k][self.mark:] if p != "\x03" else []  # an empty text
            elif len(p) == 1:
                out[k] = [self.lead]
        return out

    def encode(self, texts: list[str]):
        """(ids, bounds of the texts)."""
        joined = "".join(["\x02" + t if t else "\x03" for t in texts])
        cp = codepoints(joined)
        lens = np.fromiter((len(t) + 1 for t in texts), dtype=np.int64, count=len(texts))
        first = np.cumsum(lens) - lens
        cut = np.zeros(len(cp) + 1, dtype=bool)
        space, line = cp == 32, cp == 10
        cut[:-1] = line
        cut[1:] |= line
        cut[1:-1] |= space[1:] & ~space[:-1] & (cp[:-1] != 2)
        cut[first] = True
        starts = np.flatnonzero(cut[:-1])
        if len(self.cache) > bpe.CACHE_SLICES:
            self.cache.drop()
        cache = self.cache
        pieces, place = bpe.distinct_slices(joined, starts)
        rows = cache.rows(pieces)[place]
        size, begin = (np.frombuffer(c, dtype=np.int64)[rows] for c in (cache.size, cache.begin))
        upto = np.cumsum(size)
        ids = cache.pool[np.repeat(begin - (upto - size), size) + np.arange(upto[-1] if len(upto) else 0)]
        bounds = np.concatenate([[0], upto])[np.concatenate([np.searchsorted(starts, first), [len(starts)]])]
        return ids, bounds


_pieces: dict[str, PieceEncoder] = {}


def piece_encoder(path: str = PIECES) -> PieceEncoder:
    if path not in _pieces:
        _pieces[path] = PieceEncoder(path)
    return _pieces[path]


def entropies(ids: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Entropy in bits of every text's token counts; 0 for a text without tokens."""
    n = np.diff(bounds)
    out = np.zeros(len(n))
    if len(ids):
        doc = np.repeat(np.arange(len(n)), n)
        key = np.sort(doc.astype(np.int64) << 32 | ids)
        edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        c = np.diff(np.concatenate([edge, [len(key)]])).astype(np.float64)
        d = key[edge] >> 32
        out = np.log2(np.maximum(n, 1)) - np.bincount(d, weights=c * np.log2(c), minlength=len(n)) / np.maximum(n, 1)
    return np.where(n > 0, out, 0.0)


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", pieces: str = PIECES, vocab: str = bpe.VOCAB) -> DataFrame:
    """(id, lang, tokens, the four measures) of every row; one pass, no shuffle."""
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("lang", T.StringType()), T.StructField("tokens", T.IntegerType())] +
                          [T.StructField(m, T.DoubleType()) for m in MEASURES])

    def run(batches):
        pe, enc = piece_encoder(pieces), bpe.encoder(vocab)
        for batch in batches:
            for lo, hi, texts in bpe.text_batches(batch):
                ids, b = pe.encode(texts)
                n, m = np.diff(b), enc.count(texts)
                chars = np.fromiter(map(len, texts), dtype=np.float64, count=len(texts))
                blank = np.fromiter((not t.strip() for t in texts), dtype=bool, count=len(texts))
                byte = np.concatenate([[0], np.cumsum(pe.byte[ids] & (ids != pe.newline))])
                most = np.log2(np.maximum(np.minimum(n, len(pe.byte)), 2))
                with np.errstate(divide="ignore", invalid="ignore"):
                    cols = [chars / n, chars / m, (byte[b[1:]] - byte[b[:-1]]) / n, entropies(ids, b) / most]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), batch.column(2).slice(lo, hi - lo), pa.array(n.astype(np.int32), mask=blank)] +
                    [pa.array(np.round(c, 9), mask=blank) for c in cols], names=[f.name for f in schema])

    return docs.select(id_col, text_col, F.col(lang_col).cast("string").alias("lang")).mapInArrow(run, schema)


def bands(measured: DataFrame, reach: float = REACH, least_width: float = LEAST_WIDTH, least_docs: int = LEAST_DOCS, least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """(lang, size_class, lo_*, hi_*) for every class among the measured rows; the quartile sketches merge, so this is one small shuffle a level."""
    rows = (measured.where(F.col("tokens") >= least_tokens)
            .select(F.coalesce("lang", F.lit("")).alias("lang"), F.floor(F.log2("tokens")).cast("int").alias("size_class"), *MEASURES))

    def level(*by):
        q = rows.groupBy(*by).agg(F.count("*").alias("docs"), *[F.percentile_approx(m, [0.25, 0.5, 0.75], 10_000).alias(m) for m in MEASURES])
        edges = []
        for m in MEASURES:
            width = F.greatest(F.col(m)[2] - F.col(m)[0], F.abs(F.col(m)[1]) * least_width, F.lit(0.01))
            edges += [(F.col(m)[0] - reach * width).alias(f"lo_{m}"), (F.col(m)[2] + reach * width).alias(f"hi_{m}")]
        return q.select(*by, F.when(F.col("docs") >= least_docs, F.struct(*edges)).alias("_".join(["band", *by])))

    band = F.coalesce("band_lang_size_class", "band_lang", "band")
    return (level("lang", "size_class").join(level("lang"), "lang").crossJoin(level())
            .select("lang", "size_class", band.alias("band")).where("band is not null").select("lang", "size_class", "band.*"))


def fertility(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", **kw) -> DataFrame:
    """(id, lang, tokens, measures, failed, keep) of every row; failed names the measures outside their bands."""
    m = staged(measure(docs, id_col, text_col, lang_col), "fertility")
    b = bands(m, **kw).withColumnsRenamed({"lang": "__l", "size_class": "__s"})
    j = m.join(b, (F.coalesce("lang", F.lit("")) == F.col("__l")) & (F.floor(F.log2("tokens")).cast("int") == F.col("__s"))
               & (F.col("tokens") >= kw.get("least_tokens", LEAST_TOKENS)), "left")
    failed = F.array_compact(F.array(*[F.when(~F.col(c).between(F.col(f"lo_{c}"), F.col(f"hi_{c}")), F.lit(c)) for c in MEASURES]))
    return j.select(*m.columns, failed.alias("failed")).withColumn("keep", F.size("failed") == 0)
