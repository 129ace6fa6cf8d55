"""Vectorised word hashing and SimHash fingerprints for whole batches of texts."""

from __future__ import annotations

import sys
import unicodedata
from functools import lru_cache

import numpy as np

from .support import codepoints, mix64

_P = 0x5851F42D4C957F2D
_P_INV = pow(_P, -1, 1 << 64)
_LANES = [np.uint64(0xA0761D6478BD642F), np.uint64(0xE7037ED1A0B428DB)]


@lru_cache(maxsize=1)
def word_table() -> np.ndarray:
    """True for the code points that make words: letters, numbers and marks."""
    return np.fromiter((unicodedata.category(chr(c))[0] in "LNM" for c in range(sys.maxunicode + 1)), dtype=bool, count=sys.maxunicode + 1)


_powers = [np.ones(1, dtype=np.uint64), np.ones(1, dtype=np.uint64)]


def powers(n: int):
    """Powers of the base and of its inverse modulo 2**64, grown on demand."""
    have = len(_powers[0])
    if have < n:
        n = max(n, 2 * have)
        for k, base in enumerate((_P, _P_INV)):
            p = np.full(n, base, dtype=np.uint64)
            p[0] = 1
            with np.errstate(over="ignore"):
                _powers[k] = np.multiply.accumulate(p)
    return _powers


def words(texts: list[str], breaks: str = "\n"):
    """(text number, start, length, hash) of every lower-cased word of the texts; positions are in the joined text."""
    # lower() may change lengths ('İ'), so the bounds come from the lowered texts
    lowered = [t.lower() for t in texts]
    joined = breaks.join(lowered)
    lens = np.fromiter(map(len, lowered), dtype=np.int64, count=len(texts))
    cp = codepoints(joined)
    inside = np.zeros(len(cp) + 2, dtype=bool)
    inside[1:-1] = word_table()[cp]
    edges = np.flatnonzero(inside[1:] != inside[:-1])
    a, b = edges[::2], edges[1::2]
    power, inverse = powers(len(cp) + 1)
    with np.errstate(over="ignore"):
        prefix = np.zeros(len(cp) + 1, dtype=np.uint64)
        np.cumsum((cp.astype(np.uint64) + np.uint64(1)) * power[:len(cp)], out=prefix[1:])
        h = mix64((prefix[b] - prefix[a]) * inverse[a])
    bounds = np.cumsum(lens + len(breaks))
    return np.searchsorted(bounds, a, side="right"), a, b - a, h


def distinct_per_text(text_no: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Positions of the first occurrence of each word of each text, ordered by text."""
    with np.errstate(over="ignore"):
        key = mix64(h + text_no.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    first = np.unique(key, return_index=True)[1]
    first.sort()
    return first


def fingerprints(text_no: np.ndarray, h: np.ndarray, weight: np.ndarray, n: int, lanes: int) -> tuple[np.ndarray, np.ndarray]:
    """SimHash of n texts, `lanes` 64-bit words each, and which texts have features. text_no must be sorted."""
    out = np.zeros((n, lanes), dtype=np.uint64)
    some = np.zeros(n, dtype=bool)
    if not len(h):
        return out, some
    begin = np.flatnonzero(np.concatenate([[True], text_no[1:] != text_no[:-1]]))
    own = text_no[begin]
    some[own] = True
    total = np.add.reduceat(weight.astype(np.int32), begin)
    for k in range(lanes):
        with np.errstate(over="ignore"):
            bits = np.unpackbits(mix64(h ^ _LANES[k]).view(np.uint8).reshape(-1, 8), axis=1)
        ones = np.add.reduceat(bits * weight.astype(np.int16)[:, None], begin, axis=0, dtype=np.int32)
        packed = np.packbits(2 * ones > total[:, None], axis=1)
        out[own, k] = packed.reshape(-1, 8).copy().view(np.uint64).ravel()
    return out, some


_LINE_BASES = [0x9E3779B97F4A7C15 | 1, 0xD1342543DE82EF95]
_line_powers = [np.ones(1, dtype=np.uint64), np.ones(1, dtype=np.uint64)]


def line_powers(k: int, n: int) -> np.ndarray:
    """Powers of the k-th base for order-sensitive sums over a line's words."""
    if len(_line_powers[k]) < n:
        p = np.full(2 * n, _LINE_BASES[k], dtype=np.uint64)
        p[0] = 1
        with np.errstate(over="ignore"):
            _line_powers[k] = np.multiply.accumulate(p)
    return _line_powers[k]
