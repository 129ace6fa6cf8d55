"""Hashes and roundings that come out alike in any SQL engine."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_M = 2147483647
# up to here a cut value is an exact integer; larger numbers are cut to 40 bits of their own size
_EXACT = float(1 << 52)
_BITS = 40


def portable_bucket(col: Column | str, n: int, salt: int = 0) -> Column:
    """Bucket 0..n-1 of an integer id; every product stays far below 2**63."""
    c = F.col(col) if isinstance(col, str) else col
    return ((c.cast("bigint") % F.lit(_M)) * F.lit(48271) + F.lit(salt)) % F.lit(_M) % F.lit(n)


def portable_bucket_sql(expr: str, n: int, salt: int = 0) -> str:
    return f"((({expr}) % {_M}) * 48271 + {salt}) % {_M} % {n}"


def quantise(col: Column | str, scale: float = 1e9) -> Column:
    """Cut to a grid whose bounds lie off decimal halves, so sums of another order give the same value.

    The grid is 1 / scale up to 2**52 / scale and beyond that relative, 2**-40 of the
    number's own power of two; order is kept throughout. Infinities stay, NaN too.
    """
    c = F.col(col) if isinstance(col, str) else col
    size, step = F.abs(c), F.pow(F.lit(2.0), F.floor(F.log2(F.abs(c))) - F.lit(_BITS))
    near = F.floor(c * F.lit(float(scale)) + F.lit(0.4931)).cast("double") / F.lit(float(scale))
    far = F.floor(c / step + F.lit(0.4931)).cast("double") * step
    return F.when(F.isnan(c) | (size == F.lit(float("inf"))), c.cast("double")).when(size * F.lit(float(scale)) < F.lit(_EXACT), near).otherwise(far)


def quantised(x: np.ndarray, scale: float = 1e9) -> np.ndarray:
    """quantise() of an array."""
    with np.errstate(all="ignore"):
        near = np.floor(x * scale + 0.4931) / scale
        step = np.exp2(np.floor(np.log2(np.abs(x))) - _BITS)
        far = np.floor(x / step + 0.4931) * step
        return np.where(np.isfinite(x), np.where(np.abs(x) * scale < _EXACT, near, far), x)


def quantise_sql(expr: str, scale: str = "1e9") -> str:
    step = f"pow(2e0, floor(log2(abs({expr}))) - {_BITS})"
    return (f"(CASE WHEN isinf(CAST({expr} AS DOUBLE)) OR isnan(CAST({expr} AS DOUBLE)) THEN CAST({expr} AS DOUBLE) WHEN abs({expr}) * {scale} < {int(_EXACT)}e0 "
            f"THEN CAST(floor(({expr}) * {scale} + 0.4931e0) AS DOUBLE) / {scale} ELSE floor(({expr}) / {step} + 0.4931e0) * {step} END)")


def fingerprint(df: DataFrame) -> int:
    """Order-free hash of all rows, for comparing two runs."""
    h = F.xxhash64(*sorted(df.columns)).cast("decimal(38,0)")
    return int(df.agg(F.coalesce(F.sum(h), F.lit(0).cast("decimal(38,0)"))).first()[0])
