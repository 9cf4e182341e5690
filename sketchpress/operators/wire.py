"""The bytes that a compressed sketch travels as, and how many there are."""

from __future__ import annotations

import math
import struct

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.spec import CompressSpec, SketchSpec, groups_of

_HEAD = struct.Struct("<IIHHBB")


def pack_bits(indicators: np.ndarray, mu: int) -> bytes:
    """Indicators of mu bits one after another, the low bit first."""
    bits = (np.asarray(indicators, dtype=np.uint8)[:, None] >> np.arange(mu)) & 1
    return np.packbits(bits.reshape(-1).astype(np.uint8), bitorder="little").tobytes()


def unpack_bits(data: bytes, n: int, mu: int) -> np.ndarray:
    bits = np.unpackbits(np.frombuffer(data, np.uint8), count=n * mu, bitorder="little").reshape(n, mu)
    return (bits << np.arange(mu, dtype=np.uint8)).sum(axis=1).astype(np.int8)


def pack(indicators: np.ndarray, reps: np.ndarray, lam: int, mu: int, bits: int = 32, floating: bool = False) -> bytes:
    """Head, representatives (integers of that many bits, or float32), indicators. Infinite representatives become the largest."""
    kind = "<f4" if floating else {8: "<u1", 16: "<u2", 32: "<u4", 64: "<u8"}[bits]
    reps = np.asarray(reps, dtype=np.float64)
    if not floating:
        reps = np.where(np.isinf(reps), float(np.iinfo(kind).max), reps)
        if (reps < 0).any() or (reps > np.iinfo(kind).max).any() or (reps != np.floor(reps)).any():
            raise ValueError("these representatives aren't whole numbers of that many bits")
    head = _HEAD.pack(len(indicators), len(reps), lam, mu, bits, floating)
    return head + reps.astype(kind).tobytes() + pack_bits(indicators, mu)


def unpack(data: bytes) -> tuple[np.ndarray, np.ndarray, int, int]:
    """(indicators, representatives, lam, mu)."""
    n, clusters, lam, mu, bits, floating = _HEAD.unpack_from(data)
    kind = np.dtype("<f4" if floating else {8: "<u1", 16: "<u2", 32: "<u4", 64: "<u8"}[bits])
    end = _HEAD.size + clusters * kind.itemsize
    reps = np.frombuffer(data, kind, clusters, _HEAD.size).astype(np.float64)
    return unpack_bits(data[end:], n, mu), reps, lam, mu


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def _unpacked(data: pd.Series, n: pd.Series, mu: pd.Series) -> pd.Series:
    return pd.Series([unpack_bits(d, k, m).astype(np.int32) for d, k, m in zip(data, n, mu)])


def unpack_column(indicators: str, n: str, mu: str) -> Column:
    return _unpacked(F.col(indicators), F.col(n), F.col(mu))


def original_bits(spec: SketchSpec) -> int:
    return spec.width * spec.counter_bits


def compressed_bits(spec: SketchSpec, how: CompressSpec) -> int:
    """Representatives and indicators; for a fold, its counters."""
    groups = groups_of(spec.width, how.lam)
    if how.method.endswith("fold"):
        return groups * spec.counter_bits
    return (groups + (1 << how.mu) - 1) * spec.counter_bits + spec.width * how.mu


def lam_for_budget(spec: SketchSpec, budget_bytes: int, mu: int) -> int:
    """The smallest lam whose compressed sketch fits; indicators alone may be too many, then nothing fits."""
    for lam in range(1, spec.width + 1):
        if compressed_bits(spec, CompressSpec("ic", lam, mu)) <= 8 * budget_bytes:
            return lam
    raise ValueError("no compression ratio fits the budget")


def width_for_budget(budget_bytes: int, lam: int, mu: int, counter_bits: int = 32) -> int:
    """The most counters, a multiple of lam, whose compressed form fits."""
    rest = 8 * budget_bytes - ((1 << mu) - 1) * counter_bits
    return max(0, rest // (counter_bits + lam * mu)) * lam


def fold_for_bytes(spec: SketchSpec, how: CompressSpec) -> int:
    """The lam of the fold that takes as many bytes at most."""
    return math.ceil(spec.width * spec.counter_bits / compressed_bits(spec, how))


def choose(kind: str, mu: int, partial_key: bool = False) -> CompressSpec:
    """The optimal assignment where indicators have one bit and zeros needn't be kept, the iterative one elsewhere."""
    if partial_key or kind not in ("cm", "cu"):
        return CompressSpec("ic", mu=max(mu, 1))
    return CompressSpec("dp", ignore_zero=True) if mu == 1 else CompressSpec("ic", mu=mu, ignore_zero=True)


def gives_back(packed: str, indicators: str, reps: str, n: str, mu: str) -> Column:
    """Whether packed bytes unpack to these indicators and representatives."""

    @F.pandas_udf("boolean")
    def same(data: pd.Series, bits: pd.Series, values: pd.Series, n: pd.Series, mu: pd.Series) -> pd.Series:
        out = []
        for d, b, v, k, m in zip(data, bits, values, n, mu):
            found, clusters, _, bits_each = unpack(d)
            out.append(bool(bits_each == m and (found == unpack_bits(b, k, m)).all() and (clusters == np.asarray(v)).all()))
        return pd.Series(out)

    return same(packed, indicators, reps, n, mu)
