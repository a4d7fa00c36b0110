"""Error bounds, value ranges, quantization and truncated slopes, as column expressions and as numpy twins.

``rel`` means the ratio form: v / (1 + eps) <= v' <= v * (1 + eps) for v > 0 and the same swapped for v < 0.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class ErrorBound:
    kind: str
    eps: float

    def __post_init__(self):
        if self.kind not in ("abs", "rel") or not self.eps > 0:
            raise ValueError("a bound is abs or rel, with a positive eps")

    @staticmethod
    def abs(eps: float) -> ErrorBound:
        return ErrorBound("abs", eps)

    @staticmethod
    def rel(eps: float) -> ErrorBound:
        return ErrorBound("rel", eps)

    # numpy
    def range_of(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if self.kind == "abs":
            return v - self.eps, v + self.eps
        x, y = v / (1 + self.eps), v * (1 + self.eps)
        return np.minimum(x, y), np.maximum(x, y)

    def quantize(self, v: np.ndarray, f: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(q, ok): ok is False where the value has to be stored as it is."""
        with np.errstate(all="ignore"):
            if self.kind == "abs":
                x = (v - f) / (2 * self.eps)
            else:
                x = np.log(v / f) / (2 * math.log1p(self.eps))
            ok = np.isfinite(x) & (np.abs(x) < 2**52)
            q = np.where(ok, np.floor(x + 0.5), 0).astype(np.int64)
            back = self.dequantize(q, f)
            if self.kind == "abs":
                ok &= np.abs(v - back) <= self.eps * (1 + 1e-9)
            else:
                lo, hi = self.range_of(v)
                ok &= (back >= lo - 1e-9 * np.abs(v)) & (back <= hi + 1e-9 * np.abs(v))
        return q, ok

    def dequantize(self, q: np.ndarray, f: np.ndarray) -> np.ndarray:
        if self.kind == "abs":
            return f + 2 * q * self.eps
        return f * np.exp(2 * q * math.log1p(self.eps))

    # columns
    def range_columns(self, v: Column) -> tuple[Column, Column]:
        """(lo, hi) that a value read back as ``v`` can have been."""
        if self.kind == "abs":
            return v - self.eps, v + self.eps
        x, y = v / (1 + self.eps), v * (1 + self.eps)
        return F.least(x, y), F.greatest(x, y)

    def moments(self, v: Column) -> tuple[Column, Column]:
        """Mean and variance of the range, taken as uniform."""
        if self.kind == "abs":
            return v, F.lit(self.eps**2 / 3)
        return v * self.kappa, F.pow(v * self.gamma, 2) / 12

    @property
    def kappa(self) -> float:
        return 1.0 if self.kind == "abs" else ((1 + self.eps) + 1 / (1 + self.eps)) / 2

    @property
    def gamma(self) -> float:
        return 0.0 if self.kind == "abs" else (1 + self.eps) - 1 / (1 + self.eps)

    def quantize_column(self, v: Column, f: Column) -> Column:
        if self.kind == "abs":
            return F.floor((v - f) / F.lit(2 * self.eps) + 0.5)
        return F.floor(F.log(v / f) / F.lit(2 * math.log1p(self.eps)) + 0.5)

    def dequantize_column(self, q: Column, f: Column) -> Column:
        if self.kind == "abs":
            return f + q.cast("double") * F.lit(2 * self.eps)
        return f * F.exp(q.cast("double") * F.lit(2 * math.log1p(self.eps)))


# slopes ------------------------------------------------------------------------------------------

_TINY = 2.0**-126


def bf16(x: float, way: int) -> float:
    """``x`` on the grid of numbers with 8 significant bits: way 1 up, -1 down, 0 nearest (ties up)."""
    if x == 0 or math.isinf(x) or x != x:
        return x
    if abs(x) < _TINY:
        return (_TINY if x > 0 else 0.0) if way > 0 else (-_TINY if x < 0 else 0.0) if way < 0 else 0.0
    m, e = math.frexp(x)
    m *= 256
    m = math.ceil(m) if way > 0 else math.floor(m) if way < 0 else math.floor(m + 0.5)
    return math.ldexp(m, e - 8)


def f32(x: float, way: int) -> float:
    y = float(np.float32(x))
    if way > 0 and y < x:
        y = float(np.nextafter(np.float32(y), np.float32(np.inf)))
    elif way < 0 and y > x:
        y = float(np.nextafter(np.float32(y), np.float32(-np.inf)))
    return y


ROUNDERS = {"bf16": bf16, "f32": f32, "f64": lambda x, way: x}


def bf16_column(x: Column, way: int) -> Column:
    """The same rounding by scaling with a power of two."""
    e = F.floor(F.log2(F.abs(x))) - 7
    unit = F.pow(F.lit(2.0), e)
    m = x / unit
    r = F.ceil(m) if way > 0 else F.floor(m) if way < 0 else F.floor(m + 0.5)
    return F.when(x == 0, x).otherwise(r.cast("double") * unit)


# integers ----------------------------------------------------------------------------------------


def zigzag(q: Column) -> Column:
    return F.shiftleft(q, 1).bitwiseXOR(F.shiftright(q, 63))


def unzigzag(u: Column) -> Column:
    return F.shiftrightunsigned(u, 1).bitwiseXOR(-u.bitwiseAND(F.lit(1).cast("long")))


def varint_len(u: Column) -> Column:
    """Bytes of ``u`` in groups of seven bits."""
    bits = F.length(F.bin(u))
    return F.greatest(F.lit(1), F.ceil(bits / 7)).cast("int")
