"""Orderings of boxes taken as 4D points: Hilbert, Z-order, prime logarithms.

Kernels are numpy over whole columns; the same functions serve Arrow UDFs and single boxes
on the driver.  A key is a pair (hi, lo): the bits from 38 up, and the 38 bits below.
Comparing pairs compares keys, and both halves are BIGINT, so keys sort, filter and prune as
plain columns.  Prime-logarithm keys are positive doubles, whose bits sort as they do.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LOW_BITS = 38
CURVES = ("hilbert", "zorder", "primelog")
_U = np.uint64


def _interleaved(axes: list[np.ndarray], order: int) -> tuple[np.ndarray, np.ndarray]:
    """Bits of the axes taken in turn, first axis first, from the top level down."""
    d, n = len(axes), len(axes[0])
    hi, lo = np.zeros(n, _U), np.zeros(n, _U)
    for level in range(order):
        for i, x in enumerate(axes):
            at = level * d + d - 1 - i
            bit = (x >> _U(level)) & _U(1)
            if at >= LOW_BITS:
                hi |= bit << _U(at - LOW_BITS)
            else:
                lo |= bit << _U(at)
    return hi.astype(np.int64), lo.astype(np.int64)


def _separated(hi: np.ndarray, lo: np.ndarray, order: int, d: int) -> list[np.ndarray]:
    hi, lo = np.asarray(hi).astype(_U), np.asarray(lo).astype(_U)
    axes = [np.zeros(len(hi), _U) for _ in range(d)]
    for level in range(order):
        for i in range(d):
            at = level * d + d - 1 - i
            bit = (hi >> _U(at - LOW_BITS) if at >= LOW_BITS else lo >> _U(at)) & _U(1)
            axes[i] |= bit << _U(level)
    return axes


def _checked(cells, order: int) -> list[np.ndarray]:
    if not 1 <= order <= 31 or not 1 <= len(cells) * order <= LOW_BITS + 62:
        raise ValueError(f"order {order} with {len(cells)} axes does not fit a key")
    return [np.asarray(c).astype(np.int64).astype(_U) for c in cells]


def zorder_key(cells, order: int) -> tuple[np.ndarray, np.ndarray]:
    return _interleaved(_checked(cells, order), order)


def zorder_cells(hi, lo, order: int, d: int = 4) -> list[np.ndarray]:
    return _separated(hi, lo, order, d)


def hilbert_key(cells, order: int) -> tuple[np.ndarray, np.ndarray]:
    """Position on the Hilbert curve of d-dimensional cells below 2^order (transpose and Gray code form)."""
    x = [c.copy() for c in _checked(cells, order)]
    for level in range(order - 1, 0, -1):
        below = _U((1 << level) - 1)
        for i in range(len(x)):
            turned = ((x[i] >> _U(level)) & _U(1)).astype(bool)
            swap = np.where(turned, _U(0), (x[0] ^ x[i]) & below)
            x[0] ^= np.where(turned, below, swap)
            if i:
                x[i] ^= swap
    for i in range(1, len(x)):
        x[i] ^= x[i - 1]
    flip = np.zeros_like(x[0])
    for level in range(order - 1, 0, -1):
        flip ^= np.where((x[-1] >> _U(level)) & _U(1) > 0, _U((1 << level) - 1), _U(0))
    return _interleaved([v ^ flip for v in x], order)


def hilbert_cells(hi, lo, order: int, d: int = 4) -> list[np.ndarray]:
    """The cells at positions of the Hilbert curve: ``hilbert_key`` undone."""
    x = _separated(hi, lo, order, d)
    gray = x[-1] >> _U(1)
    for i in range(d - 1, 0, -1):
        x[i] ^= x[i - 1]
    x[0] ^= gray
    for level in range(1, order):
        below = _U((1 << level) - 1)
        for i in range(d - 1, -1, -1):
            turned = ((x[i] >> _U(level)) & _U(1)).astype(bool)
            swap = np.where(turned, _U(0), (x[0] ^ x[i]) & below)
            x[0] ^= np.where(turned, below, swap)
            if i:
                x[i] ^= swap
    return x


def primelog_value(xmin, ymin, xmax, ymax) -> np.ndarray:
    """A short real key: coordinates weighted by logarithms of 2, 3, 5, 7 over that of 210."""
    a, b, c, d = (np.asarray(v, float) for v in (xmin, ymin, xmax, ymax))
    return (a * math.log(2) + b * math.log(3) + c * math.log(5) + d * math.log(7)) / math.log(210)


def key_of(curve: str, cells, order: int) -> tuple[np.ndarray, np.ndarray]:
    if curve == "hilbert":
        return hilbert_key(cells, order)
    if curve == "zorder":
        return zorder_key(cells, order)
    if curve == "primelog":
        bits = primelog_value(*cells).view(np.int64)
        return np.zeros(len(bits), np.int64), bits
    raise ValueError(f"unknown curve {curve}")


def as_int(hi: int, lo: int) -> int:
    return (int(hi) << LOW_BITS) + int(lo)


def halves(key: int) -> tuple[int, int]:
    return key >> LOW_BITS, key & ((1 << LOW_BITS) - 1)


def key_udf(curve: str, order: int):
    """Arrow UDF (four cells) -> struct<hi, lo>.  The optimiser never copies it into filters."""

    @F.pandas_udf("hi bigint, lo bigint")
    def keys(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.DataFrame:
        hi, lo = key_of(curve, [x.to_numpy() for x in (a, b, c, d)], order)
        return pd.DataFrame({"hi": hi, "lo": lo})

    return keys


def with_key(df: DataFrame, curve: str, order: int, cells: tuple[str, ...] = ("gx1", "gy1", "gx2", "gy2")) -> DataFrame:
    """Adds key_hi, key_lo; one map-only pass over Arrow batches."""
    return df.withColumn("_key", key_udf(curve, order)(*cells)).withColumns({"key_hi": F.col("_key.hi"), "key_lo": F.col("_key.lo")}).drop("_key")


def zorder_native(order: int, cells: tuple[str, ...] = ("gx1", "gy1", "gx2", "gy2")) -> Column:
    """The Z-order key as built-in bit arithmetic, for keys of at most 62 bits."""
    d = len(cells)
    if d * order > 62:
        raise ValueError("keys of over 62 bits are pairs")
    out = F.lit(0).cast("long")
    for level in range(order):
        for i, c in enumerate(cells):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(F.col(c).cast("long"), level).bitwiseAND(F.lit(1).cast("long")), level * d + d - 1 - i))
    return out


def primelog_native(box: tuple[str, ...] = ("xmin", "ymin", "xmax", "ymax")) -> Column:
    a, b, c, d = (F.col(x).cast("double") for x in box)
    return (a * math.log(2) + b * math.log(3) + c * math.log(5) + d * math.log(7)) / F.lit(math.log(210))


def key_long() -> Column:
    """hi and lo as one BIGINT, for keys of at most 62 bits."""
    return F.shiftleft("key_hi", LOW_BITS) + F.col("key_lo")


def cell_prefix(level: int, order: int, d: int = 4) -> Column:
    """The quadtree cell of a Z-order key (at most 62 bits): its leading d * level bits."""
    return F.shiftright(key_long(), d * (order - level))
