"""The engine in SQL: scalar, aggregate and table functions to register with a session."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .codec import encode_int
from .curves import LOW_BITS, hilbert_cells, hilbert_key, primelog_value, zorder_key

# types as objects: parsing names of types would need a session when this module is imported
_LONG, _DOUBLE, _TEXT, _INT = T.LongType(), T.DoubleType(), T.StringType(), T.IntegerType()
_BOX = T.StructType([T.StructField(c, _LONG) for c in ("xmin", "ymin", "xmax", "ymax")])
_PROBES = T.StructType([T.StructField("probe_id", _INT), *(T.StructField(c, _DOUBLE) for c in ("xmin", "ymin", "xmax", "ymax"))])
_DIGITS = T.StructType([T.StructField("place", _INT), T.StructField("digit", _INT)])


def _long(hi: np.ndarray, lo: np.ndarray) -> pd.Series:
    return pd.Series((hi << LOW_BITS) + lo)


@F.pandas_udf(_LONG)
def hilbert4(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.Series:
    """Hilbert key of four cells below 2^10 (40 bits)."""
    return _long(*hilbert_key([x.to_numpy() for x in (a, b, c, d)], 10))


@F.pandas_udf(_LONG)
def zorder4(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.Series:
    return _long(*zorder_key([x.to_numpy() for x in (a, b, c, d)], 10))


@F.pandas_udf(_DOUBLE)
def primelog4(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.Series:
    return pd.Series(primelog_value(a, b, c, d))


@F.pandas_udf(_TEXT)
def key10(key: pd.Series) -> pd.Series:
    return key.map(lambda k: encode_int(int(k), 10, "base10"))


@F.pandas_udf(_TEXT)
def key2(key: pd.Series) -> pd.Series:
    return key.map(lambda k: encode_int(int(k), 10, "base2"))


@F.pandas_udf(T.ArrayType(_LONG))
def hilbert4_decode(key: pd.Series) -> pd.Series:
    hi, lo = key.to_numpy() >> LOW_BITS, key.to_numpy() & ((1 << LOW_BITS) - 1)
    return pd.Series(np.stack([x.astype(np.int64) for x in hilbert_cells(hi, lo, 10)], 1).tolist())


@F.pandas_udf(_BOX)
def bounding_box_of(xs: pd.Series, ys: pd.Series) -> pd.DataFrame:
    """Arrays of coordinates to a box."""
    return pd.DataFrame({"xmin": xs.map(min), "ymin": ys.map(min), "xmax": xs.map(max), "ymax": ys.map(max)})


@F.pandas_udf(_DOUBLE)
def overlap_share(found: pd.Series, truth: pd.Series) -> float:
    """Aggregate: of the ids with ``truth``, the share with ``found``."""
    real = truth.astype(bool)
    return float((found.astype(bool) & real).sum() / max(1, int(real.sum())))


@F.udtf(returnType=_PROBES)
class DisplacedBoxes:
    """Five rows: the box and its four diagonal shifts by p percent."""

    def eval(self, xmin: float, ymin: float, xmax: float, ymax: float, p: float) -> Iterator[tuple]:
        from ..operators.displace import SHIFTS

        dx, dy = (xmax - xmin) * p / 100.0, (ymax - ymin) * p / 100.0
        for i, (sx, sy) in enumerate(SHIFTS):
            yield i, float(xmin + sx * dx), float(ymin + sy * dy), float(xmax + sx * dx), float(ymax + sy * dy)


@F.udtf(returnType=_DIGITS)
class KeyDigits:
    """The digits of a text key, from the left."""

    def eval(self, key: str) -> Iterator[tuple]:
        for i, c in enumerate(key or ""):
            yield i, int(c)


def register(spark: SparkSession) -> None:
    for name, f in (("hilbert4", hilbert4), ("zorder4", zorder4), ("primelog4", primelog4), ("key10", key10), ("key2", key2), ("hilbert4_decode", hilbert4_decode), ("overlap_share", overlap_share), ("bounding_box_of", bounding_box_of)):
        spark.udf.register(name, f)
    spark.udtf.register("displaced_boxes", DisplacedBoxes)
    spark.udtf.register("key_digits", KeyDigits)
