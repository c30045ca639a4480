"""How curve keys are written down: base 10, 2 or 16 text of fixed width, or big-endian bytes.

All sort as the numbers do.  Text is made by built-in arithmetic on the (hi, lo) pair.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .curves import LOW_BITS

CODECS = ("base10", "base2", "base16", "binary")
_K = 1 << LOW_BITS
_CUT = 1_000_000


def width(order: int, codec: str, d: int = 4) -> int:
    """Characters (bytes for binary) of every key of this order."""
    bits = order * d
    return {"base10": len(str((1 << bits) - 1)), "base2": bits, "base16": -(-bits // 4), "binary": -(-bits // 8)}[codec]


def encode_int(key: int, order: int, codec: str, d: int = 4) -> str | bytes:
    w = width(order, codec, d)
    return {"base10": lambda: str(key).zfill(w), "base2": lambda: f"{key:b}".zfill(w), "base16": lambda: f"{key:X}".zfill(w), "binary": lambda: key.to_bytes(w, "big")}[codec]()


def encode(order: int, codec: str, d: int = 4, hi: str = "key_hi", lo: str = "key_lo") -> Column:
    w = width(order, codec, d)
    if codec == "base10":
        # hi * 2^38 + lo in two parts below and above 10^6, both within BIGINT
        low = f"(({hi} % {_CUT}) * {_K} + {lo})"
        return F.expr(f"lpad(ltrim('0', concat(cast(({hi} div {_CUT}) * {_K} + {low} div {_CUT} as string), lpad(cast({low} % {_CUT} as string), 6, '0'))), {w}, '0')")
    base2 = F.expr(f"lpad(ltrim('0', concat(bin({hi}), lpad(bin({lo}), {LOW_BITS}, '0'))), {w}, '0')")
    if codec == "base2":
        return base2
    if LOW_BITS % 4 and codec in ("base16", "binary"):
        # shift so that the cut between the halves lies on a whole hexadecimal digit
        up = 2
        h, low = f"shiftright({hi}, {up})", f"(shiftleft({hi} & {(1 << up) - 1}, {LOW_BITS}) + {lo})"
        text = f"lpad(ltrim('0', concat(hex({h}), lpad(hex({low}), {(LOW_BITS + up) // 4}, '0'))), {w if codec == 'base16' else 2 * w}, '0')"
        return F.expr(text if codec == "base16" else f"unhex({text})")
    raise ValueError(f"unknown codec {codec}")
