"""Uniform grids of 2^order cells an axis, the same for every curve."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CELLS = ("gx1", "gy1", "gx2", "gy2")
BOX = ("xmin", "ymin", "xmax", "ymax")


def order_for(largest: int) -> int:
    """Bits that the largest coordinate needs: the curve order of an identity grid."""
    return max(1, int(largest).bit_length())


@dataclass(frozen=True)
class GridSpec:
    order: int
    origin: tuple[float, float] = (0, 0)
    cell: tuple[float, float] = (1, 1)

    @classmethod
    def identity(cls, order: int) -> GridSpec:
        return cls(order)

    @classmethod
    def fit(cls, df: DataFrame, order: int) -> GridSpec:
        """The grid that just covers all boxes; one aggregate, four numbers to the driver."""
        r = df.agg(F.min("xmin").alias("x0"), F.max("xmax").alias("x1"), F.min("ymin").alias("y0"), F.max("ymax").alias("y1")).first()
        if r["x0"] is None:
            return cls(order)
        top = (1 << order) - 1
        return cls(order, (float(r["x0"]), float(r["y0"])), tuple(float(b - a) / top or 1.0 for a, b in ((r["x0"], r["x1"]), (r["y0"], r["y1"]))))

    def cell_of(self, c: str, rounding: str = "nearest") -> Column:
        axis = 0 if c.split("_")[-1].startswith("x") else 1
        at = F.col(c) if self.origin[axis] == 0 and self.cell[axis] == 1 else (F.col(c) - self.origin[axis]) / self.cell[axis]
        at = F.floor(at + 0.5) if rounding == "nearest" else F.floor(at)
        return F.greatest(F.lit(0), F.least(F.lit((1 << self.order) - 1), at)).cast("long")

    def place(self, box, rounding: str = "nearest") -> list[int]:
        """Cells of one box on the driver."""
        import math

        out = []
        for i, v in enumerate(box):
            at = (v - self.origin[i % 2]) / self.cell[i % 2]
            out.append(min(max(math.floor(at + 0.5 if rounding == "nearest" else at), 0), (1 << self.order) - 1))
        return out


def quantize(df: DataFrame, spec: GridSpec, rounding: str = "nearest", box: tuple[str, ...] = BOX) -> DataFrame:
    """Adds the cells gx1, gy1, gx2, gy2; values beyond the grid go to its edge."""
    return df.withColumns({g: spec.cell_of(c, rounding) for g, c in zip(CELLS, box, strict=True)})
