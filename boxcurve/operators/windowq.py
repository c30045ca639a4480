"""Window retrieval: boxes that overlap, lie within, contain, or are covered by a region."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import Scratch
from .grid import BOX
from .index import BoxIndex
from .probe import _small

MODES = ("overlaps", "within", "contains", "cover_share")
#: Rows of one kind in a part of a cell; pairs tested and rows held for which a task is planned; most tasks planned.
PART = 2048
PAIRS_A_TASK = 1_000_000
ROWS_A_TASK = 500_000
MOST_TASKS = 20_000


def condition(region, mode: str = "overlaps", share: float = 0.5) -> Column:
    x0, y0, x1, y1 = region
    if mode == "overlaps":
        return (F.col("xmin") <= x1) & (F.col("xmax") >= x0) & (F.col("ymin") <= y1) & (F.col("ymax") >= y0)
    if mode == "within":
        return (F.col("xmin") >= x0) & (F.col("xmax") <= x1) & (F.col("ymin") >= y0) & (F.col("ymax") <= y1)
    if mode == "contains":
        return (F.col("xmin") <= x0) & (F.col("xmax") >= x1) & (F.col("ymin") <= y0) & (F.col("ymax") >= y1)
    if mode == "cover_share":
        w = F.greatest(F.lit(0), F.least(F.col("xmax"), F.lit(x1)) - F.greatest(F.col("xmin"), F.lit(x0)))
        h = F.greatest(F.lit(0), F.least(F.col("ymax"), F.lit(y1)) - F.greatest(F.col("ymin"), F.lit(y0)))
        return condition(region) & (w * h >= share * (x1 - x0) * (y1 - y0))
    raise ValueError(f"mode is one of {MODES}")


def select(table: DataFrame | BoxIndex, region, mode: str = "overlaps", share: float = 0.5) -> DataFrame:
    """Comparisons on plain columns, so they reach the scan; an index also skips shards whose extent cannot hold an answer."""
    if isinstance(table, BoxIndex):
        x0, y0, x1, y1 = region
        alive = [f["shard"] for f in table.fences if f["extent"][0] <= x1 and f["extent"][2] >= x0 and f["extent"][1] <= y1 and f["extent"][3] >= y0]
        table = table.rows.where(F.col("shard").isin(alive)) if alive else table.rows.where(F.lit(False))
    return table.where(condition(region, mode, share))


def _starts(boxes: DataFrame, cell_x: int, cell_y: int) -> DataFrame:
    """A row for each cell that a box touches: cx, cy, kind.

    A box starts in the cell of its lower corner.  Kinds: a starts here in x and y, b in x only, c in y only, d in neither.
    An inverted axis touches the cell of its lower value alone: there the box meets all that it meets.
    """
    low, high = ({c: f"cast(floor({c}{end} / {size}) as bigint)" for c, size in (("x", cell_x), ("y", cell_y))} for end in ("min", "max"))
    for c in "xy":
        boxes = boxes.withColumn(f"c{c}", F.explode(F.expr(f"sequence({low[c]}, greatest({low[c]}, {high[c]}))")))
    return boxes.withColumn("kind", F.expr(f"case when cx = {low['x']} then if(cy = {low['y']}, 'a', 'b') else if(cy = {low['y']}, 'c', 'd') end"))


def overlapping_pairs(boxes: DataFrame, cell_x: int, cell_y: int, part: int = PART) -> DataFrame:
    """Pairs a < b of intersecting boxes: equi-join on coarse cells, and on parts of the cells that hold more than ``part`` rows.

    Two boxes are met in one cell only, that of the greater of their lower ends.  One of them starts there in x and
    one in y, so of the kinds a with all and b with c are joined.  The kinds of a large cell are dealt out to parts, and
    two parts are one task's work, so that no cell is one task's.
    """
    scratch = Scratch(boxes.sparkSession, "pairs")
    spread = _starts(scratch.keep(boxes.select("id", *BOX), "boxes"), cell_x, cell_y)
    kinds = {"ga": "a", "gb": "b", "gc": "c", "gd": "bcd"}
    cells = scratch.keep(spread.groupBy("cx", "cy").agg(*(F.count_if(F.col("kind").isin(*k)).alias(g) for g, k in kinds.items())), "cells")
    rows, tested = (v or 0 for v in cells.agg(F.sum(F.col("ga") + F.col("gd")), F.sum(F.expr("double(ga) * (ga / 2 + gd) + double(gb) * gc"))).first())
    tasks = int(min(MOST_TASKS, 1 + max(tested // PAIRS_A_TASK, rows // ROWS_A_TASK)))
    large = cells.where(F.col("ga") + F.col("gd") > part).select("cx", "cy", *(F.ceil(F.col(g) / part).alias(g) for g in kinds))
    known = spread.join(_small(large), ["cx", "cy"], "left").withColumns({g: F.coalesce(g, F.lit(1).cast("bigint")) for g in kinds})

    def side(name: str, when: str) -> DataFrame:
        at = known.select("cx", "cy", F.explode(F.expr(f"case {when} end")).alias("at"), "kind", F.col("id").alias(name), *(F.col(c).alias(f"{name}_{c}") for c in BOX))
        return at.select("cx", "cy", "at.*", *at.columns[3:]).repartition(tasks, "cx", "cy", "step", "l", "r")

    own = lambda g: f"pmod(xxhash64(id), greatest({g}, 1L))"
    copies = lambda step, left, right, first, last: f"if({first} <= {last}, transform(sequence({first}, {last}), n -> named_struct('step', {step}, 'l', {left}, 'r', {right})), array())"
    # parts of kind a meet themselves and later ones, then those of the other kinds
    left = side("p", f"when kind = 'a' then {copies(1, own('ga'), 'n', own('ga'), 'ga + gd - 1')} when kind = 'b' then {copies(2, own('gb'), 'n', '0L', 'gc - 1')}")
    to_a = copies(1, "n", f"ga + {own('gd')}", "0L", "ga - 1")
    right = side("q", f"when kind = 'a' then {copies(1, 'n', own('ga'), '0L', own('ga'))} when kind = 'c' then concat({to_a}, {copies(2, 'n', own('gc'), '0L', 'gb - 1')}) else {to_a}")
    once = right.withColumn("half", F.expr("kind = 'a' and l = r")).drop("kind")
    met = left.drop("kind").join(once.hint("shuffle_hash"), ["cx", "cy", "step", "l", "r"])
    met = met.where("p_xmin <= q_xmax and q_xmin <= p_xmax and p_ymin <= q_ymax and q_ymin <= p_ymax and if(half, p < q, p <> q)")
    return met.select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"))
