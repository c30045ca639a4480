"""Displaced probes: the query and four diagonally shifted copies of it, pooled.

The shift is p percent of the query's width and height.  Pooled candidates are ranked by their
distance to the original query; trimming each probe to its own k nearest before (by that same distance)
cannot change the answer, so ``per_probe_keep`` only moves work.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.measures import dist2
from .index import BoxIndex
from .probe import Q_BOX, halves_of, locate, ranked, scan, topk_of, without_self

#: North-east, south-east, south-west, north-west.
SHIFTS = ((0, 0), (1, 1), (1, -1), (-1, -1), (-1, 1))


def boxes(queries: DataFrame, p: float, by: str = "q_") -> DataFrame:
    """Five rows a query: probe_id 0 is the query, 1 to 4 its copies; d_box is the shifted box."""
    dx, dy = f"(({by}xmax - {by}xmin) * {p} / 100.0)", f"(({by}ymax - {by}ymin) * {p} / 100.0)"
    made = ", ".join(
        f"named_struct('probe_id', {i}, 'd_xmin', {by}xmin + {sx} * {dx}, 'd_ymin', {by}ymin + {sy} * {dy}, 'd_xmax', {by}xmax + {sx} * {dx}, 'd_ymax', {by}ymax + {sy} * {dy})" for i, (sx, sy) in enumerate(SHIFTS)
    )
    return queries.withColumn("d", F.explode(F.expr(f"array({made})"))).select("*", "d.*").drop("d")


D_BOX = ("d_xmin", "d_ymin", "d_xmax", "d_ymax")


def _pool(index: BoxIndex, queries: DataFrame, k: int, p: float, rows: int, per_probe_keep: str, trim_by: str, include_self: bool) -> DataFrame:
    before, after = halves_of(rows)
    more = int(not include_self)
    probes = locate(index, index.keyed(boxes(queries, p) if p else boxes(queries, 0).where("probe_id = 0"), D_BOX))
    span = F.struct((F.col("place") - before - more).alias("lo"), (F.col("place") + after + more).alias("hi"), F.col("place").alias("place"))
    kept = (lambda found: found) if include_self else (lambda found: without_self(found, before, after))
    if trim_by == "original" and per_probe_keep == "topk":
        # scans of one query that overlap are read once
        return kept(scan(index, probes.groupBy("qid", *Q_BOX).agg(F.sort_array(F.collect_set(span)).alias("spans")))).withColumn("dist2", dist2()).drop("spans", "pos")
    apart = kept(scan(index, probes.select("qid", *Q_BOX, "probe_id", *D_BOX, F.array(span).alias("spans")))).withColumns({"dist2": dist2(), "own2": dist2("d_")})
    if per_probe_keep == "topk":
        w = Window.partitionBy("qid", "probe_id").orderBy("own2" if trim_by == "own" else "dist2", "id")
        apart = apart.withColumn("own_rank", F.row_number().over(w)).where(F.col("own_rank") <= k)
    return apart.dropDuplicates(["qid", "id"])


def topk_batch(index: BoxIndex, queries: DataFrame, k: int, p: float, scan_factor: int = 2, *, rows: int | None = None, per_probe_keep: str = "topk", trim_by: str = "original", include_self: bool = True) -> DataFrame:
    """qid, id, dist2, dist, rnk; ``p`` in percent (0: the plain probe)."""
    if per_probe_keep not in ("topk", "all") or trim_by not in ("original", "own"):
        raise ValueError("per_probe_keep is topk or all; trim_by is original or own")
    r = rows if rows is not None else scan_factor * k
    pool = reduce(DataFrame.unionByName, [_pool(one, queries, k, p, r, per_probe_keep, trim_by, include_self) for one in (index, *index.deltas)])
    return ranked(pool, k).select("qid", "id", "dist2", F.sqrt("dist2").alias("dist"), "rnk")


def topk_single(index: BoxIndex, box, k: int, p: float, scan_factor: int = 2, *, rows: int | None = None, skip_id: int | None = None) -> DataFrame:
    """One query box: five scans in one bounded read, pooled by distance to the original."""
    x0, y0, x1, y1 = box
    dx, dy = (x1 - x0) * p / 100.0, (y1 - y0) * p / 100.0
    moved = [(x0 + sx * dx, y0 + sy * dy, x1 + sx * dx, y1 + sy * dy) for sx, sy in SHIFTS]
    return topk_of(index, moved, box, k, rows if rows is not None else scan_factor * k, skip_id)
