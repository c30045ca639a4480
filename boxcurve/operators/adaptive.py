"""Displacement and scan width chosen for each query while it still pays."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import Scratch
from . import displace, probe
from .index import BoxIndex
from .probe import Q_BOX


def _worst(found: DataFrame, k: int) -> DataFrame:
    """The k-th (or last) distance of each query, and whether k were found."""
    return found.groupBy("qid").agg(F.max("dist2").alias("worst"), (F.count("*") >= k).alias("full"))


def topk_width(index: BoxIndex, queries: DataFrame, k: int, start: int = 2, max_factor: int = 16, scratch: Scratch | None = None) -> DataFrame:
    """Doubles the scan of each query until its k-th distance stands still; qid, id, dist2, rnk, rows_scanned.

    Only queries that still improve are probed again; at most log2(max_factor / start) + 1 passes.
    """
    scratch = scratch or Scratch(index.spark, "adaptive")
    factor, active, done, last = start, queries, None, None
    while True:
        now = scratch.keep(probe.topk_batch(index, active, k, factor).select("qid", "id", "dist2", "rnk").withColumn("rows_scanned", F.lit(factor * k).cast("long")), "pass")
        settled = now if done is None else now.unionByName(done)
        if factor * 2 > max_factor:
            return settled
        worst = scratch.keep(_worst(now, k), "worst")
        if last is None:
            going = worst.select("qid")
        else:
            going = worst.join(last.withColumnRenamed("worst", "was").drop("full"), "qid").where((F.col("worst") < F.col("was")) | ~F.col("full")).select("qid")
        going = scratch.keep(going, "going")
        if not going.take(1):
            return settled
        rest = now.join(going, "qid", "left_anti")
        done = rest if done is None else done.unionByName(rest)
        active, last, factor = active.join(going, "qid", "left_semi"), worst, factor * 2


def topk_displacement(index: BoxIndex, queries: DataFrame, k: int, ps: Sequence[float] = (0, 5, 10, 20, 40), scan_factor: int = 2, scratch: Scratch | None = None) -> DataFrame:
    """Tries displacements in turn for each query until its k-th distance stands still; qid, id, dist2, rnk, p (the last that helped)."""
    scratch = scratch or Scratch(index.spark, "adaptive")
    pool = scratch.keep(displace.topk_batch(index, queries, k, ps[0], scan_factor).select("qid", "id", "dist2").withColumn("p", F.lit(float(ps[0]))), "pass")
    active = queries
    for p in ps[1:]:
        more = displace.topk_batch(index, active, k, p, scan_factor).select("qid", "id", "dist2").withColumn("p", F.lit(float(p)))
        both = pool.unionByName(more).groupBy("qid", "id").agg(F.min("dist2").alias("dist2"), F.min("p").alias("p"))
        after = scratch.keep(probe.ranked(both, k).drop("rnk"), "pass")
        going = _worst(after, k).join(_worst(pool, k).select("qid", F.col("worst").alias("was")), "qid").where("worst < was").select("qid")
        going = scratch.keep(going, "going")
        pool = after
        if not going.take(1):
            break
        active = active.join(going, "qid", "left_semi").select("qid", *Q_BOX)
    return probe.ranked(pool, k)
