"""Distances, overlaps and attainments."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BOX = ("xmin", "ymin", "xmax", "ymax")
THRESHOLDS = (70, 80, 90, 100)


def dist2(prefix: str = "q_", box: Sequence[str] = BOX) -> Column:
    """Squared Euclidean distance between two boxes as 4D points; exact on integers."""
    total = None
    for c in box:
        gap = F.col(c) - F.col(f"{prefix}{c}")
        total = gap * gap if total is None else total + gap * gap
    return total


def jaccard_percent(prefix: str = "q_") -> Column:
    """Intersection over union of two boxes, percent; equal degenerate boxes count 100."""
    w = F.greatest(F.lit(0), F.least("xmax", f"{prefix}xmax") - F.greatest("xmin", f"{prefix}xmin"))
    h = F.greatest(F.lit(0), F.least("ymax", f"{prefix}ymax") - F.greatest("ymin", f"{prefix}ymin"))
    area = lambda p: (F.col(f"{p}xmax") - F.col(f"{p}xmin")) * (F.col(f"{p}ymax") - F.col(f"{p}ymin"))
    both = w * h
    union = area("") + area(prefix) - both
    same = (F.col("xmin") == F.col(f"{prefix}xmin")) & (F.col("ymin") == F.col(f"{prefix}ymin")) & (F.col("xmax") == F.col(f"{prefix}xmax")) & (F.col("ymax") == F.col(f"{prefix}ymax"))
    return F.when(union > 0, both * 100.0 / union).when(same, 100.0).otherwise(0.0)


def overlap(approx: DataFrame, exact: DataFrame, k: int, by: Sequence[str] = ()) -> DataFrame:
    """qid (and the ``by`` columns of ``approx``), overlap percent: ids of the exact top k that were found."""
    truth = exact.where(F.col("rnk") <= k).select("qid", "id")
    groups = approx.select(*by, "qid").distinct()
    found = approx.join(truth, ["qid", "id"]).groupBy(*by, "qid").agg(F.count_distinct("id").alias("hits"))
    return groups.join(found, [*by, "qid"], "left").select(*by, "qid", (F.coalesce("hits", F.lit(0)) * 100.0 / k).alias("overlap"))


def attainment(overlaps: DataFrame, by: Sequence[str], thresholds: Sequence[int] = THRESHOLDS) -> DataFrame:
    """Percent of queries whose overlap reaches each threshold; cumulative, so rows need not sum to 100."""
    wide = overlaps.groupBy(*by).agg(*(F.avg(F.when(F.col("overlap") >= t, 100.0).otherwise(0.0)).alias(f"t{t}") for t in thresholds), F.avg("overlap").alias("avg_overlap"))
    pairs = F.explode(F.array(*(F.struct(F.lit(t).alias("threshold"), F.col(f"t{t}").alias("pct")) for t in thresholds)))
    return wide.select(*by, pairs.alias("p"), "avg_overlap").select(*by, "p.threshold", F.round("p.pct", 6).alias("pct"), F.round("avg_overlap", 6).alias("avg_overlap"))


def relative_recall(averages: DataFrame, value: str = "avg_overlap") -> DataFrame:
    """Each curve's mean recall over that of the prime-logarithm key, for the same k and rows."""
    base = averages.where(F.col("curve") == "primelog").select("k", "scan_rows", F.col(value).alias("base"))
    return averages.join(base, ["k", "scan_rows"]).withColumn("relative", F.round(F.col(value) / F.col("base"), 6)).drop("base")


def gain(baseline: float, ours: float, kind: str) -> float:
    """Times faster (``time``), or percent of storage saved (``storage``)."""
    return baseline / ours if kind == "time" else 100 * (1 - ours / baseline)
