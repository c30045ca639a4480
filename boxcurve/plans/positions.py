"""Dense global positions without a window over one partition."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch

#: monotonically_increasing_id keeps the partition in the bits above these.
_ROW_BITS = 33


def add_positions(df: DataFrame, by: Sequence[str], name: str = "pos", *, partitions: int | None = None, scratch: Scratch | None = None, shard: str | None = None, first: int = 0) -> DataFrame:
    """``df`` sorted by ``by`` (which must be unique together) with positions first, first+1, ...

    One range exchange, a sort within partitions, and a prefix sum over one number for each
    partition.  The sorted rows are written once, so partitions and positions cannot drift
    apart when tasks are retried.  ``shard`` names a column for the partition number.
    """
    scratch = scratch or Scratch(df.sparkSession, "positions")
    parts = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = df.repartitionByRange(parts, *by).sortWithinPartitions(*by).withColumn("_at", F.monotonically_increasing_id())
    held = scratch.keep(placed, "sorted")
    part = F.shiftright("_at", _ROW_BITS).cast("int")
    counts = held.groupBy(part.alias("_part")).agg(F.count("*").alias("rows")).collect()  # one row a partition
    total, offsets = first, []
    for r in sorted(counts, key=lambda r: r["_part"]):
        offsets.append((r["_part"], total))
        total += r["rows"]
    table = df.sparkSession.createDataFrame(offsets, "_part int, _offset bigint")
    joined = held.withColumn("_part", part).join(F.broadcast(table), "_part")
    out = joined.withColumn(name, F.col("_offset") + F.col("_at").bitwiseAND(F.lit((1 << _ROW_BITS) - 1)))
    if shard:
        out = out.withColumn(shard, F.col("_part"))
    return out.drop("_part", "_offset", "_at")
