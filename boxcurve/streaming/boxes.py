"""Boxes from event streams, appends to an index, probes of streams.

Every builder takes a streaming DataFrame (or reads one with ``events_stream``) and returns
another; ``drain`` runs one to the end of its source into a table, for batch use and tests.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import index as ix
from ..operators import probe
from ..operators.grid import BOX, GridSpec
from ..plans.scratch import Scratch
from ..sources.tables import SCHEMAS


def events_stream(spark: SparkSession, sf_dir: str, *, files_per_trigger: int = 16) -> DataFrame:
    """The events table as a stream of points (user_id, ts, event_type, x seconds, y cents)."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/events.parque[t]")  # a pattern: the table may be one file
    return points(raw)


def points(raw: DataFrame) -> DataFrame:
    return raw.select("event_id", "user_id", "ts", "event_type", F.expr("unix_micros(ts) div 1000000 - 1704067200").alias("x"), F.floor(F.col("value") * 100 + 0.5).cast("long").alias("y"))


def _extent(df: DataFrame, *by) -> DataFrame:
    return df.groupBy(*by).agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"), F.count("*").alias("n"))


def tumbling_extent(stream: DataFrame, length: str = "1 day", late: str | None = "1 day") -> DataFrame:
    """A box for each user and window; without ``late`` for batches."""
    return _extent(stream.withWatermark("ts", late) if late else stream, "user_id", F.window("ts", length).alias("w")).select("user_id", F.col("w.start").alias("start"), *BOX, "n")


def sliding_extent(stream: DataFrame, length: str = "2 days", slide: str = "1 day", late: str = "1 day") -> DataFrame:
    return _extent(stream.withWatermark("ts", late), "user_id", F.window("ts", length, slide).alias("w")).select("user_id", F.col("w.start").alias("start"), *BOX, "n")


def session_boxes(stream: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    """A box for each session of a user; state ends with the watermark."""
    return _extent(stream.withWatermark("ts", late), "user_id", F.session_window("ts", gap).alias("w")).select("user_id", F.col("w.start").alias("start"), *BOX, "n")


def running_box(stream: DataFrame, idle_ms: int = 7 * 86_400_000) -> DataFrame:
    """Each user's growing box after every batch; users idle for some time (event time) are forgotten."""

    def grow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        box = list(state.get) if state.exists else [2**62, 2**62, -(2**62), -(2**62), 0]
        latest = 0
        for f in frames:
            box = [min(box[0], int(f.x.min())), min(box[1], int(f.y.min())), max(box[2], int(f.x.max())), max(box[3], int(f.y.max())), box[4] + len(f)]
            latest = max(latest, int(f.ts.max().timestamp() * 1000))
        state.update(tuple(box))
        state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + idle_ms)
        yield pd.DataFrame([(key[0], *box)], columns=["user_id", *BOX, "n"])

    schema = "user_id bigint, xmin bigint, ymin bigint, xmax bigint, ymax bigint, n bigint"
    held = "xmin bigint, ymin bigint, xmax bigint, ymax bigint, n bigint"
    return stream.withWatermark("ts", "1 day").select("user_id", "ts", "x", "y").groupBy("user_id").applyInPandasWithState(grow, schema, held, "update", GroupStateTimeout.EventTimeTimeout)


def purchase_boxes(stream: DataFrame, clicks: str, purchases: str, within: str = "1 hour") -> DataFrame:
    """Two-point boxes of a user's click and a purchase that follows within some time: a stream-stream interval join."""
    a = stream.where(F.col("event_type") == clicks).withWatermark("ts", "1 day").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("x").alias("x0"), F.col("y").alias("y0"))
    b = stream.where(F.col("event_type") == purchases).withWatermark("ts", "1 day").select("user_id", F.col("ts").alias("t1"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    met = a.join(b, F.expr(f"u = user_id and t1 >= t0 and t1 <= t0 + interval {within}"))
    return met.select("user_id", F.least("x0", "x1").alias("xmin"), F.least("y0", "y1").alias("ymin"), F.greatest("x0", "x1").alias("xmax"), F.greatest("y0", "y1").alias("ymax"))


def probe_stream(queries: DataFrame, index: ix.BoxIndex, k: int, rows: int, scratch: Scratch) -> tuple[str, object]:
    """A stream of queries (qid, q_box) against a stored index; answers are appended to a table."""
    out = f"{scratch.root}/answers-{uuid.uuid4().hex[:8]}"

    def one(batch: DataFrame, number: int) -> None:
        # the batch number names the folder, so a batch that is run again replaces itself
        probe.topk_batch(index, batch, k, rows=rows).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return out, queries.writeStream.foreachBatch(one)


def index_appender(boxes: DataFrame, root: str, spec: GridSpec, curve: str = "hilbert"):
    """A stream of boxes (id, box) into delta indexes, one for each batch, idempotent by its number."""

    def one(batch: DataFrame, number: int) -> None:
        if batch.take(1):
            ix.build(batch, spec, curve, f"{root}/delta-{number:08d}", shards=1)

    return boxes.writeStream.foreachBatch(one)


def drain(stream: DataFrame, mode: str, scratch: Scratch, name: str) -> DataFrame:
    """Runs a stream to the end of its source.  ``complete`` and ``update`` keep the last word of each batch."""
    out = f"{scratch.root}/{name}-{uuid.uuid4().hex[:8]}"
    schema = stream.schema

    def one(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number:08d}")

    run = stream.writeStream.foreachBatch(one).outputMode(mode).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start()
    run.awaitTermination()
    spark = stream.sparkSession
    got = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(out) if mode == "append" else spark.read.parquet(out)
    return got


def last_batch(rows: DataFrame, *by: str) -> DataFrame:
    """Of rows with a batch number the latest for each key."""
    return rows.groupBy(*by).agg(F.max_by(F.struct(*(c for c in rows.columns if c not in (*by, "batch"))), "batch").alias("r")).select(*by, "r.*")


def late_rows(run) -> int:
    """Rows that a finished query dropped behind its watermark."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in run.recentProgress for op in p["stateOperators"])
