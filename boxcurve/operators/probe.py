"""Approximate top-k: a bounded scan around the query's place in the curve order, re-ranked.

"Before" means a strictly smaller key; equal keys lie in the upper half, by id.  Of r rows
floor(r/2) are before; at the ends of the order a scan is shorter, never wrapped.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.measures import dist2
from .grid import BOX
from .index import BLOCK, BoxIndex

#: Query rows that are broadcast to the index scan; more are joined with a shuffle.
MOST_BROADCAST = 500_000
Q_BOX = tuple(f"q_{c}" for c in BOX)


def halves_of(rows: int) -> tuple[int, int]:
    """Rows before the place, rows from it on."""
    return rows // 2, rows - rows // 2


def topk(index: BoxIndex, box, k: int, scan_factor: int = 2, *, rows: int | None = None, skip_id: int | None = None) -> DataFrame:
    """One query box: id, box, dist2, dist, rnk.  Reads the rows of the scan and at most a block more."""
    return topk_of(index, [box], box, k, rows if rows is not None else scan_factor * k, skip_id)


def topk_of(index: BoxIndex, probes: list, box, k: int, rows: int, skip_id: int | None = None) -> DataFrame:
    """The scans of some probe boxes, pooled and ranked by the distance to ``box``: one read, in which scans that overlap are read once."""
    pool = reduce(DataFrame.unionByName, [_near(one, probes, rows, skip_id) for one in (index, *index.deltas)])
    boxed = pool.select("id", *BOX, *(F.lit(v).alias(q) for v, q in zip(box, Q_BOX, strict=True)))
    best = boxed.withColumn("dist2", dist2()).orderBy("dist2", "id").limit(k)
    return best.withColumn("rnk", F.row_number().over(Window.orderBy("dist2", "id"))).select("id", *BOX, "dist2", F.sqrt("dist2").alias("dist"), "rnk")


def _near(one: BoxIndex, probes: list, rows: int, skip_id: int | None) -> DataFrame:
    """Stored rows in the scan of any of the probes.

    Block starts on the driver bound each place to a block, which gives literal ranges of positions and keys
    for the read; the places themselves come from the rows read (about ``rows`` for each probe).
    """
    before, after = halves_of(rows)
    more = int(skip_id is not None)
    keys = list(dict.fromkeys(one.key(p) for p in probes))
    bounds = [one.bounds(key) for key in keys]
    spans: list[list[int]] = []
    for lo, hi in sorted((low - 1 - before - more, high + after + more) for low, high in bounds):
        if spans and lo <= spans[-1][1]:
            spans[-1][1] = max(spans[-1][1], hi)
        else:
            spans.append([lo, hi])
    table = one.rows.select("shard", "id", *BOX, "pos", "key_hi", "key_lo")
    if not one.fences:
        return table.select("id", *BOX)
    within = []
    for lo, hi in spans:
        shards = one.shards_of(lo, hi)
        low, high = one.fences[shards[0]]["min_hi"], one.fences[shards[-1]]["max_hi"]
        within.append(F.col("shard").isin([one.fences[i]["shard"] for i in shards]) & (F.col("pos") >= lo) & (F.col("pos") < hi) & (F.col("key_hi") >= low) & (F.col("key_hi") <= high))
    read = table.where(reduce(lambda a, b: a | b, within))
    whole = Window.partitionBy(F.lit(0))  # a bounded number of rows
    below = lambda key: (F.col("key_hi") < key[0]) | ((F.col("key_hi") == key[0]) & (F.col("key_lo") < key[1]))
    named = read.withColumns({f"place{i}": F.coalesce(F.max(F.when(below(key), F.col("pos"))).over(whole) + 1, F.lit(bounds[i][0])) for i, key in enumerate(keys)})
    if skip_id is not None:
        named = named.withColumn("self", F.max(F.when(F.col("id") == skip_id, F.col("pos"))).over(whole)).where(F.col("id") != skip_id)
    hit = reduce(lambda a, b: a | b, [_in_scan(F.col("pos"), F.col(f"place{i}"), before, after, F.col("self") if more else None) for i in range(len(keys))])
    return named.where(hit).select("id", *BOX)


def _in_scan(pos: Column, place: Column, before: int, after: int, own: Column | None) -> Column:
    """Whether a position lies in the scan around a place; a stored query box, which is left out, makes room for one more row on its side."""
    low, high = place - before, place + after
    if own is not None:
        high = high + F.when((own >= place) & (own < high), 1).otherwise(0)
        low = low - F.when((own < place) & (own >= low), 1).otherwise(0)
    return (pos >= low) & (pos < high)


def _small(df: DataFrame) -> DataFrame:
    """A hint where the row count has been checked."""
    return F.broadcast(df) if df.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST else df


def locate(index: BoxIndex, queries: DataFrame) -> DataFrame:
    """``queries(..., key_hi, key_lo)`` with ``place``: how many stored rows have a smaller key.

    Fences give the shard (binary search over a bounded array), block starts the block, and one
    equi-join with that block the rest.
    """
    edges = np.array([(f["min_hi"], f["min_lo"]) for f in index.fences], dtype=[("hi", "i8"), ("lo", "i8")])
    numbers = np.array([f["shard"] for f in index.fences], np.int32)

    @F.pandas_udf("int")
    def shard_of(hi: pd.Series, lo: pd.Series) -> pd.Series:
        at = np.empty(len(hi), dtype=edges.dtype)
        at["hi"], at["lo"] = hi.to_numpy(), lo.to_numpy()
        return pd.Series(numbers[np.maximum(np.searchsorted(edges, at, "left") - 1, 0)])

    # what the probes share is their key: each distinct one is located once
    keys = queries.select("key_hi", "key_lo").distinct().withColumn("shard", shard_of("key_hi", "key_lo"))
    starts = index.blocks.join(_small(keys.select("shard").distinct()), "shard", "left_semi")
    both = starts.select("shard", "key_hi", "key_lo", "block", F.lit(1).alias("kind")).unionByName(keys.select("shard", "key_hi", "key_lo", F.lit(None).cast("long").alias("block"), F.lit(0).alias("kind")))
    up_to = Window.partitionBy("shard").orderBy("key_hi", "key_lo", "kind", "block").rowsBetween(Window.unboundedPreceding, 0)
    asof = both.withColumn("home", F.last("block", ignorenulls=True).over(up_to)).where("kind = 0").select("shard", F.col("key_hi").alias("k_hi"), F.col("key_lo").alias("k_lo"), "home")
    stored = index.rows.select("shard", F.col("block").alias("home"), "key_hi", "key_lo", "pos")
    below = (F.col("key_hi") < F.col("k_hi")) | ((F.col("key_hi") == F.col("k_hi")) & (F.col("key_lo") < F.col("k_lo")))
    found = stored.join(_small(asof), ["shard", "home"]).groupBy("k_hi", "k_lo").agg((F.max(F.when(below, F.col("pos"))) + 1).alias("place"))
    # a key at or below the first of its shard can only be the lowest of all
    placed = asof.join(found, ["k_hi", "k_lo"], "left").select(F.col("k_hi").alias("key_hi"), F.col("k_lo").alias("key_lo"), F.coalesce("place", F.lit(index.fences[0]["first"] if index.fences else 0)).alias("place"))
    return queries.join(placed, ["key_hi", "key_lo"])


def scan(index: BoxIndex, spans: DataFrame) -> DataFrame:
    """``spans(qid, q_box, spans array<struct<lo, hi, place>>)`` against the index: each stored row once for each query.

    Returns qid, q_box, id, box, pos, spans.  An equi-join on blocks of positions; positions are
    dense, so no block is larger than another.
    """
    pieces = spans.withColumn("block", F.explode(F.expr(f"array_distinct(flatten(transform(spans, s -> if(s.hi > s.lo, sequence(greatest(s.lo, 0L) div {BLOCK}, (s.hi - 1) div {BLOCK}), cast(array() as array<bigint>)))))")))
    first = np.array([f["first"] for f in index.fences], np.int64)
    numbers = np.array([f["shard"] for f in index.fences], np.int32)

    @F.pandas_udf("array<int>")
    def shards_of(block: pd.Series) -> pd.Series:
        """Shards that hold rows of a block: one, or more where shards meet."""
        lo = np.maximum(np.searchsorted(first, block.to_numpy() * BLOCK, "right") - 1, 0)
        hi = np.maximum(np.searchsorted(first, (block.to_numpy() + 1) * BLOCK, "left"), lo + 1)
        return pd.Series([numbers[a:b] for a, b in zip(lo, hi, strict=True)])

    aimed = pieces.withColumn("shard", F.explode(shards_of("block")))
    stored = index.rows.select("shard", "block", "id", *BOX, "pos")
    hit = stored.join(_small(aimed), ["shard", "block"]).where(F.exists("spans", lambda s: (F.col("pos") >= s["lo"]) & (F.col("pos") < s["hi"])))
    return hit.drop("shard", "block")


def _spans(located: DataFrame, rows: int, more: int = 0) -> DataFrame:
    before, after = halves_of(rows)
    made = F.struct((F.col("place") - before - more).alias("lo"), (F.col("place") + after + more).alias("hi"), F.col("place").alias("place"))
    return located.groupBy("qid", *Q_BOX).agg(F.sort_array(F.collect_set(made)).alias("spans"))


def as_queries(boxes: DataFrame, qid: str = "id") -> DataFrame:
    """qid and q_box of stored or given boxes."""
    return boxes.select(F.col(qid).alias("qid"), *(F.col(c).alias(q) for c, q in zip(BOX, Q_BOX, strict=True)))


def without_self(found: DataFrame, before: int, after: int) -> DataFrame:
    """Of ``found(qid, id, pos, spans)``, scanned one row wider on both sides, what remains of the scans without the stored query box."""
    named = found.withColumn("own", F.max(F.when(F.col("id") == F.col("qid"), F.col("pos"))).over(Window.partitionBy("qid"))).where("id <> qid")
    none = F.lit(-1 << 62)
    return named.where(F.exists("spans", lambda s: _in_scan(F.col("pos"), s["place"], before, after, F.coalesce("own", none)))).drop("own")


def candidates(index: BoxIndex, queries: DataFrame, rows: int, include_self: bool = True) -> DataFrame:
    """Every scanned row: qid, q_box, id, box, rel (its position less the query's), dist2."""
    found = scan(index, _spans(locate(index, index.keyed(queries, Q_BOX)), rows, int(not include_self)))
    if not include_self:
        found = without_self(found, *halves_of(rows))
    return found.withColumn("rel", F.col("pos") - F.col("spans")[0]["place"]).withColumn("dist2", dist2()).drop("spans", "pos")


def ranked(pool: DataFrame, k: int) -> DataFrame:
    """The k nearest of each query; the limit runs before the shuffle as well."""
    w = Window.partitionBy("qid").orderBy("dist2", "id")
    return pool.withColumn("rnk", F.row_number().over(w)).where(F.col("rnk") <= k)


def topk_batch(index: BoxIndex, queries: DataFrame, k: int, scan_factor: int = 2, *, rows: int | None = None, include_self: bool = True) -> DataFrame:
    """qid, id, dist2, dist, rnk for every query of ``queries(qid, q_box)``."""
    r = rows if rows is not None else scan_factor * k
    pool = reduce(DataFrame.unionByName, [candidates(one, queries, r, include_self) for one in (index, *index.deltas)])
    return ranked(pool, k).select("qid", "id", "dist2", F.sqrt("dist2").alias("dist"), "rnk")


def topk_window(boxes: DataFrame, k: int, rows: int) -> DataFrame:
    """Top-k of every stored box of a small keyed table by one window frame in (key, id) order.

    For tests and small data: the frame needs all rows in one partition.  Unlike ``topk_batch`` the
    place of a box is its own position, also among equal keys.
    """
    before, after = halves_of(rows)
    w = Window.orderBy("key_hi", "key_lo", "id").rowsBetween(-before, after - 1)
    near = boxes.withColumn("near", F.collect_list(F.struct("id", *BOX)).over(w))
    pairs = near.select(F.col("id").alias("qid"), *(F.col(c).alias(q) for c, q in zip(BOX, Q_BOX, strict=True)), F.explode("near").alias("m")).select("qid", *Q_BOX, "m.*")
    return ranked(pairs.withColumn("dist2", dist2()), k).select("qid", "id", "dist2", "rnk")
