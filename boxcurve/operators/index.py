"""The box index: boxes sorted by (curve key, id) in Parquet shards, with dense positions.

``rows/`` holds one directory a shard (a run of the order), so a literal shard number prunes
partitions; ``blocks/`` holds, by shard, the first key of every run of ``BLOCK`` positions.  The
driver keeps one fence for each shard, and the block starts of the shards it has probed last.  Appends go to ``deltas``, each an index of its own,
until ``compact`` merges them.
"""

from __future__ import annotations

import json
import uuid
from bisect import bisect_left, bisect_right
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.curves import key_of, with_key
from ..plans.positions import add_positions
from ..plans.scratch import Scratch
from .grid import BOX, GridSpec, quantize

#: Positions that one block of the equi-join spans.
BLOCK = 128
#: Fences are held by the driver and sent with tasks; an index that would need more gets larger shards.
MOST_SHARDS = 200_000
ROWS_PER_SHARD = 2_000_000
#: Block starts that the driver keeps of the shards it has probed (16 bytes each).
MOST_STARTS = 2_000_000
#: Keys in numpy, compared as pairs.
KEY = np.dtype([("hi", "i8"), ("lo", "i8")])


@dataclass
class BoxIndex:
    spark: SparkSession
    path: str
    curve: str
    spec: GridSpec
    n: int
    fences: list[dict]
    deltas: list[BoxIndex] = field(default_factory=list)
    #: block starts of the shards that were probed last: shard -> (block numbers, keys)
    held: dict[int, tuple[np.ndarray, np.ndarray]] = field(default_factory=dict, repr=False, compare=False)

    @property
    def rows(self) -> DataFrame:
        """id, box, key_hi, key_lo, pos, block, shard."""
        return self.spark.read.parquet(f"{self.path}/rows")

    @property
    def blocks(self) -> DataFrame:
        """shard, block, key_hi, key_lo of the first row."""
        return self.spark.read.parquet(f"{self.path}/blocks")

    def key(self, box) -> tuple[int, int]:
        """The key of one box, on the driver, by the kernel that made the stored ones."""
        cells = [np.array([c]) for c in (box if self.curve == "primelog" else self.spec.place(box))]
        hi, lo = key_of(self.curve, cells, self.spec.order)
        return int(hi[0]), int(lo[0])

    def keyed(self, df: DataFrame, box: tuple[str, ...] = BOX) -> DataFrame:
        return keyed(df, self.spec, self.curve, box)

    def shard_before(self, key: tuple[int, int]) -> int:
        """Place in the fence list of the last shard that starts below the key (the first, if none does)."""
        lo, hi = 0, len(self.fences)
        while lo < hi:
            mid = (lo + hi) // 2
            if (self.fences[mid]["min_hi"], self.fences[mid]["min_lo"]) < key:
                lo = mid + 1
            else:
                hi = mid
        return max(lo - 1, 0)


    def starts(self, shard: int) -> tuple[np.ndarray, np.ndarray]:
        """Block numbers of a shard and the key each starts with; the last few shards are kept."""
        if shard not in self.held:
            got = self.blocks.where(F.col("shard") == shard).select("block", "key_hi", "key_lo").toArrow().sort_by("block")
            keys = np.empty(got.num_rows, KEY)
            keys["hi"], keys["lo"] = got["key_hi"].to_numpy(), got["key_lo"].to_numpy()
            while self.held and sum(len(b) for b, _ in self.held.values()) + got.num_rows > MOST_STARTS:
                del self.held[next(iter(self.held))]
            self.held[shard] = (got["block"].to_numpy(), keys)
        return self.held[shard]

    def shards_of(self, first: int, end: int) -> list[int]:
        """Places in the fence list of the shards that hold positions from ``first`` up to ``end``."""
        edges = [f["first"] for f in self.fences]
        return [i for i in range(max(bisect_right(edges, first) - 1, 0), bisect_left(edges, end)) if edges[i] + self.fences[i]["rows"] > first]

    def bounds(self, key: tuple[int, int]) -> tuple[int, int]:
        """The least and the greatest number of rows that can have a smaller key: a block apart at most."""
        if not self.fences:
            return 0, 0
        fence = self.fences[self.shard_before(key)]
        blocks, keys = self.starts(fence["shard"])
        at = int(np.searchsorted(keys, np.array(key, KEY), "left")) - 1
        if at < 0:
            return fence["first"], fence["first"]
        return max(int(blocks[at]) * BLOCK, fence["first"]) + 1, min((int(blocks[at]) + 1) * BLOCK, fence["first"] + fence["rows"])


    def key_near(self, pos: int, above: bool) -> tuple[int, int] | None:
        """The key that the block of a position starts with; with ``above`` that of the next block, None beyond the last."""
        at = min(max(pos, 0), max(self.n - 1, 0))
        (place,) = self.shards_of(at, at + 1)
        blocks, keys = self.starts(self.fences[place]["shard"])
        i = int(np.searchsorted(blocks, at // BLOCK, "right")) - 1 + above
        if i < len(keys):
            return int(keys[i]["hi"]), int(keys[i]["lo"])
        if place + 1 == len(self.fences):
            return None
        return self.fences[place + 1]["min_hi"], self.fences[place + 1]["min_lo"]


def keyed(df: DataFrame, spec: GridSpec, curve: str, box: tuple[str, ...] = BOX) -> DataFrame:
    if curve == "primelog":
        return with_key(df, curve, spec.order, box)
    return with_key(quantize(df, spec, box=box), curve, spec.order).drop("gx1", "gy1", "gx2", "gy2")


def build(boxes: DataFrame, spec: GridSpec, curve: str = "hilbert", path: str | None = None, *, rows_per_shard: int = ROWS_PER_SHARD, shards: int | None = None) -> BoxIndex:
    """Keys in one map-only pass, one range exchange, sorted shards, one prefix sum over shards."""
    spark = boxes.sparkSession
    scratch = Scratch(spark, "index")
    path = path or f"{scratch.root}/index-{uuid.uuid4().hex[:8]}"
    # written once: the source is counted, sampled for ranges and sorted, and need not be made three times
    made, made_path = scratch.write(keyed(boxes.select("id", *BOX), spec, curve), "keyed")
    if shards is None:
        shards = max(1, -(-made.count() // rows_per_shard))
    placed = add_positions(made, ["key_hi", "key_lo", "id"], partitions=min(shards, MOST_SHARDS), scratch=scratch, shard="shard")
    placed.withColumn("block", F.expr(f"pos div {BLOCK}")).write.mode("overwrite").partitionBy("shard").parquet(f"{path}/rows")
    scratch.drop(made_path)
    return finish(spark, path, curve, spec)


def finish(spark: SparkSession, path: str, curve: str, spec: GridSpec) -> BoxIndex:
    """Blocks, fences and the description of an index whose rows are written."""
    rows = spark.read.parquet(f"{path}/rows")
    first = F.min(F.struct("pos", "key_hi", "key_lo"))
    starts = rows.groupBy("shard", "block").agg(first.alias("f")).select("shard", "block", "f.key_hi", "f.key_lo")
    starts.repartition("shard").sortWithinPartitions("shard", "block").write.mode("overwrite").partitionBy("shard").parquet(f"{path}/blocks")
    key = F.struct("key_hi", "key_lo", "id")
    got = rows.groupBy("shard").agg(
        F.min(key).alias("a"), F.max(key).alias("b"), F.min("pos").alias("first"), F.count("*").alias("rows"), F.min("xmin").alias("x0"), F.min("ymin").alias("y0"), F.max("xmax").alias("x1"), F.max("ymax").alias("y1")
    )
    fences = [
        {"shard": r["shard"], "min_hi": r["a"][0], "min_lo": r["a"][1], "min_id": r["a"][2], "max_hi": r["b"][0], "max_lo": r["b"][1], "max_id": r["b"][2], "first": r["first"], "rows": r["rows"], "extent": [r["x0"], r["y0"], r["x1"], r["y1"]]}
        for r in sorted(got.collect(), key=lambda r: r["first"])
    ]
    index = BoxIndex(spark, path, curve, spec, sum(f["rows"] for f in fences), fences)
    about = {"curve": curve, "order": spec.order, "origin": spec.origin, "cell": spec.cell, "n": index.n, "fences": fences}
    spark.createDataFrame([(json.dumps(about),)], "about string").coalesce(1).write.mode("overwrite").text(f"{path}/about")
    return index


def read(spark: SparkSession, path: str) -> BoxIndex:
    about = json.loads("".join(r["value"] for r in spark.read.text(f"{path}/about").collect()))
    return BoxIndex(spark, path, about["curve"], GridSpec(about["order"], tuple(about["origin"]), tuple(about["cell"])), about["n"], about["fences"])


def append(index: BoxIndex, boxes: DataFrame, **named) -> BoxIndex:
    """New boxes as a delta of the same grid and curve; probes read the base and every delta."""
    index.deltas.append(build(boxes, index.spec, index.curve, f"{index.path}/delta-{uuid.uuid4().hex[:8]}", **named))
    return index


def compact(index: BoxIndex, path: str | None = None, **named) -> BoxIndex:
    """Base and deltas in one index."""
    rows = index.rows.select("id", *BOX)
    for d in index.deltas:
        rows = rows.unionByName(d.rows.select("id", *BOX))
    return build(rows, index.spec, index.curve, path, **named)


def verify(index: BoxIndex) -> list[str]:
    """What is wrong with an index: order within shards, positions, fences; nothing is the good answer."""
    from pyspark.sql import Window

    faults = []
    rows = index.rows
    w = Window.partitionBy("shard").orderBy("pos")
    before = F.struct(F.lag("key_hi").over(w).alias("hi"), F.lag("key_lo").over(w).alias("lo"), F.lag("id").over(w).alias("id"))
    here = F.struct(F.col("key_hi").alias("hi"), F.col("key_lo").alias("lo"), F.col("id").alias("id"))
    checked = rows.select(((F.lag("pos").over(w).isNotNull()) & (before > here)).alias("unsorted"), ((F.lag("pos").over(w)) + 1 != F.col("pos")).alias("gap"))
    r = checked.agg(F.count_if("unsorted").alias("u"), F.count_if("gap").alias("g")).first()
    if r["u"]:
        faults.append(f"{r['u']} rows are out of order")
    if r["g"]:
        faults.append(f"{r['g']} gaps in positions")
    at = 0
    for a, b in zip(index.fences, index.fences[1:] + [None], strict=True):
        if a["first"] != at:
            faults.append(f"shard {a['shard']} starts at {a['first']}, not {at}")
        at += a["rows"]
        if b and (a["max_hi"], a["max_lo"], a["max_id"]) > (b["min_hi"], b["min_lo"], b["min_id"]):
            faults.append(f"shards {a['shard']} and {b['shard']} overlap")
    return faults
