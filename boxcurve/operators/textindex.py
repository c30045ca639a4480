"""Tables sorted by curve keys written as text, and probes that read them by ranges of text.

This is how a store of rows under text keys holds an index: base-2 or base-10 text of fixed width, or
keys made shorter by a recipe.  Shards and block starts are those of the box index that the
table is made from; a probe reads the keys between two block starts and nothing else of a shard.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import codec
from ..functions.curves import as_int
from ..functions.measures import dist2
from ..plans.scratch import Scratch
from .grid import BOX
from .index import BoxIndex
from .probe import Q_BOX, halves_of
from .shorten import Recipe


@dataclass
class TextIndex:
    base: BoxIndex
    path: str
    #: the text of a key given as an integer
    write: Callable[[int], str]

    @property
    def rows(self) -> DataFrame:
        """key, id, box, shard."""
        return self.base.spark.read.parquet(f"{self.path}")


def build(base: BoxIndex, codec_name: str, recipe: Recipe | None = None, path: str | None = None) -> TextIndex:
    """One pass over the index, a shard a task; with a recipe (for base 10) the keys are shortened."""
    scratch = Scratch(base.spark, "text")
    path = path or f"{scratch.root}/{codec_name}-{uuid.uuid4().hex[:8]}"
    order = base.spec.order
    named = base.rows.select("shard", codec.encode(order, codec_name).alias("key"), "id", *BOX, "pos")
    if recipe is not None:
        named = named.withColumn("key", F.expr(recipe.expression("key")))
    named.repartition("shard").sortWithinPartitions("shard", "pos").drop("pos").write.mode("overwrite").partitionBy("shard").parquet(path)
    full = lambda key: codec.encode_int(key, order, codec_name)
    return TextIndex(base, path, full if recipe is None else lambda key: recipe.apply_query(full(key)))


def topk(index: TextIndex, box, k: int, scan_factor: int = 2, *, rows: int | None = None) -> DataFrame:
    """One query box: id, dist2, dist, rnk; the same answer as a probe of the box index."""
    before, after = halves_of(rows if rows is not None else scan_factor * k)
    base = index.base
    key = base.key(box)
    low, high = base.bounds(key)
    asked = index.write(as_int(*key))
    first, last = base.key_near(low - 1 - before, False), base.key_near(high + after, True)
    shards = [base.fences[i]["shard"] for i in base.shards_of(low - 1 - before, high + after)]
    table = index.rows.where(F.col("shard").isin(shards)).select("key", "id", *BOX)
    lower = table.where((F.col("key") < asked) & (F.col("key") >= index.write(as_int(*first)))).orderBy(F.desc("key"), F.desc("id")).limit(before)
    upper = table.where(F.col("key") >= asked)
    if last is not None:
        upper = upper.where(F.col("key") <= index.write(as_int(*last)))
    pool = lower.unionByName(upper.orderBy("key", "id").limit(after)).select("id", *BOX, *(F.lit(v).alias(q) for v, q in zip(box, Q_BOX, strict=True)))
    best = pool.withColumn("dist2", dist2()).orderBy("dist2", "id").limit(k)
    return best.withColumn("rnk", F.row_number().over(Window.orderBy("dist2", "id"))).select("id", "dist2", F.sqrt("dist2").alias("dist"), "rnk")
