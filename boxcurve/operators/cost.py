"""What an index and a probe cost: bytes on disk, key lengths, seconds, rows and files read."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from statistics import mean

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import to_nowhere


def storage(spark: SparkSession, path: str, replication: int = 3) -> int:
    """Bytes of the files under ``path``, times the replication of the store."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength() * replication


def key_length(keys: DataFrame, key: str) -> DataFrame:
    """n, key_chars_min, key_chars_avg, key_chars_max, key_bytes."""
    return keys.agg(
        F.count("*").alias("n"), F.min(F.length(key)).cast("long").alias("key_chars_min"), F.round(F.avg(F.length(key)), 6).alias("key_chars_avg"), F.max(F.length(key)).cast("long").alias("key_chars_max"), F.sum(F.octet_length(key)).cast("long").alias("key_bytes")
    )


def time_probe(query: Callable[[], DataFrame], repeats: int = 25) -> float:
    """Mean seconds to select and rank candidates; nothing is kept."""
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        to_nowhere(query())
        took.append(time.perf_counter() - began)
    return mean(took)


def time_build(make: Callable[[], DataFrame]) -> float:
    return time_probe(make, 1)


def rows_scanned(candidates: DataFrame) -> DataFrame:
    """qid, rows_scanned."""
    return candidates.groupBy("qid").agg(F.count("*").alias("rows_scanned"))


def bytes_moved(candidates: DataFrame, key: str) -> DataFrame:
    """qid, key bytes of the candidates: what text keys add to what a probe moves."""
    return candidates.groupBy("qid").agg(F.sum(F.octet_length(key)).cast("long").alias("key_bytes"))


def shards_read(df: DataFrame) -> set[int]:
    """Shards that the scans of a plan are left with after pruning by literals."""
    found = re.findall(r"PartitionFilters: \[[^\]]*shard#\d+ (?:IN \(|= )([\d,]+)", df._jdf.queryExecution().executedPlan().toString())
    return {int(x) for part in found for x in part.split(",")}
