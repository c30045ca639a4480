"""Checks on the shape of physical plans, for tests and for the curious."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator stands in the plan before it runs."""
    return Counter(re.findall(r"^[\s:+\-*()\d]*([A-Z]\w+)", plan_text(df), re.M))


def pushed_filters(df: DataFrame) -> str:
    """What the scans filter by themselves; the formatted plan does not shorten it."""
    mode = df.sparkSession.sparkContext._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")
    return " ".join(re.findall(r"PushedFilters: \[[^\]]*\]|PartitionFilters: \[[^\]]*\]", df._jdf.queryExecution().explainString(mode)))


def read_columns(df: DataFrame) -> list[str]:
    found = re.findall(r"ReadSchema: struct<([^>]*)>", plan_text(df))
    return [c.split(":")[0] for part in found for c in part.split(",") if c]


def assert_no_single_partition_window(df: DataFrame) -> None:
    text = plan_text(df)
    if "SinglePartition" in text and "Window " in text:
        raise AssertionError("a window runs in one partition:\n" + text)
