"""Intermediate tables in the folder that the cluster shares.

``spark.checkpoint.dir`` names that folder.  Only where it is unset and Spark runs on one
machine (a local master, as in tests) a temporary folder is made and remembered in the session; elsewhere
that would be a folder which executors do not share, and is refused.
"""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app, master = spark.sparkContext.applicationId, spark.sparkContext.master
    if not re.match(r"local(\[|$)", master):
        raise ValueError(f"spark.checkpoint.dir must name a folder that the machines of {master} share")
    if app not in _own:
        _own[app] = tempfile.mkdtemp(prefix="boxcurve-")
        atexit.register(shutil.rmtree, _own[app], True)
    return f"file://{_own[app]}"


class Scratch:
    """Writes DataFrames as Parquet under one fresh folder and drops them when asked.

    A written table cuts the lineage: executors that are lost later do not force the
    steps before it to run again.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        self.count = 0
        self.held: dict[str, DataFrame] = {}

    def path(self, name: str) -> str:
        self.count += 1
        return f"{self.root}/{self.count:03d}-{name}"

    def write(self, df: DataFrame, name: str) -> tuple[DataFrame, str]:
        path = self.path(name)
        df.write.mode("overwrite").parquet(path)
        self.held[path] = self.spark.read.schema(df.schema).parquet(path)
        return self.held[path], path

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        return self.write(df, name)[0]

    def sweep(self, *still_read: DataFrame, since: int = 0) -> None:
        """Drops all tables but those given; ``since`` is a ``count`` before which tables are someone else's."""
        for path, df in list(self.held.items()):
            if int(path.rpartition("/")[2].partition("-")[0]) > since and not any(df is x for x in still_read):
                self.drop(path)

    def drop(self, path: str | None = None) -> None:
        self.held = {p: d for p, d in self.held.items() if path is not None and p != path}
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path or self.root)
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
