"""``spark.read.format("boxindex")``: an index read through its fences.

Options: ``path`` of the index, and either ``lo`` and ``hi`` (keys, inclusive, base 10) or nothing for all
rows.  Only the shards whose key range meets [lo, hi] become partitions.  The paths must be
readable by pyarrow's file systems (local, shared mounts, object stores it knows).
"""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.curves import LOW_BITS

SCHEMA = "id bigint, xmin bigint, ymin bigint, xmax bigint, ymax bigint, key_hi bigint, key_lo bigint, pos bigint"


def _filesystem(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")


class ShardPartition(InputPartition):
    def __init__(self, folder: str):
        self.folder = folder


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"].replace("file:///", "/") if options["path"].startswith("file:") else options["path"]
        self.low, self.high = int(options.get("lo", "0")), int(options.get("hi", str(1 << 124)))

    def partitions(self) -> list[InputPartition]:
        store, root = _filesystem(self.path)
        from pyarrow import fs

        about = "".join(store.open_input_stream(f.path).read().decode() for f in store.get_file_info(fs.FileSelector(f"{root}/about")) if f.base_name.startswith("part-"))
        whole = lambda f, end: (f[f"{end}_hi"] << LOW_BITS) + f[f"{end}_lo"]
        return [ShardPartition(f"{root}/rows/shard={f['shard']}") for f in json.loads(about)["fences"] if whole(f, "max") >= self.low and whole(f, "min") <= self.high]

    def read(self, partition: ShardPartition) -> Iterator:
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        store, _ = _filesystem(self.path)
        columns = [c.split()[0] for c in SCHEMA.split(", ")]
        hi, lo = pc.field("key_hi"), pc.field("key_lo")
        (a, b), (c, d) = divmod(self.low, 1 << LOW_BITS), divmod(self.high, 1 << LOW_BITS)
        wanted = ((hi > a) | ((hi == a) & (lo >= b))) & ((hi < c) | ((hi == c) & (lo <= d))) if c < 1 << 62 else (hi > a) | ((hi == a) & (lo >= b))
        yield from ds.dataset(partition.folder, filesystem=store, format="parquet").to_batches(columns=columns, filter=wanted)


class BoxIndexSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "boxindex"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
