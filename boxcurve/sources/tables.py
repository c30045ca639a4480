"""The given tables, with explicit schemas, and box files from elsewhere."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The schemas of the given tables.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
BOX_FILE = "id bigint, xmin double, ymin double, xmax double, ymax double"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by its file's own schema; ``SCHEMAS`` says what is expected, checked here."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    missing = {c.split()[0] for c in SCHEMAS[name].split(", ")} - set(df.columns)
    if missing:
        raise ValueError(f"{name} lacks {sorted(missing)}")
    return df


def _split_rejects(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    box = ("xmin", "ymin", "xmax", "ymax")
    bad = F.col("_corrupt_record").isNotNull() | F.col("id").isNull()
    for c in box:
        bad = bad | F.col(c).isNull() | F.isnan(c)
    return df.where(~bad).select("id", *box), df.where(bad)


def from_csv(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """Boxes of a CSV file with a header, and the lines that hold none."""
    return _split_rejects(spark.read.csv(path, header=True, mode="PERMISSIVE", schema=BOX_FILE + ", _corrupt_record string", columnNameOfCorruptRecord="_corrupt_record").cache())


def from_json(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """Boxes of a file with one JSON object a line, and the lines that hold none."""
    return _split_rejects(spark.read.json(path, mode="PERMISSIVE", schema=BOX_FILE + ", _corrupt_record string", columnNameOfCorruptRecord="_corrupt_record").cache())


def to_nowhere(df: DataFrame) -> None:
    """Runs ``df`` in full and keeps nothing: the sink for timing."""
    df.write.format("noop").mode("overwrite").save()
