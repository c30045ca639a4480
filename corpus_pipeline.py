"""A corpus from raw documents to a mix: five stages, each written and read again.

Every stage takes ``(spark, docs, sf_dir)``; all but the last return the columns of
``documents``.  Stages drop or rewrite documents for good; the next one sees only what is left.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxcurve.llm import entropy_mix, language_id, parity_join, personal_data, template_leaks
from boxcurve.llm.scratch import Scratch

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: A document whose language is named with less than this score is rejected.
LEAST_LANGUAGE_SCORE = 0.2


def _keyed(docs: DataFrame) -> DataFrame:
    """``key`` names a row by id and text: ids may be null or shared by different texts.  Rows that repeat both share it."""
    return docs.withColumn("key", F.xxhash64("doc_id", "text"))


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that is known; ``lang`` becomes the predicted one.

    Null, empty and letterless texts have no language and go.  Null ids, repeated rows and null sources pass; very long texts
    are read whole; columns other than those of documents are left out.  An empty table gives no rows.
    """
    named = language_id.identify(docs, carry=("text", "source", "n_chars"))
    return named.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_LANGUAGE_SCORE)).select("doc_id", "text", F.col("lang_pred").alias("lang"), "source", "n_chars")


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one with the smallest id stays.

    Null ids come last; of different texts with one id that are linked, the one with the smallest hash stays, and texts
    that are linked with nothing all stay, whatever their ids.  Rows that repeat id and text are copies.  Texts without a word are linked with nothing.
    Other columns are left out; an empty table gives no rows.
    """
    rows = _keyed(docs)
    groups = parity_join.ngram_jaccard_components(rows, id_col="key").select(F.col("doc_id").alias("key"), "component_id")
    ids = rows.select("key", "doc_id").join(groups.distinct(), "key")
    first = ids.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "key")).alias("one")).select("one.key").distinct()
    # should two rows share a key by accident, both stay
    return rows.join(first, "key", "left_semi").withColumn("more", F.md5("text")).dropDuplicates(["key", "doc_id", "more"]).select(*COLUMNS)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item.

    Items are looked for in every row, also those without an id; null and empty texts hold none.  Different texts with one id are
    judged one by one, repeated rows alike.  Other columns are left out; an empty table, or an empty benchmark, drops nothing.
    """
    rows = _keyed(docs)
    leaks = template_leaks.find_leaks(rows, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), id_col="key").select(F.col("doc_id").alias("key")).distinct()
    return rows.join(leaks, "key", "left_anti").select(*COLUMNS)


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by the name of its kind.

    Every row stays, whatever is null in it (a null text becomes empty), repeated rows too; very long texts are read whole.
    Other columns are left out; an empty table gives no rows.
    """
    found = personal_data.find_personal_data(docs, carry=("lang", "source"))
    return found.select("doc_id", personal_data.redacted().alias("text"), "lang", "source").withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: one row a copy, numbered from 0.

    A null source is a source; null ids are documents; rows that repeat id and text are taken together.  Texts without a word are
    not taken.  Ties are ordered by key.  Other columns are left out; an empty table gives no rows.
    """
    rows = _keyed(docs)
    rated = entropy_mix.mix_sources(rows, id_col="key").where("copies > 0").groupBy(F.col("doc_id").alias("key")).agg(F.sum("copies").cast("int").alias("copies"), F.max("rate").alias("rate"), F.max("target").alias("target"))
    taken = rows.select("key", *COLUMNS).dropDuplicates(["key"]).join(rated, "key").select(*COLUMNS, "copies", "rate", "target")
    return taken.withColumn("copy", F.explode(F.sequence(F.lit(0), F.col("copies") - 1))).select(*COLUMNS, "copy", "rate", "target")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", identify_language),
    ("ngram_jaccard", drop_near_copies),
    ("decontamination", drop_leaks),
    ("personal_data", redact_personal_data),
    ("source_mix", mix),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scratch = Scratch(spark, "pipeline")
    for name, stage in STAGES:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
        scratch.sweep(docs)
    return docs


ORACLE_SQL: str | None = None
