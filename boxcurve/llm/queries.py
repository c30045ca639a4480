"""The driver's queries of the training-data operators, and SQL that says the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import compression_bands, entropy_mix, host_paths, language_id, ordinal_quality, parity_join, personal_data, seed_extend, template_leaks, warc
from .oracles import ORACLES


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = ordinal_quality.fit(docs, ordinal_quality.grades_of(_table(spark, sf_dir, "labels")))
    return ordinal_quality.score(docs, model)


def op2_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return parity_join.ngram_jaccard_components(_table(spark, sf_dir, "documents"))


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return seed_extend.remove_repeats(_table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256", "spans")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compression_bands.compression_bands(_table(spark, sf_dir, "documents"), rules=compression_bands.PROSE)


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = warc.round_trip(_table(spark, sf_dir, "pages"))
    return read.where("kind = 'record'").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op6_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data.digest(personal_data.find_personal_data(_table(spark, sf_dir, "documents")))


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return template_leaks.find_leaks(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op8_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return host_paths.extract_main_text(_table(spark, sf_dir, "pages")).select("page_id", "url", "text", "n_chars")


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = entropy_mix.mix_sources(_table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken", "source", "copies", F.round("rate", 9).alias("rate"))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(_table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_quality_classifier": op1_quality_classifier,
    "op2_ngram_jaccard": op2_ngram_jaccard,
    "op3_substring_dedup": op3_substring_dedup,
    "op4_quality_rules": op4_quality_rules,
    "op5_warc": op5_warc,
    "op6_personal_data": op6_personal_data,
    "op7_decontamination": op7_decontamination,
    "op8_main_text": op8_main_text,
    "op9_source_mix": op9_source_mix,
    "op10_language_id": op10_language_id,
}

__all__ = ["ORACLES", "QUERIES"]
