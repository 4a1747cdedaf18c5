"""The registered queries of this subpackage, bound to the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, fair_mix, langid, lm, matroska, phrases, quality, secrets, warc
from .near_dup import near_duplicates
from .store import Tables


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


def op2_matroska(spark: SparkSession, sf_dir: str) -> DataFrame:
    tables = Tables(spark)
    # The files are stored, and read back from there.
    return tables.finish(matroska.digests(tables.save(matroska.store(table(spark, sf_dir, "documents")), codec="zstd")))


def op3_repeated_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return phrases.drop_repeats(table(spark, sf_dir, "documents")).drop("kept_text")


def op4_fair_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fair_mix.mix(table(spark, sf_dir, "documents"))


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.find_secrets(table(spark, sf_dir, "documents")).drop("redacted")


def op6_backoff_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score_documents(table(spark, sf_dir, "documents"))


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_and_read(table(spark, sf_dir, "pages"))


QUERIES = {
    "op1_near_duplicates": op1_near_duplicates,
    "op2_matroska": op2_matroska,
    "op3_repeated_phrases": op3_repeated_phrases,
    "op4_fair_mix": op4_fair_mix,
    "op5_secrets": op5_secrets,
    "op6_backoff_lm": op6_backoff_lm,
    "op7_decontaminate": op7_decontaminate,
    "op8_quality": op8_quality,
    "op9_language": op9_language,
    "op10_warc": op10_warc,
}
ORACLES = {"op4_fair_mix": fair_mix.ORACLE, "op10_warc": warc.ORACLE}
