"""From raw documents to a training mix, in five stages.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame, which is
written as Parquet and read again as the next one's ``docs``.  All but the last
return the columns of ``documents``.  Nulls in any column are allowed; extra
columns are dropped; an empty table passes through.
"""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from onepass.llm import decontaminate, fair_mix, langid, near_dup, secrets
from onepass.llm.store import Tables

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: Bytes of row numbers that are broadcast at most.
BROADCAST_BYTES = 8 << 20


def _documents(docs: DataFrame) -> DataFrame:
    return docs.select(*COLUMNS)


def _keyed(docs: DataFrame) -> DataFrame:
    """``docs`` with a number ``row`` of each row's own, the same whenever it is read.

    Of files it is the file's number and the row's place in it; other frames are written first, so that the numbers stay.
    """
    try:
        named = docs.select(*COLUMNS, F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at"))
    except AnalysisException:
        return Tables(docs.sparkSession).save(_documents(docs).withColumn("row", F.monotonically_increasing_id()))
    # One row for each file.
    files = named.select("file").distinct().select("file", F.row_number().over(Window.orderBy("file")).cast("long").alias("number"))
    return named.join(F.broadcast(files), "file").select(*COLUMNS, (F.shiftleft("number", 40) + F.col("at")).alias("row"))


def _without(docs: DataFrame, gone: DataFrame, tables: Tables) -> DataFrame:
    """The rows of ``docs`` whose ``row`` is not in ``gone``, which is broadcast where it is small."""
    gone = tables.finish(gone.select("row"))
    small = gone.count() * 16 <= BROADCAST_BYTES
    return docs.join(F.broadcast(gone) if small else gone, "row", "left_anti").select(*COLUMNS)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without any letter, whose language is ``und``.

    Where no language can be learnt, as no text is labelled, the letters alone decide.
    """
    docs = _documents(docs)
    parser = langid.train(docs)
    if not parser.langs:
        return docs.filter(F.col("text").rlike(r"\p{L}"))
    named = langid.identify(docs, parser=parser, carry=COLUMNS).filter("lang_pred <> 'und'")
    return named.select(*(F.col(f"carried_{c}").alias(c) for c in COLUMNS))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each component, that with the smallest id, null ids last; ids alone link nothing."""
    docs, tables = _keyed(docs), Tables(spark)
    found = near_dup.near_duplicates(docs, "row").select("row", "component_id")
    several = found.filter("row <> component_id").select("component_id").distinct()
    met = tables.save(found.join(several, "component_id", "left_semi").join(docs.select("row", "doc_id"), "row"))
    least = met.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "row")).alias("least"))
    gone = met.join(least.select("component_id", F.col("least.row").alias("kept")), "component_id").filter("row <> kept")
    return _without(docs, gone, tables)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a passage of the benchmark; rows that share an id, or have none, are judged each for itself."""
    docs = _keyed(docs)
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return _without(docs, decontaminate.find_leaks(docs, benchmark, "row").filter("contaminated"), Tables(spark))


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces secrets in the texts; ``n_chars`` is counted anew where a text has changed."""
    docs = _documents(docs)
    return secrets.redact_documents(docs, "text").withColumn("n_chars", F.when(F.col("changed"), F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, with ``size``, ``target`` of their source, and ``taken``, the words it takes of them.

    Rows that share an id, or have none, each have figures of their own; equal ones may swap them.
    """
    docs = _keyed(docs)
    found = fair_mix.mix(docs, carry=("row",)).filter("taken > 0").select("row", "size", "source_size", "target", "taken")
    return docs.join(found, "row").select(*COLUMNS, "size", "source_size", "target", "taken")


STAGES = [
    ("language ID", language),
    ("near duplicates", near_duplicates),
    ("benchmark decontamination", decontaminated),
    ("secret scan", without_secrets),
    ("mixing", mixed),
]

#: Near duplicates, automata and models are not expressible in SQL; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    tables = Tables(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = tables.save(stage(spark, docs, sf_dir))
    return docs
