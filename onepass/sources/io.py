"""Reading and writing tables: pruned Parquet scans, other formats, views, bucketed and partitioned layouts, streams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def read(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | None = None) -> DataFrame:
    """Only the named columns are read; simple conditions reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = df if where is None else df.filter(where)
    return df.select(*columns) if columns else df


def read_as(spark: SparkSession, path: str, fmt: str, schema: StructType) -> DataFrame:
    """CSV, JSON or ORC with a given schema; nothing is inferred from the data."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def write_as(df: DataFrame, path: str, fmt: str) -> None:
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)


def register(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> None:
    for n in names or TABLES:
        spark.read.parquet(f"{sf_dir}/{n}.parquet").createOrReplaceTempView(n)


def write(df: DataFrame, path: str, partition_by: list[str] | None = None) -> None:
    w = df.write.mode("overwrite")
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def write_bucketed(df: DataFrame, table: str, part: list[str], sort: list[str], n: int) -> None:
    """A table laid out for group operators on ``part``: later ones need no exchange.

    Rows are hashed as the buckets are, so that each task writes whole buckets.
    """
    df.repartition(n, *part).write.mode("overwrite").bucketBy(n, *part).sortBy(*part, *sort).format("parquet").saveAsTable(table)


def read_bucketed(spark: SparkSession, table: str) -> DataFrame:
    return spark.table(table)


def read_stream(spark: SparkSession, path: str, schema: StructType, files_a_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_trigger).parquet(path)


def rate_stream(spark: SparkSession, rows_a_batch: int = 10, partitions: int = 1) -> DataFrame:
    """``(timestamp, value)``, so many rows a micro-batch, counted from 0."""
    return spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_a_batch).option("numPartitions", partitions).load()


def memory(spark: SparkSession, df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there into a table in memory; for results of a proven small size."""
    import uuid

    name = f"onepass_{uuid.uuid4().hex}"
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", scratch(spark, f"{name}-marks")).start().awaitTermination()
    return spark.table(name)


def run(df: DataFrame) -> None:
    """Runs the whole plan and keeps nothing."""
    df.write.format("noop").mode("overwrite").save()


def scratch(spark: SparkSession, name: str) -> str:
    """A path in the folder that the cluster names for checkpoints; a local one only where none is named."""
    import tempfile
    import uuid

    top = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="onepass-")
    return f"{top.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def local_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A small table of driver-side results, in the JVM."""
    return spark.createDataFrame(rows, schema) if rows else spark.createDataFrame([], schema).filter(F.lit(False))
