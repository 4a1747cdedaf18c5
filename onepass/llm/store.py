"""Intermediate tables in the folder that the cluster names in ``spark.checkpoint.dir``."""

from __future__ import annotations

import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """The shared folder; only where the session names none is a local one set, as in tests."""
    path = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        path = tempfile.mkdtemp(prefix="onepass-checkpoint-")
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


class Tables:
    """Writes DataFrames as Parquet to the shared folder, which cuts their lineage, and drops them again."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.root = f"{folder(spark)}/tables-{uuid.uuid4().hex}"
        self.n = 0

    def save(self, df: DataFrame, free: bool = False, codec: str = "snappy") -> DataFrame:
        """``free``: also lets go of the shuffle files that it took, where these are large."""
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.option("compression", codec).parquet(path)
        if free:
            self.free()
        return self.spark.read.schema(df.schema).parquet(path)

    def finish(self, df: DataFrame) -> DataFrame:
        """``df`` saved, with all earlier tables dropped, which it no longer needs."""
        done, last = range(1, self.n + 1), self.save(df, free=True)
        for k in done:
            self._delete(f"{self.root}/{k}")
        return last

    def free(self) -> None:
        """Lets executors delete shuffle files of jobs that have ended, which they keep until the driver's JVM collects its garbage."""
        for _ in range(2):  # what the first finds unused still refers to the rest
            self.spark.sparkContext._jvm.System.gc()
            time.sleep(0.2)

    def _delete(self, path: str) -> None:
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(path)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)

    def drop(self, *frames: DataFrame) -> None:
        """Deletes what ``save`` returned, once no later table needs it."""
        for df in frames:
            for f in df.inputFiles()[:1]:
                self._delete(f.rpartition("/")[0])
