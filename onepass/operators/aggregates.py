"""Aggregations in explicit levels, and windows that cut sequences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def two_level(df: DataFrame, part: list[str], by: list[str], inner: dict[str, Column], outer: dict[str, Column], combine: bool = False) -> DataFrame:
    """Aggregates by ``part + by``, then by ``part``.

    Without ``combine`` one exchange serves both; with it, segments are reduced
    before a second, smaller one, and a hot group is spread over its segments.
    """
    rows = df if combine else df.repartition(*part)
    return rows.groupBy(*part, *by).agg(*(c.alias(n) for n, c in inner.items())).groupBy(*part).agg(*(c.alias(n) for n, c in outer.items()))


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sums of a skewed key by way of ``salts`` parts of each."""
    salt = F.pmod(F.xxhash64(*df.columns), F.lit(salts)).alias("__salt")
    return df.select(key, value, salt).groupBy(key, "__salt").agg(F.sum(value).alias("__s")).groupBy(key).agg(F.sum("__s").alias(f"sum_{value}"))


def segments(df: DataFrame, keys: list[str], order: list[Column], starts: Column, out: str) -> DataFrame:
    """Numbers runs of rows from 1; ``starts`` is true where a run begins.  It may use ``lag`` over the same window."""
    w = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumn("__start", starts.cast("int")).withColumn(out, F.sum("__start").over(w.rowsBetween(Window.unboundedPreceding, 0)) + F.lit(1)).drop("__start")


def by_kinds(df: DataFrame, key: str, number: str, text: str) -> DataFrame:
    """The same sums and maxima by each of Spark's aggregations, which the kind of their buffers forces.

    A buffer of numbers is hashed; one that holds a string is sorted; a typed
    one, here a set, is hashed as an object.
    """
    value = F.struct(F.col(text).alias("v"))
    by_hash = df.groupBy(key).agg(F.sum(number).alias("s"), F.max(F.ascii(text)).alias("m")).select(key, "s", F.char("m").alias("m"))
    by_sort = df.groupBy(key).agg(F.sum(number).alias("s"), F.max(text).alias("m"))
    by_object = df.groupBy(key).agg(F.sum(number).alias("s"), F.array_max(F.collect_set(value)).alias("m")).select(key, "s", F.col("m.v").alias("m"))
    out = None
    for kind, one in (("hash", by_hash), ("object_hash", by_object), ("sort", by_sort)):
        one = one.select(F.lit(kind).alias("kind"), key, "s", "m")
        out = one if out is None else out.union(one)
    return out
