"""Joins beyond what one DataFrame call says: hints, bands, intervals, as-of."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def equi(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    return left.join(right, on, how)


def hinted(left: DataFrame, right: DataFrame, on, hint: str, how: str = "inner") -> DataFrame:
    """``broadcast`` only for sides of a known small size; ``shuffle_hash``, ``merge``, ``shuffle_replicate_nl``."""
    return left.join(right.hint(hint), on, how)


def band(left: DataFrame, right: DataFrame, key: str, at: str, other: str, lo: int, hi: int) -> DataFrame:
    """Pairs of equal ``key`` with ``other - at`` in ``[lo, hi]``: an equi-join on a bucket of that width and its neighbours, then the range.

    Only pairs of neighbouring buckets meet, however long a key's history is.
    """
    width = max(1, hi - lo)
    a = left.withColumn("__bucket", F.explode(F.sequence(F.floor((F.col(at) + lo) / width), F.floor((F.col(at) + hi) / width))))
    b = right.withColumn("__bucket", F.floor(F.col(other) / width))
    return a.join(b, [key, "__bucket"]).filter((F.col(other) - F.col(at)).between(lo, hi)).drop("__bucket")


def asof(left: DataFrame, right: DataFrame, by: str, on: str, value: str, direction: str = "backward", tolerance: int | None = None) -> DataFrame:
    """Each left row with ``value`` of the nearest right row at or before it (``forward``: at or after); ``on`` is an integer column.

    A tagged union and one ordered window: itself a one-pass operator, with no pairs.
    """
    back = direction == "backward"
    tagged = left.select(*left.columns, F.lit(None).cast("struct<t:bigint,v:bigint>").alias("__hit"), F.lit(1 if back else 0).alias("__side"))
    hits = right.select(by, on, F.struct(F.col(on).cast("bigint").alias("t"), F.col(value).cast("bigint").alias("v")).alias("__hit"), F.lit(0 if back else 1).alias("__side"))
    both = tagged.unionByName(hits, allowMissingColumns=True)
    order = [F.col(on), F.col("__side")] if back else [F.col(on).desc(), F.col("__side").desc()]
    w = Window.partitionBy(by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    met = both.withColumn("__near", F.last("__hit", ignorenulls=True).over(w)).filter(F.col("__side") == (1 if back else 0))
    near = F.col("__near.v")
    if tolerance is not None:
        near = F.when(F.abs(F.col(on) - F.col("__near.t")) <= tolerance, near)
    return met.select(*left.columns, near.alias(f"{value}_asof"))


def interval(points: DataFrame, spans: DataFrame, key: str, at: str, start: str, stop: str, width: int) -> DataFrame:
    """Points within spans ``[start, stop]`` of the same key; spans are dealt to every bucket of ``width`` that they touch."""
    s = spans.withColumn("__bucket", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(stop) / width))))
    p = points.withColumn("__bucket", F.floor(F.col(at) / width))
    return p.join(s, [key, "__bucket"]).filter(F.col(at).between(F.col(start), F.col(stop))).drop("__bucket")


def top_per_key(df: DataFrame, keys: list[str], order: list[Column], k: int) -> DataFrame:
    """Pruned before the exchange as well, by the window group limit."""
    w = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumn("__rn", F.row_number().over(w)).filter(F.col("__rn") <= k).drop("__rn")


def lateral_top(outer: DataFrame, inner: DataFrame, key: str, of: str, order: list[Column], k: int) -> DataFrame:
    """For each row of ``outer`` the first ``k`` rows of ``inner`` with ``of`` equal to its ``key``, by a lateral join."""
    first = inner.filter(F.col(of) == F.col(key).outer()).orderBy(*order).limit(k)
    return outer.lateralJoin(first, how="inner")
