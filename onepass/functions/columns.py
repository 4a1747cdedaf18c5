"""Column functions that the workloads, streams and registered operators share."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def cents(c: str) -> Column:
    """An amount in whole cents, so that sums do not depend on the order of rows."""
    return F.round(F.col(c) * 100).cast("bigint")


def micros(c: str) -> Column:
    """A time as microseconds since 1970."""
    return F.unix_micros(F.col(c).cast("timestamp"))


def group_sample(keys: list[str], parts: int, taken: int) -> Column:
    """Whether a row's whole group is in a sample of ``taken`` of ``parts`` parts."""
    return F.pmod(F.xxhash64(*keys), F.lit(parts)) < taken
