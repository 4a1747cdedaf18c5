"""A query as an ordinary DataFrame: the baseline that the optimised one is compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .expr import TRUE, to_column
from .ir import Agg, Group, Join, Opaque, Project, Rel, Scan, Union, Where


def agg_column(fn: str, value: Column) -> Column:
    return {"sum": F.sum, "count": F.count, "min": F.min, "max": F.max, "avg": F.avg}[fn](value)


def _agg(a: Agg) -> Column:
    return agg_column(a.fn, F.lit(1) if a.src is None else to_column(a.src)).alias(a.out)


def to_spark(rel: Rel, inputs: dict[str, DataFrame] | DataFrame) -> DataFrame:
    """``inputs``: the DataFrame of each scan by name, or the one of the only scan."""
    if isinstance(rel, (Scan, Opaque)):
        df = inputs[rel.name] if isinstance(inputs, dict) else inputs
        return df.select(*rel.cols)
    if isinstance(rel, Where):
        return to_spark(rel.child, inputs).filter(to_column(rel.pred))
    if isinstance(rel, Project):
        return to_spark(rel.child, inputs).select(*(to_column(e).alias(o) for o, e in rel.items))
    if isinstance(rel, Union):
        return to_spark(rel.left, inputs).union(to_spark(rel.right, inputs))
    if isinstance(rel, Group):
        child = to_spark(rel.child, inputs)
        return child.groupBy(*rel.keys).agg(*(_agg(a) for a in rel.aggs)) if rel.aggs else child.select(*rel.keys).distinct()
    if isinstance(rel, Join):
        # Both sides may come from one DataFrame: give the right one fresh names.
        left, right = to_spark(rel.left, inputs), to_spark(rel.right, inputs)
        fresh = {c: f"__r_{c}" for c in rel.right.cols}
        right = right.select(*(F.col(c).alias(fresh[c]) for c in rel.right.cols))
        same = {b for a, b in rel.on if a == b}
        names = {c: F.col(c) for c in rel.left.cols} | {c: F.col(fresh[c]) for c in rel.right.cols if c not in same}
        on = [F.col(a) == F.col(fresh[b]) for a, b in rel.on]
        if rel.residual != TRUE:
            on.append(to_column(rel.residual, lambda e: names[e.args[0]]))
        joined = left.join(right, on, "inner" if rel.how == "inner" else "left_semi")
        return joined.select(*(F.col(c) if c in rel.left.cols else names[c].alias(c) for c in rel.cols))
    raise TypeError(rel)
