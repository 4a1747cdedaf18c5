"""Baselines: the partial query run within each group, the query on a prepared layout, and the quadratic operator."""

from __future__ import annotations

from itertools import groupby

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema

from ..rel import interp
from ..rel.expr import TRUE, evaluate
from ..rel.ir import Group, Join, Rel, Scan, scan_of, transform
from ..rel.to_spark import to_spark
from ..udo.ir import RUNTIME


def simplify(rel: Rel, part: tuple[str, ...]) -> Rel:
    """The partial query: within a group the partition columns are constant, so joins need not equate them.

    Keys of groupings stay, as they cost nothing there and keep the output's columns.
    """

    def change(n: Rel) -> Rel:
        if isinstance(n, Join):
            on = tuple((a, b) for a, b in n.on if not (a == b and a in part))
            return Join(n.left, n.right, on, n.residual, n.how) if all(a != b for a, b in n.on) else n
        return n

    return transform(rel, change)


def run_groupwise(df: DataFrame, rel: Rel, part: tuple[str, ...]) -> DataFrame:
    """Each group is collected and the whole sub-query is interpreted on it: joins are nested loops, memory is the group's."""
    schema = to_spark(rel, df).schema
    cols = scan_of(rel).cols
    partial = simplify(rel, part)

    def operate(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = [{c: _plain(v) for c, v in r.items()} for r in pdf[list(cols)].astype(object).to_dict("records")]
        out = interp.run(partial, rows)
        return pd.DataFrame([[r[c] for c in rel.cols] for r in out], columns=list(rel.cols))

    return df.groupBy(*part).applyInPandas(operate, schema)


def _plain(v):
    return None if v is None or v is pd.NaT or v != v else v


def run_prepartitioned(df: DataFrame, rel: Rel, part: tuple[str, ...]) -> DataFrame:
    """The unchanged operators over rows that are hashed on the partition columns first.

    Saves exchanges where the session lets joins reuse a layout on fewer columns
    (``spark.sql.requireAllClusterKeysForCoPartition=false``).
    """
    return to_spark(rel, df.select(*scan_of(rel).cols).repartition(*part))


def run_quadratic(df: DataFrame, rel: Rel, part: tuple[str, ...]) -> DataFrame:
    """For a join of two groupings of several rows each: both are folded in one pass of the group, then nested loops pair them."""
    if not isinstance(rel, Join) or rel.how != "inner" or rel.residual != TRUE or not all(isinstance(c, Group) and isinstance(c.child, Scan) for c in rel.children):
        raise ValueError("a join of two groupings of the input is asked for")
    schema = to_spark(rel, df).schema
    arrow = to_arrow_schema(schema)
    sides = rel.children
    cols = scan_of(rel).cols
    fresh = [c for c in rel.cols if c not in sides[0].cols]

    def built(rows: list[dict], g: Group) -> list[dict]:
        groups: dict[tuple, list] = {}
        for r in rows:
            k = tuple(r[c] for c in g.keys)
            cells = groups.setdefault(k, [0 if a.fn == "count" else None for a in g.aggs])
            for i, a in enumerate(g.aggs):
                cells[i] = RUNTIME[f"fold_{a.fn}"](cells[i], 1 if a.src is None else evaluate(a.src, r))
        return [dict(zip(g.cols, (*k, *v))) for k, v in groups.items()]

    def step(batches):
        rows = (r for b in batches for r in b.to_pylist())
        out: list[tuple] = []
        for _, group in groupby(rows, key=lambda r: tuple(r[c] for c in part)):
            held = list(group)
            a, b = (built(held, s) for s in sides)
            for x in a:
                for y in b:
                    if all(x[p] is not None and x[p] == y[q] for p, q in rel.on):
                        out.append((*(x[c] for c in sides[0].cols), *(y[c] for c in fresh)))
            if len(out) >= 10_000:
                yield _batch(out, arrow)
                out = []
        yield _batch(out, arrow)

    return df.select(*cols).repartition(*part).sortWithinPartitions(*part).mapInArrow(step, schema)


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    cols = list(zip(*rows)) if rows else [()] * len(schema)
    return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(cols, schema)], schema=schema)
