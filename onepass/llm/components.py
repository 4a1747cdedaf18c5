"""Connected components of an edge table, by alternating large-star and small-star steps.

First each task contracts the edges it holds, about ``TASK_EDGES``, to stars by
union-find.  Each step is a group-by and a join on a node; nodes with very many neighbours
are pre-aggregated (``min``) and their join is left to AQE's skew handling.
Nothing but one row of counts a round reaches the driver.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import Tables


TASK_EDGES = 500_000


def _stars(batches):
    parent: dict = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    schema = None
    for b in batches:
        schema = b.schema
        for u, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            u, v = find(u), find(v)
            if u != v:
                parent[max(u, v)] = min(u, v)
    links = [(x, find(x)) for x in parent]
    links = [p for p in links if p[0] != p[1]]
    for k in range(0, len(links), 10_000):
        some = links[k : k + 10_000]
        yield pa.RecordBatch.from_arrays([pa.array([p[i] for p in some], schema.field(i).type) for i in range(2)], names=["u", "v"])


def connected(tables: Tables, edges: DataFrame) -> DataFrame:
    """``(node, root)`` for every node of ``edges(a, b)``; ``root`` is the least node of its component.

    Null ends, self-loops and repeated edges are ignored; without edges the result is empty.
    """
    raw = tables.save(_clean(edges.select(F.col("a").alias("u"), F.col("b").alias("v"))))
    tasks = -(-raw.count() // TASK_EDGES)
    e = tables.save(raw.coalesce(max(1, tasks)).mapInArrow(_stars, raw.schema))
    tables.drop(raw)
    if tasks <= 1:
        return _rooted(e)
    state = _state(e)
    while state[0]:
        new = tables.save(_small_star(_large_star(e)))
        after = _state(new)
        tables.drop(e)
        e, done = new, after == state
        state = after
        if done:
            break
    return _rooted(e)


def _rooted(e: DataFrame) -> DataFrame:
    roots = e.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return roots.unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("root"))).distinct()


def _clean(e: DataFrame) -> DataFrame:
    """Each edge once, from its larger to its smaller end."""
    return e.filter("u is not null and v is not null and u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def _state(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def _large_star(e: DataFrame) -> DataFrame:
    both = e.union(e.select("v", "u")).toDF("u", "v")
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return _clean(both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")))


def _small_star(e: DataFrame) -> DataFrame:
    least = e.groupBy("u").agg(F.min("v").alias("m"))
    linked = e.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return _clean(linked.union(least.select("u", F.col("m").alias("v"))))
