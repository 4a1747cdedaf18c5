"""Any program over Arrow batches: one exchange and sort, then a pass with the state carried across batches.

One-pass programs keep only their state.  Two-pass programs replay the group
from a spool that goes to a temporary file of the task beyond ``MEMORY_ROWS``.
"""

from __future__ import annotations

import pickle
import tempfile
from collections.abc import Iterator
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from ..udo.ir import Program, compiled

MEMORY_ROWS, BATCH = 100_000, 10_000


class Spool:
    """Rows that can be read twice."""

    def __init__(self, rows: Iterator[dict]):
        self.held: list[dict] = []
        self.file = None
        for r in rows:
            self.held.append(r)
            if len(self.held) >= MEMORY_ROWS:
                if self.file is None:
                    self.file = tempfile.TemporaryFile()
                pickle.dump(self.held, self.file)
                self.held = []

    def __iter__(self):
        if self.file is not None:
            self.file.seek(0)
            while True:
                try:
                    yield from pickle.load(self.file)
                except EOFError:
                    break
        yield from self.held


def prepare(df: DataFrame, p: Program, read: set[str] | None = None) -> DataFrame:
    order = [F.col(c) for c in p.part] + [F.col(c).asc() if d == "asc" else F.col(c).desc() for c, d in p.sort]
    return df.select(*sorted(read or p.reads)).repartition(*p.part).sortWithinPartitions(*order)


def untied(rows, sort: tuple[tuple[str, str], ...]):
    """``rows`` as they are; neighbours that tie in the sort order, and rows that lack a value of it, fail."""
    before = None
    for r in rows:
        here = tuple(r[c] for c, _ in sort)
        if before == here or None in here:
            raise ValueError("rows tie in columns that were declared unique")
        before = here
        yield r


def run(df: DataFrame, p: Program | list[Program], schema: StructType, unique: bool = False) -> DataFrame:
    """The output of a program, or of several one after another over each group, with the given schema.

    Exchange, Sort and MapInArrow lie directly on each other; several programs share them, and the sort order that all of theirs are prefixes of.
    ``unique``: rows that tie in it fail the query.
    """
    programs = p if isinstance(p, list) else [p]
    p = max(programs, key=lambda x: len(x.sort))
    arrow = to_arrow_schema(schema)
    two = len(programs) > 1 or p.loops > 1
    read = set().union(*(x.reads for x in programs))

    def step(batches):
        operators = [compiled(x) for x in programs]

        def operate(rows):
            for f in operators:
                yield from f(rows)

        out: list[tuple] = []

        def table() -> pa.RecordBatch:
            cols = list(zip(*out)) if out else [()] * len(arrow)
            return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(cols, arrow)], schema=arrow)

        rows = (r for b in batches for r in b.to_pylist())
        for _, g in groupby(rows, key=lambda r: tuple(r[c] for c in p.part)):
            g = untied(g, p.sort) if unique and p.sort else g
            for t in operate(Spool(g) if two else g):
                out.append(t)
                if len(out) >= BATCH:
                    yield table()
                    out.clear()
            for _ in g:  # what a break has left of the group
                pass
        if out:
            yield table()

    return prepare(df, p, read).mapInArrow(step, schema)
