"""Lowering of flag programs to window expressions.

A flag's value before a row is what the last row that set or cleared it left,
which a window over all earlier rows finds; a break shuts out the rows after the
first at which it fires.  Programs with cells, remembered rows or two passes are
not of this class.

``chunks`` splits every group into ranges of its first sort column, each a
window of its own: what a chunk does to the flags (set, cleared or left) is one
small row, a window over these rows says how each chunk begins, and joining that
back stitches the chunks, so that no group, however large, is in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..rel.expr import TRUE, Expr, all_of, any_of, conjuncts, to_column, walk
from ..udo.ir import Break, Emit, Program, SetFlag


def fits(p: Program) -> bool:
    if p.loops != 1 or p.cells:
        return False
    for c in p.passes[0].cmds:
        if any(x.op in ("cell", "memo", "same", "end") for x in walk(c.guard)):
            return False
        for a in c.actions:
            if not isinstance(a, (SetFlag, Break, Emit)):
                return False
            if isinstance(a, SetFlag) and _row_part(c.guard, a) is None:
                return False
            if isinstance(a, Emit) and any(x.op != "col" for _, e in a.items for x in walk(e) if x.op not in ("lit",)):
                return False
    return any(isinstance(a, Emit) for c in p.passes[0].cmds for a in c.actions)


def _row_part(guard: Expr, a: SetFlag) -> Expr | None:
    """The guard without the flag's own value, where that changes nothing: clearing what is set, setting what is clear."""
    rest = []
    for t in conjuncts(guard):
        flags = [x for x in walk(t) if x.op == "flag"]
        if not flags:
            rest.append(t)
        elif t == Expr("flag", (a.i,)) and not a.on or t == Expr("not", (Expr("flag", (a.i,)),)) and a.on:
            continue
        else:
            return None
    return all_of(rest)


def row_filter(p: Program) -> Expr:
    """Rows at which no command can fire change nothing."""
    parts = [all_of(t for t in conjuncts(c.guard) if not any(x.op == "flag" for x in walk(t))) for c in p.passes[0].cmds]
    return TRUE if TRUE in parts else any_of(parts)


def _position(df: DataFrame, name: str) -> Column:
    """A sort column as a number, for equal ranges of it."""
    kind = dict(df.dtypes)[name]
    if kind.startswith("timestamp"):
        return F.unix_micros(F.col(name).cast("timestamp")).cast("double")
    if kind in ("tinyint", "smallint", "int", "bigint", "float", "double") or kind.startswith("decimal"):
        return F.col(name).cast("double")
    raise ValueError(f"no ranges of type {kind}")


def _latest(change: Column, sort: tuple[tuple[str, str], ...]) -> Column:
    """The last change of a chunk in the sort order: the greatest row, where falling columns are turned round by taking the least."""
    keys = F.struct(*(F.struct(F.col(c).isNotNull(), F.col(c)) for c, _ in sort))
    return F.max_by(change, keys) if all(d == "asc" for _, d in sort) else F.min_by(change, keys)


def lower(df: DataFrame, p: Program, unique: bool = False, chunks: int = 1) -> DataFrame:
    """``unique``: rows of a group that tie in the sort order or lack a value of it, which the program was told not to expect, fail the query.

    With ``chunks`` above 1, rows whose first sort column is NULL are a chunk of
    their own at the end where NULLs sort, and equal values are in one chunk.
    """
    if not fits(p):
        raise ValueError("not a flag program")
    cmds = p.passes[0].cmds
    keep = row_filter(p)
    rows = df.select(*sorted(p.reads))
    if keep != TRUE:
        rows = rows.filter(to_column(keep))
    order = [F.col(c).asc() if d == "asc" else F.col(c).desc() for c, d in p.sort]
    part = list(p.part)
    if chunks > 1 and p.sort:
        if len({d for _, d in p.sort}) > 1:
            raise ValueError("chunks need sort columns of one direction")
        name, direction = p.sort[0]
        at = _position(rows, name)
        lo, hi = rows.agg(F.min(at), F.max(at)).first()
        width = ((hi or 0.0) - (lo or 0.0)) / chunks or 1.0
        chunk = F.coalesce(F.least(F.floor((at - F.lit(lo or 0.0)) / width), F.lit(chunks - 1)), F.lit(-1))
        rows = rows.withColumn("__chunk", chunk if direction == "asc" else -chunk)
        part.append("__chunk")
    stitched = part != list(p.part)
    if unique and order:
        here = F.col(p.sort[0][0]) if len(p.sort) == 1 else F.struct(*(F.col(c) for c, _ in p.sort))
        tied = F.lag(here).over(Window.partitionBy(*part).orderBy(*order)) == here
        for c, _ in p.sort:  # unique columns have no NULL
            tied = F.col(c).isNull() | tied
        rows = rows.withColumn("__tied", tied)
    earlier = Window.partitionBy(*part).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    changes: dict[int, list[tuple[int, Expr, bool]]] = {i: [] for i in range(p.n_flags)}
    for k, c in enumerate(cmds):
        for a in c.actions:
            if isinstance(a, SetFlag):
                changes[a.i].append((k, _row_part(c.guard, a), a.on))

    def last_change(i: int, before: int) -> Column | None:
        out = None
        for k, g, on in changes[i]:
            if k < before:
                value = F.when(to_column(g), F.lit(on)) if g != TRUE else F.lit(on)
                out = value if out is None or g == TRUE else value.otherwise(out)
        return out

    for i in range(p.n_flags):
        change = last_change(i, len(cmds))
        before = F.lit(False)
        if stitched and change is not None:
            # Structs keep the order of rows through a grouping, which combines before its exchange.
            moved = rows.filter(change.isNotNull()).groupBy(*part).agg(_latest(change, p.sort).alias("__end"))
            began = Window.partitionBy(*p.part).orderBy("__chunk").rowsBetween(Window.unboundedPreceding, -1)
            ends = rows.groupBy(*part).agg(F.max(F.lit(True)).alias("__there")).unionByName(moved, allowMissingColumns=True).groupBy(*part).agg(F.max("__end").alias("__end"))
            begins = ends.select(*(F.col(c).alias(f"__of_{c}") for c in part), F.coalesce(F.last("__end", ignorenulls=True).over(began), F.lit(False)).alias(f"__begin{i}"))
            rows = rows.join(begins, [F.col(c).eqNullSafe(F.col(f"__of_{c}")) for c in part]).drop(*(f"__of_{c}" for c in part))
            before = F.col(f"__begin{i}")
        value = F.lit(False) if change is None else F.coalesce(F.last(change, ignorenulls=True).over(earlier), before)
        rows = rows.withColumn(f"__flag{i}", value)

    if unique and order:
        # After the flags, so that one pass over the sorted rows serves both.
        rows = rows.filter(F.assert_true(~F.coalesce("__tied", F.lit(False)), F.lit("rows tie in columns that were declared unique")).isNull())

    def guard(k: int, g: Expr) -> Column:
        def name(e: Expr) -> Column:
            if e.op == "col":
                return F.col(e.args[0])
            now = last_change(e.args[0], k)
            return F.col(f"__flag{e.args[0]}") if now is None else F.coalesce(now, F.col(f"__flag{e.args[0]}"))

        return to_column(g, name)

    stops = [(k, c) for k, c in enumerate(cmds) if any(isinstance(a, Break) for a in c.actions)]
    if stops:
        fired = F.lit(False)
        for k, c in stops:
            fired = fired | F.coalesce(guard(k, c.guard), F.lit(False))
        stopped = F.coalesce(F.max(fired).over(earlier), F.lit(False))
        if stitched:
            whole = Window.partitionBy(*p.part).orderBy("__chunk").rowsBetween(Window.unboundedPreceding, -1)
            fires = rows.withColumn("__fired", F.coalesce(fired, F.lit(False))).groupBy(*part).agg(F.max("__fired").alias("__end"))
            shut = fires.select(*(F.col(c).alias(f"__of_{c}") for c in part), F.coalesce(F.max("__end").over(whole), F.lit(False)).alias("__shut"))
            rows = rows.join(shut, [F.col(c).eqNullSafe(F.col(f"__of_{c}")) for c in part]).drop(*(f"__of_{c}" for c in part))
            stopped = stopped | F.col("__shut")
        rows = rows.withColumn("__stopped", stopped).filter(~F.col("__stopped"))
    found = []
    for k, c in enumerate(cmds):
        for a in c.actions:
            if isinstance(a, Emit):
                g = guard(k, c.guard)
                for j, s in stops:
                    if j < k:
                        g = g & ~F.coalesce(guard(j, s.guard), F.lit(False))
                found.append((g, a.items))
    if len(found) == 1:
        g, items = found[0]
        return rows.filter(g).select(*(to_column(e).alias(o) for o, e in items))
    return rows.select(F.inline(F.filter(F.array(*(F.when(g, F.struct(*(to_column(e).alias(o) for o, e in items))) for g, items in found)), lambda x: x.isNotNull())))
