"""Lowering of a form in levels to DataFrame operators: one exchange on the partition columns, one scan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..rel.expr import TRUE, Expr, all_of, any_of, columns, conjuncts, to_column, walk
from ..rel.to_spark import agg_column
from ..synth.deduce import Branch, Cell, Levels, cells, own_columns


def _exprs(b: Branch) -> list[Expr]:
    return [b.guard, *(e for _, e in b.items)]


def needed(lv: Levels) -> list[str]:
    """Columns of the input that reach the exchange."""
    out = set(lv.part) | set(lv.by)
    for b in lv.branches:
        for e in _exprs(b):
            for x in walk(e):
                out |= columns(x) if x.op == "col" else set()
            for c in cells(e):
                out |= own_columns(c.where) | (own_columns(c.src) if c.src is not None else set())
    return sorted(out)


def row_filter(lv: Levels) -> Expr:
    """Rows that satisfy none of the conditions at the row level change nothing: the disjunction goes below the exchange."""
    wheres = [all_of(p for p in conjuncts(b.guard) if not cells(p)) for b in lv.branches if b.level == "row"]
    wheres += [c.where for b in lv.branches for e in _exprs(b) for c in cells(e) if c.over == "row"]
    bare = [b for b in lv.branches if b.level != "row" and not any(c.over == "row" for e in _exprs(b) for c in cells(e))]
    return TRUE if bare or not wheres or TRUE in wheres else any_of(wheres)


def exchanged(df: DataFrame, lv: Levels, prepare: bool) -> DataFrame:
    rows = df.select(*needed(lv))
    keep = row_filter(lv)
    if keep != TRUE:
        rows = rows.filter(to_column(keep))
    return rows.repartition(*lv.part) if prepare else rows


class _Names:
    """Columns that hold cells."""

    def __init__(self):
        self.of: dict[Cell, str] = {}

    def name(self, c: Cell) -> str:
        return self.of.setdefault(c, f"__cell_{len(self.of)}")

    def column(self, e: Expr) -> Column:
        def other(x: Expr) -> Column:
            if x.op == "col":
                return F.col(x.args[0])
            if x.op == "cell":
                return F.col(self.name(x.args[0]))
            if x.op == "div":
                a, b = (to_column(y, other) for y in x.args)
                return a.cast("double") / b
            raise ValueError(x.op)

        return to_column(e, other)

    def value(self, c: Cell) -> Column:
        """What a cell folds, NULL where its condition fails."""
        src = F.lit(1) if c.src is None else self.column(c.src)
        return src if c.where == TRUE else F.when(self.column(c.where), src)


#: How cells of rows are merged from partial ones of segments.
_MERGE = {"sum": "sum", "count": "sum", "min": "min", "max": "max"}


def lower(df: DataFrame, lv: Levels, combine: bool | None = None) -> DataFrame:
    """``combine``: aggregate by partition and segment columns before the exchange on the partition columns.

    That costs a second, smaller exchange, and pays where segments are few
    against rows or one group is very large; without it rows cross uncombined.
    None leaves the choice to a sample.
    """
    levels = {b.level for b in lv.branches}
    every = list(dict.fromkeys(c for b in lv.branches for e in _exprs(b) for c in cells(e)))
    top = _top(df, lv, every)
    if top is not None:
        return top
    apart = _apart(df, lv, combine)
    if apart is not None:
        return apart
    names = _Names()
    if "row" in levels:
        frame, marks = _row_frame(df, lv, every, names)
    elif lv.by:
        frame, marks = _seg_frame(df, lv, every, names, levels, combine)
    else:
        aggs = [agg_column(c.fn, names.value(c)).alias(names.name(c)) for c in every] or [F.count(F.lit(1)).alias("__rows")]
        # Small groups are not worth combining before the exchange.
        frame, marks = exchanged(df, lv, not combine and small_groups(df, lv.part)).groupBy(*lv.part).agg(*aggs), {}
    return _emit(frame, lv, names, marks)


def _apart(df: DataFrame, lv: Levels, combine: bool) -> DataFrame | None:
    """A union of row branches that need nothing of the group, which are filters, with the other branches, which keep map-side combining."""
    plain = [b for b in lv.branches if b.level == "row" and not any(cells(e) for e in _exprs(b))]
    rest = [b for b in lv.branches if b not in plain]
    if not plain or not rest or any(b.level == "row" for b in rest):
        return None
    grouped = lower(df, Levels(lv.part, lv.by, tuple(rest), lv.out), combine)
    rows = df.select(*sorted({c for b in plain for e in _exprs(b) for c in columns(e)}))
    guards = [b.guard for b in plain]
    if TRUE not in guards:
        rows = rows.filter(to_column(any_of(guards)))
    return grouped.union(_emit(rows, Levels(lv.part, (), tuple(plain), lv.out), _Names(), {}))


def _distinct_values(c: Cell, lv: Levels) -> tuple[Column, Column | None] | None:
    """A count of segments by one column as the size of a set, where the segments are all that have a row."""
    if c.fn != "count" or c.over != "seg" or len(lv.by) != 1:
        return None
    (name,) = lv.by
    if c.src is not None and c.src != Expr("col", (name,)):
        return None
    there = [p for p in conjuncts(c.where)]
    rows = TRUE
    for p in there:
        inner = p.args[0].args[0] if p.op == ">" and p.args[0].op == "cell" and p.args[1] == Expr("lit", (0,)) else None
        if inner is None or inner.fn != "count" or inner.src is not None or inner.over != "row" or inner.level != "seg" or cells(inner.where):
            return None
        rows = all_of([*conjuncts(rows), *conjuncts(inner.where)])
    value = F.col(name) if rows == TRUE else F.when(to_column(rows), F.col(name))
    # A set has no NULL; without a source, a segment of NULL counts too.
    extra = None if c.src is not None else F.max(F.when(F.col(name).isNull() & (to_column(rows) if rows != TRUE else F.lit(True)), 1).otherwise(0))
    return (F.collect_set(value), extra)


def _row_frame(df: DataFrame, lv: Levels, every: list[Cell], names: _Names):
    """Rows with the cells of their segment and group, by windows on one hash layout."""
    frame = exchanged(df, lv, True)
    group, marks = Window.partitionBy(*lv.part), {}
    if not any(b.level == "seg" for b in lv.branches):
        sets = {c: v for c in every if (v := _distinct_values(c, lv)) is not None}
        inner = {d for c in sets for d in cells(c.where)}
        every = [c for c in every if c not in sets and c not in inner] if sets else every
        if sets and not any(c.level == "seg" or c.over == "seg" for c in every):
            # One window for all: sets are bounded by the distinct values of the group.
            totals = {names.name(c): agg_column(c.fn, names.value(c)).over(group) for c in every}
            totals |= {names.name(c): (F.size(n.over(group)) if x is None else F.size(n.over(group)) + x.over(group)).cast("long") for c, (n, x) in sets.items()}
            if any(b.level == "group" for b in lv.branches):
                totals["__lead"] = F.row_number().over(group.orderBy(F.lit(1))) == 1
                marks["group"] = F.col("__lead")
            return frame.withColumns(totals), marks
        every = list(dict.fromkeys(c for b in lv.branches for e in _exprs(b) for c in cells(e)))
    seg_cells = [c for c in every if c.level == "seg"]
    if seg_cells or any(c.over == "seg" for c in every):
        seg = Window.partitionBy(*lv.part, *lv.by)
        frame = frame.withColumns({names.name(c): agg_column(c.fn, names.value(c)).over(seg) for c in seg_cells} | {"__first": F.row_number().over(seg.orderBy(F.lit(1))) == 1})
        marks["seg"] = F.col("__first")
    totals = {names.name(c): agg_column(c.fn, F.when(F.col("__first"), names.value(c)) if c.over == "seg" else names.value(c)).over(group) for c in every if c.level == "group"}
    if any(b.level == "group" for b in lv.branches):
        totals["__lead"] = F.row_number().over(group.orderBy(F.lit(1))) == 1
        marks["group"] = F.col("__lead")
    if any(b.level == "seg" for b in lv.branches) and "seg" not in marks:
        totals["__first"] = F.row_number().over(Window.partitionBy(*lv.part, *lv.by).orderBy(F.lit(1))) == 1
        marks["seg"] = F.col("__first")
    return (frame.withColumns(totals) if totals else frame), marks


def _seg_frame(df: DataFrame, lv: Levels, every: list[Cell], names: _Names, levels: set[str], combine: bool):
    """Segments first; then totals of the group, by a window if segments are emitted, else by a second grouping."""
    aggs = {names.name(c): agg_column(c.fn, names.value(c)) for c in every if c.level == "seg"}
    partial = {c: f"__part_{k}" for k, c in enumerate(c for c in every if c.level == "group" and c.over == "row")}
    aggs |= {n: agg_column(c.fn, names.value(c)) for c, n in partial.items()}
    if combine is None:
        combine = not small_groups(df, (*lv.part, *lv.by))
    rows = exchanged(df, lv, not combine)
    keys = [*lv.part, *lv.by]
    frame = rows.groupBy(*keys).agg(*(v.alias(k) for k, v in aggs.items())) if aggs else rows.select(*keys).distinct()

    def total(c: Cell) -> Column:
        return agg_column(_MERGE[c.fn], F.col(partial[c])) if c in partial else agg_column(c.fn, names.value(c))

    group_cells = [c for c in every if c.level == "group"]
    if "seg" in levels:
        if combine:
            frame = frame.repartition(*lv.part)
        window, marks = Window.partitionBy(*lv.part), {}
        columns_ = {names.name(c): total(c).over(window) for c in group_cells}
        if "group" in levels:
            columns_["__lead"] = F.row_number().over(window.orderBy(F.lit(1))) == 1
            marks["group"] = F.col("__lead")
        return (frame.withColumns(columns_) if columns_ else frame), marks
    aggs2 = [total(c).alias(names.name(c)) for c in group_cells] or [F.count(F.lit(1)).alias("__rows")]
    return frame.groupBy(*lv.part).agg(*aggs2), {}


def _emit(frame: DataFrame, lv: Levels, names: _Names, marks: dict[str, Column]) -> DataFrame:
    def guard(b: Branch) -> Column | None:
        parts = [marks[b.level]] if b.level in marks else []
        if b.guard != TRUE:
            parts.append(names.column(b.guard))
        out = None
        for p in parts:
            out = p if out is None else out & p
        return out

    if len(lv.branches) == 1:
        (b,) = lv.branches
        g = guard(b)
        frame = frame if g is None else frame.filter(g)
        return frame.select(*(names.column(e).alias(o) for o, e in b.items))
    types = _common_types(frame, lv, names)
    rows = []
    for b in lv.branches:
        g = guard(b)
        there = F.lit(True) if g is None else F.coalesce(g, F.lit(False))
        rows.append(F.struct(there.alias("__there"), *(names.column(e).cast(types[o]).alias(o) for o, e in b.items)))
    # A filter after the rows are made stays within generated code, unlike one of the array.
    return frame.select(F.inline(F.array(*rows))).filter("__there").drop("__there")


def _common_types(frame: DataFrame, lv: Levels, names: _Names) -> dict[str, str]:
    """Types of the outputs, as a union of the branches would have them."""
    union = None
    for b in lv.branches:
        one = frame.select(*(names.column(e).alias(o) for o, e in b.items))
        union = one if union is None else union.union(one)
    return dict(union.dtypes)


#: Rows that are looked at to learn how large groups are, and rows a group from which combining before an exchange pays.
SAMPLE_ROWS, WORTH = 20_000, 4


def small_groups(df: DataFrame, part: tuple[str, ...]) -> bool:
    """Whether a group has few rows among the first ``SAMPLE_ROWS``; only the choice of a plan depends on it."""
    rows, groups = df.select(*part).limit(SAMPLE_ROWS).agg(F.count("*"), F.approx_count_distinct(F.struct(*part))).first()
    return rows < WORTH * groups


def _top(df: DataFrame, lv: Levels, every: list[Cell]) -> DataFrame | None:
    """Rows at the extreme value of a column: a rank filter, which prunes on both sides of the exchange."""
    if len(lv.branches) != 1 or lv.branches[0].level != "row":
        return None
    b = lv.branches[0]
    ends = [c for c in every if c.fn in ("min", "max")]
    if len(ends) != 1 or ends[0].over != "row" or ends[0].src is None or ends[0].src.op != "col":
        return None
    c = ends[0]
    parts = conjuncts(b.guard)
    equal = [p for p in parts if p.op == "=" and {x.op for x in p.args} == {"col", "cell"} and all(x == c.src or x.op == "cell" and x.args[0] == c for x in p.args)]
    there = [p for p in parts if p.op == ">" and p.args[0].op == "cell" and p.args[0].args[0] == Cell("count", None, c.where, "group", "row", ())]
    rest = [p for p in parts if p not in equal and p not in there]
    if len(equal) != 1 or any(cells(p) for p in rest) or any(cells(e) for _, e in b.items) or not set(conjuncts(c.where)) <= set(rest):
        return None
    name = c.src.args[0]
    rows = df.select(*needed(lv)).filter(to_column(all_of([*conjuncts(c.where), ~c.src.is_null()])))
    if small_groups(df, lv.part):
        # A rank filter would sort all rows before the exchange and drop few of them.
        best = agg_column(c.fn, F.col(name)).over(Window.partitionBy(*lv.part))
        ranked = rows.withColumn("__best", best).filter(F.col(name) == F.col("__best"))
    else:
        order = F.col(name).desc() if c.fn == "max" else F.col(name).asc()
        ranked = rows.withColumn("__rank", F.rank().over(Window.partitionBy(*lv.part).orderBy(order))).filter("__rank = 1")
    others = [p for p in rest if p not in conjuncts(c.where)]
    kept = ranked.filter(to_column(all_of(others))) if others else ranked
    return kept.select(*(to_column(e).alias(o) for o, e in b.items))
