"""One-pass programs as a fold over the sorted array of a group, in the JVM.  For groups that fit in memory."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..rel.expr import TRUE, Expr, to_column, walk
from ..udo.ir import Break, Emit, Fold, Program, Reset, SetFlag


def fits(p: Program) -> bool:
    ok = all(isinstance(a, (SetFlag, Break, Emit, Fold, Reset)) for c in p.passes[0].cmds for a in c.actions)
    exprs = [c.guard for c in p.passes[0].cmds] + [e for c in p.passes[0].cmds for a in c.actions for e in ([a.src] if isinstance(a, Fold) else [e for _, e in a.items] if isinstance(a, Emit) else [])]
    return p.loops == 1 and ok and not any(x.op in ("memo", "same", "end") for e in exprs for x in walk(e)) and all(d == "asc" for _, d in p.sort)


def lower(df: DataFrame, p: Program, schema: StructType) -> DataFrame:
    if not fits(p):
        raise ValueError("the program looks at other rows or has two passes")
    types = {f.name: f.dataType.simpleString() for f in df.schema.fields}
    row = F.struct(*(F.col(c) for c in dict.fromkeys([*(c for c, _ in p.sort), *sorted(p.reads)])))
    groups = df.groupBy(*p.part).agg(F.array_sort(F.collect_list(row)).alias("__rows"))
    item = f"struct<{','.join(f'{f.name}:{f.dataType.simpleString()}' for f in schema.fields)}>"
    cell_types = {a.i: _type(a.src, types) for c in p.passes[0].cmds for a in c.actions if isinstance(a, Fold)}
    start = F.struct(
        F.lit(False).alias("stop"),
        *(F.lit(False).alias(f"flag{i}") for i in range(p.n_flags)),
        *(F.lit(0 if fn == "count" else None).cast("bigint" if fn == "count" else cell_types.get(i, "bigint")).alias(f"cell{i}") for i, fn in enumerate(p.cells)),
        F.array().cast(f"array<{item}>").alias("out"),
    )

    def merge(s: Column, r: Column) -> Column:
        now: dict[str, Column] = {n: s[n] for n in ("stop", "out", *(f"flag{i}" for i in range(p.n_flags)), *(f"cell{i}" for i in range(len(p.cells))))}

        def name(e: Expr) -> Column:
            if e.op == "col":
                return r[e.args[0]]
            return now[f"{e.op}{e.args[0]}"]

        for c in p.passes[0].cmds:
            fires = ~now["stop"] if c.guard == TRUE else ~now["stop"] & F.coalesce(to_column(c.guard, name), F.lit(False))
            for a in c.actions:
                if isinstance(a, Emit):
                    new, at = F.concat(now["out"], F.array(F.struct(*(to_column(e, name).cast(f.dataType).alias(o) for (o, e), f in zip(a.items, schema.fields))))), "out"
                elif isinstance(a, SetFlag):
                    new, at = F.lit(a.on), f"flag{a.i}"
                elif isinstance(a, Break):
                    new, at = F.lit(True), "stop"
                elif isinstance(a, Reset):
                    new, at = (F.lit(0) if p.cells[a.i] == "count" else F.lit(None)).cast("bigint"), f"cell{a.i}"
                else:
                    old, v, at = now[f"cell{a.i}"], to_column(a.src, name), f"cell{a.i}"
                    new = {"sum": F.coalesce(old + v, v, old), "count": old + F.when(v.isNotNull(), 1).otherwise(0), "min": F.least(old, v), "max": F.greatest(old, v)}[p.cells[a.i]]
                now[at] = F.when(fires, new).otherwise(now[at])
        return F.struct(*(v.alias(k) for k, v in sorted(now.items(), key=lambda x: _place(x[0]))))

    start = F.struct(*(start[n].alias(n) for n in sorted(["stop", "out", *(f"flag{i}" for i in range(p.n_flags)), *(f"cell{i}" for i in range(len(p.cells)))], key=_place)))
    return groups.select(F.inline(F.aggregate("__rows", start, merge)["out"]))


def _place(n: str) -> tuple:
    return ("stop", "flag", "cell", "out").index(n.rstrip("0123456789")), n


def _type(e: Expr, types: dict[str, str]) -> str:
    return types.get(e.args[0], "bigint") if e.op == "col" else "bigint"
