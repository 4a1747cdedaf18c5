"""One-pass operators over a partitioned, sorted group of rows.

A ``Program`` has one or two passes of guarded commands.  Passes never nest and
a command cannot loop, so every instance is linear in the group.  Expressions
may read, besides columns of the current row: ``cell(i)``, ``flag(i)``,
``memo(c)`` (the remembered row), ``same(c...)`` (remembered equals current),
``end(c...)`` (the next row differs in one of these columns, or there is none;
without columns: the last row).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from ..rel.expr import TRUE, Expr, columns, evaluate, show, walk


def cell(i: int) -> Expr:
    return Expr("cell", (i,))


def flag(i: int) -> Expr:
    return Expr("flag", (i,))


def memo(c: str) -> Expr:
    return Expr("memo", (c,))


def same(*cols: str) -> Expr:
    return Expr("same", cols)


def end(*cols: str) -> Expr:
    return Expr("end", cols)


def div(a: Expr, b: Expr) -> Expr:
    return Expr("div", (a, b))


@dataclass(frozen=True)
class SetFlag:
    i: int
    on: bool


@dataclass(frozen=True)
class Break:
    pass


@dataclass(frozen=True)
class Reset:
    i: int


@dataclass(frozen=True)
class Fold:
    """Into cell ``i``: a row's value, another cell's, or 1."""

    i: int
    src: Expr


@dataclass(frozen=True)
class Memo:
    pass


@dataclass(frozen=True)
class Emit:
    items: tuple[tuple[str, Expr], ...]


@dataclass(frozen=True)
class Guarded:
    guard: Expr
    actions: tuple


@dataclass(frozen=True)
class Pass:
    cmds: tuple[Guarded, ...]


@dataclass(frozen=True)
class Program:
    part: tuple[str, ...]
    sort: tuple[tuple[str, str], ...]
    passes: tuple[Pass, ...]
    #: the fold of each cell: sum, count, min or max
    cells: tuple[str, ...] = ()
    n_flags: int = 0
    out: tuple[str, ...] = ()

    @property
    def loops(self) -> int:
        return len(self.passes)

    @property
    def space(self) -> str:
        """Items of state; rows must be replayed for a second pass."""
        memos = {x.args[0] for p in self.passes for c in p.cmds for e in _exprs(c) for x in walk(e) if x.op in ("memo", "same")}
        n = len(self.cells) + self.n_flags + len(memos) + len(self.part)
        return f"n + {n}" if self.loops > 1 else f"const {n}"

    @property
    def reads(self) -> set[str]:
        """Columns of the input that the program needs."""
        out = set(self.part) | {c for c, _ in self.sort}
        for p in self.passes:
            for c in p.cmds:
                for e in _exprs(c):
                    out |= columns(e) | {a for x in walk(e) if x.op in ("memo", "same", "end") for a in x.args}
        return out


def _exprs(c: Guarded) -> list[Expr]:
    out = [c.guard]
    for a in c.actions:
        out += [a.src] if isinstance(a, Fold) else [e for _, e in a.items] if isinstance(a, Emit) else []
    return out


def check_linear(p: Program) -> None:
    """One or two passes; only the last emits; cells and flags exist."""
    if not 1 <= len(p.passes) <= 2:
        raise ValueError("one or two passes")
    for k, step in enumerate(p.passes):
        for c in step.cmds:
            for a in c.actions:
                if isinstance(a, Emit) and k < len(p.passes) - 1:
                    raise ValueError("only the last pass emits")
                if isinstance(a, (Fold, Reset)) and not 0 <= a.i < len(p.cells):
                    raise ValueError("no such cell")
                if isinstance(a, SetFlag) and not 0 <= a.i < p.n_flags:
                    raise ValueError("no such flag")


def source(p: Program, name: str = "operator") -> str:
    """The program as a Python generator over ``rows``, a list of dicts or any iterable if it has one pass."""
    lines = [f"def {name}(rows):"]
    start = {"count": "0"}
    for i in range(p.n_flags):
        lines.append(f"    flag{i} = False")
    for i, fn in enumerate(p.cells):
        lines.append(f"    cell{i} = {start.get(fn, 'None')}")
    if any(isinstance(a, Memo) for q in p.passes for c in q.cmds for a in c.actions):
        lines.append("    memo = None")
    for k, q in enumerate(p.passes):
        if k:
            lines += [f"    flag{i} = False" for i in range(p.n_flags)]
            lines += [f"    cell{i} = {start.get(fn, 'None')}" for i, fn in enumerate(p.cells) if i in _refolded(p)]
        lines.append("    for row, after in with_next(rows):")
        for c in q.cmds:
            pad = "        "
            if c.guard != TRUE:
                lines.append(f"{pad}if {_code(c.guard)} is True:")
                pad += "    "
            for a in c.actions:
                lines += [pad + x for x in _action(a, p)]
        if not q.cmds:
            lines.append("        pass")
    if not any(isinstance(a, Emit) for q in p.passes for c in q.cmds for a in c.actions):
        lines.append("    yield from ()")
    return "\n".join(lines)


def _refolded(p: Program) -> set[int]:
    """Cells that the second pass folds again start anew; totals of the first stay."""
    return {a.i for c in p.passes[-1].cmds for a in c.actions if isinstance(a, Fold)}


def _action(a, p: Program) -> list[str]:
    if isinstance(a, SetFlag):
        return [f"flag{a.i} = {a.on}"]
    if isinstance(a, Break):
        return ["break"]
    if isinstance(a, Reset):
        return [f"cell{a.i} = {0 if p.cells[a.i] == 'count' else None}"]
    if isinstance(a, Fold):
        return [f"cell{a.i} = fold_{p.cells[a.i]}(cell{a.i}, {_code(a.src)})"]
    if isinstance(a, Memo):
        return ["memo = row"]
    return [f"yield ({', '.join(_code(e) for _, e in a.items)},)"]


_NAMES = {"<": "lt", "<=": "le", ">": "gt", ">=": "ge", "=": "eq", "<>": "ne", "+": "add", "-": "sub", "*": "mul", "and": "both", "or": "either", "not": "negate", "div": "div"}


def _code(e: Expr) -> str:
    op = e.op
    if op == "col":
        return f"row[{e.args[0]!r}]"
    if op == "lit":
        return repr(e.args[0])
    if op in ("cell", "flag"):
        return f"{op}{e.args[0]}"
    if op == "memo":
        return f"(memo and memo[{e.args[0]!r}])"
    if op == "same":
        return "(memo is not None and " + " and ".join(f"memo[{c!r}] == row[{c!r}]" for c in e.args) + ")"
    if op == "end":
        return "(after is None" + "".join(f" or after[{c!r}] != row[{c!r}]" for c in e.args) + ")"
    if op == "null?":
        return f"({_code(e.args[0])} is None)"
    return f"{_NAMES[op]}({', '.join(_code(a) for a in e.args)})"


def _null(f):
    return lambda a, b: None if a is None or b is None else f(a, b)


def with_next(rows):
    it = iter(rows)
    for row in it:
        break
    else:
        return
    for after in it:
        yield row, after
        row = after
    yield row, None


RUNTIME: dict[str, Callable] = {
    "with_next": with_next,
    "lt": _null(lambda a, b: a < b),
    "le": _null(lambda a, b: a <= b),
    "gt": _null(lambda a, b: a > b),
    "ge": _null(lambda a, b: a >= b),
    "eq": _null(lambda a, b: a == b),
    "ne": _null(lambda a, b: a != b),
    "add": _null(lambda a, b: a + b),
    "sub": _null(lambda a, b: a - b),
    "mul": _null(lambda a, b: a * b),
    "div": _null(lambda a, b: a / b if b else None),
    "both": lambda a, b: False if a is False or b is False else None if a is None or b is None else True,
    "either": lambda a, b: True if a is True or b is True else None if a is None or b is None else False,
    "negate": lambda a: None if a is None else not a,
    "fold_sum": lambda c, v: c if v is None else v if c is None else c + v,
    "fold_count": lambda c, v: c if v is None else c + 1,
    "fold_min": lambda c, v: c if v is None or c is not None and c <= v else v,
    "fold_max": lambda c, v: c if v is None or c is not None and c >= v else v,
}


def compiled(p: Program) -> Callable:
    space = dict(RUNTIME)
    exec(compile(source(p), "<operator>", "exec"), space)  # text made above, from a checked program
    return space["operator"]


class Machine:
    """A one-pass program a row at a time, with a state that can be kept; it cannot look at the next row."""

    def __init__(self, p: Program, state: tuple | None = None):
        if p.loops != 1 or any(x.op == "end" for c in p.passes[0].cmds for e in _exprs(c) for x in walk(e)):
            raise ValueError("the program has two passes or looks ahead")
        self.p = p
        self.flags, self.cells, self.memo, self.stopped = state or ([False] * p.n_flags, [0 if f == "count" else None for f in p.cells], None, False)

    @property
    def state(self) -> tuple:
        return self.flags, self.cells, self.memo, self.stopped

    def step(self, row: dict) -> list[tuple]:
        def other(e: Expr):
            if e.op == "cell":
                return self.cells[e.args[0]]
            if e.op == "flag":
                return self.flags[e.args[0]]
            if e.op == "memo":
                return self.memo and self.memo[e.args[0]]
            if e.op == "same":
                return self.memo is not None and all(self.memo[c] == row[c] for c in e.args)
            return RUNTIME["div"](*(evaluate(a, row, other) for a in e.args))

        out: list[tuple] = []
        for c in self.p.passes[0].cmds:
            if self.stopped or evaluate(c.guard, row, other) is not True:
                continue
            for a in c.actions:
                if isinstance(a, SetFlag):
                    self.flags[a.i] = a.on
                elif isinstance(a, Reset):
                    self.cells[a.i] = 0 if self.p.cells[a.i] == "count" else None
                elif isinstance(a, Fold):
                    self.cells[a.i] = RUNTIME[f"fold_{self.p.cells[a.i]}"](self.cells[a.i], evaluate(a.src, row, other))
                elif isinstance(a, Memo):
                    self.memo = row
                elif isinstance(a, Break):
                    self.stopped = True
                else:
                    out.append(tuple(evaluate(e, row, other) for _, e in a.items))
        return out


def order_key(p: Program):
    """Sort key of rows within a group: NULLs first going up, last going down, as in Spark."""

    class Down:
        def __init__(self, v):
            self.v = v

        def __lt__(self, o):
            return o.v < self.v

        def __eq__(self, o):
            return self.v == o.v

    def key(row: dict):
        out = []
        for c, d in p.sort:
            k = (row[c] is not None, row[c] if row[c] is not None else 0)
            out.append(k if d == "asc" else Down(k))
        return out

    return key


def run(p: Program, rows: list[dict], step: Callable | None = None) -> list[dict]:
    """All groups of ``rows``, one after another."""
    step = step or compiled(p)
    groups: dict[tuple, list[dict]] = {}
    for r in rows:
        groups.setdefault(tuple(r[c] for c in p.part), []).append(r)
    return [dict(zip(p.out, t)) for g in groups.values() for t in step(sorted(g, key=order_key(p)))]


def pretty(p: Program) -> str:
    head = f"# partition by {', '.join(p.part)}; sort by {', '.join(f'{c} {d}' for c, d in p.sort) or 'nothing'}; emits {', '.join(p.out)}\n"
    return head + source(p)


def describe(g: Guarded) -> str:
    return f"if {show(g.guard)}: {', '.join(type(a).__name__ for a in g.actions)}"
