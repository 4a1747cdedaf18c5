"""Scalar expressions: built in Python, evaluated on rows with SQL's NULLs, turned into Spark columns, printed."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Expr:
    op: str
    args: tuple = ()

    def _two(self, op: str, other: Any) -> Expr:
        return Expr(op, (self, wrap(other)))

    def __lt__(self, o):
        return self._two("<", o)

    def __le__(self, o):
        return self._two("<=", o)

    def __gt__(self, o):
        return self._two(">", o)

    def __ge__(self, o):
        return self._two(">=", o)

    def eq(self, o):
        return self._two("=", o)

    def ne(self, o):
        return self._two("<>", o)

    def __add__(self, o):
        return self._two("+", o)

    def __sub__(self, o):
        return self._two("-", o)

    def __mul__(self, o):
        return self._two("*", o)

    def __and__(self, o):
        return self._two("and", o)

    def __or__(self, o):
        return self._two("or", o)

    def __invert__(self):
        return Expr("not", (self,))

    def is_null(self):
        return Expr("null?", (self,))

    def isin(self, *values):
        return any_of(self.eq(v) for v in values)

    def __str__(self):
        return show(self)


def wrap(x: Any) -> Expr:
    return x if isinstance(x, Expr) else Expr("lit", (x,))


def col(name: str) -> Expr:
    return Expr("col", (name,))


lit = wrap
TRUE = Expr("lit", (True,))


def all_of(parts: Iterable[Expr]) -> Expr:
    kept = [p for p in dict.fromkeys(parts) if p != TRUE]
    out = kept[0] if kept else TRUE
    for p in kept[1:]:
        out = out & p
    return out


def any_of(parts: Iterable[Expr]) -> Expr:
    parts = list(dict.fromkeys(parts))
    out = parts[0]
    for p in parts[1:]:
        out = out | p
    return out


def conjuncts(e: Expr) -> list[Expr]:
    if e == TRUE:
        return []
    return [y for a in e.args for y in conjuncts(a)] if e.op == "and" else [e]


def walk(e: Expr):
    yield e
    for a in e.args:
        if isinstance(a, Expr):
            yield from walk(a)


def columns(e: Expr) -> set[str]:
    return {x.args[0] for x in walk(e) if x.op == "col"}


def literals(e: Expr) -> list:
    return [x.args[0] for x in walk(e) if x.op == "lit" and x.args[0] is not True]


def replace(e: Expr, change: Callable[[Expr], Expr | None]) -> Expr:
    """Top-down: where ``change`` gives an expression, it stands instead."""
    new = change(e)
    if new is not None:
        return new
    return Expr(e.op, tuple(replace(a, change) if isinstance(a, Expr) else a for a in e.args)) if e.op not in ("col", "lit") else e


def substitute(e: Expr, names: dict[str, Expr]) -> Expr:
    return replace(e, lambda x: names[x.args[0]] if x.op == "col" and x.args[0] in names else None)


_TWO = {
    "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b,
    ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b,
    "=": lambda a, b: a == b,
    "<>": lambda a, b: a != b,
    "+": lambda a, b: a + b,
    "-": lambda a, b: a - b,
    "*": lambda a, b: a * b,
}


def evaluate(e: Expr, row: dict, other: Callable[[Expr], Any] | None = None) -> Any:
    """SQL's three-valued logic; ``other`` evaluates operators that are not known here."""
    op = e.op
    if op == "col":
        return row[e.args[0]]
    if op == "lit":
        return e.args[0]
    if op == "and":
        a, b = evaluate(e.args[0], row, other), evaluate(e.args[1], row, other)
        return False if a is False or b is False else None if a is None or b is None else a and b
    if op == "or":
        a, b = evaluate(e.args[0], row, other), evaluate(e.args[1], row, other)
        return True if a is True or b is True else None if a is None or b is None else a or b
    if op == "not":
        a = evaluate(e.args[0], row, other)
        return None if a is None else not a
    if op == "null?":
        return evaluate(e.args[0], row, other) is None
    if op in _TWO:
        a, b = evaluate(e.args[0], row, other), evaluate(e.args[1], row, other)
        return None if a is None or b is None else _TWO[op](a, b)
    if other is None:
        raise ValueError(f"unknown operator {op}")
    return other(e)


def to_column(e: Expr, name: Callable[[Expr], Column] | None = None) -> Column:
    """``name`` gives the column of a ``col`` or of an operator that is not known here."""
    op = e.op
    if op == "col" and name is None:
        return F.col(e.args[0])
    if op == "lit":
        return F.lit(e.args[0])
    if op in ("and", "or", *_TWO):
        a, b = (to_column(x, name) for x in e.args)
        return a & b if op == "and" else a | b if op == "or" else a == b if op == "=" else a != b if op == "<>" else _TWO[op](a, b)
    if op == "not":
        return ~to_column(e.args[0], name)
    if op == "null?":
        return to_column(e.args[0], name).isNull()
    if name is None:
        raise ValueError(f"unknown operator {op}")
    return name(e)


def show(e: Expr) -> str:
    if e.op == "col":
        return e.args[0]
    if e.op == "lit":
        return repr(e.args[0])
    if e.op in ("and", "or", *_TWO):
        return f"({show(e.args[0])} {e.op} {show(e.args[1])})"
    return f"{e.op}({', '.join(show(a) if isinstance(a, Expr) else str(a) for a in e.args)})"
