"""The relational language: immutable nodes over one input, built with methods of ``Rel``."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from .expr import TRUE, Expr, all_of, col, columns, wrap

FUNCTIONS = ("sum", "count", "min", "max", "avg")


@dataclass(frozen=True)
class Agg:
    """``fn`` of ``src`` (None: of rows, for counts)."""

    out: str
    fn: str
    src: Expr | None = None


class Rel:
    """A query.  ``cols`` are its output columns; equal nodes are one node of the DAG."""

    def where(self, pred: Expr) -> Rel:
        return Where(self, pred)

    having = where

    def select(self, *items: str | tuple[str, Expr]) -> Rel:
        """Keeps duplicates."""
        return Project(self, tuple((i, col(i)) if isinstance(i, str) else (i[0], wrap(i[1])) for i in items))

    def rename(self, **old_to_new: str) -> Rel:
        return Project(self, tuple((old_to_new.get(c, c), col(c)) for c in self.cols))

    def prefixed(self, prefix: str) -> Rel:
        return self.rename(**{c: prefix + c for c in self.cols})

    def join(self, other: Rel, on: list[str | tuple[str, str]], residual: Expr = TRUE) -> Rel:
        """Inner join; columns that are equated under one name occur once in the output."""
        return Join(self, other, _pairs(on), residual, "inner")

    def semi_join(self, other: Rel, on: list[str | tuple[str, str]], residual: Expr = TRUE) -> Rel:
        return Join(self, other, _pairs(on), residual, "semi")

    def union_all(self, other: Rel) -> Rel:
        return Union(self, other)

    def union_distinct(self, other: Rel) -> Rel:
        return Union(self, other).distinct()

    def group(self, keys: list[str], **aggs: tuple) -> Rel:
        """``out=("sum", src)``; ``("count",)`` counts rows; ``("count_distinct", c)`` must stand alone and becomes two groupings."""
        if any(a[0] == "count_distinct" for a in aggs.values()):
            ((out, (_, c)),) = aggs.items()
            return Group(Group(self, (*keys, c), ()), tuple(keys), (Agg(out, "count", col(c)),))
        return Group(self, tuple(keys), tuple(Agg(o, a[0], wrap(col(a[1]) if isinstance(a[1], str) else a[1]) if len(a) > 1 else None) for o, a in aggs.items()))

    def distinct(self) -> Rel:
        return Group(self, self.cols, ())

    cols: tuple[str, ...]

    @property
    def children(self) -> tuple[Rel, ...]:
        return ()


def _pairs(on) -> tuple[tuple[str, str], ...]:
    return tuple((x, x) if isinstance(x, str) else x for x in on)


@dataclass(frozen=True)
class Scan(Rel):
    name: str
    cols: tuple[str, ...]


@dataclass(frozen=True)
class Opaque(Rel):
    """Something that is not of the language; only its columns are known."""

    name: str
    cols: tuple[str, ...]
    inputs: tuple[Rel, ...] = ()

    @property
    def children(self):
        return self.inputs


@dataclass(frozen=True)
class Where(Rel):
    child: Rel
    pred: Expr

    @property
    def cols(self):
        return self.child.cols

    @property
    def children(self):
        return (self.child,)


@dataclass(frozen=True)
class Project(Rel):
    child: Rel
    items: tuple[tuple[str, Expr], ...]

    @cached_property
    def cols(self):
        return tuple(o for o, _ in self.items)

    @property
    def children(self):
        return (self.child,)


@dataclass(frozen=True)
class Join(Rel):
    left: Rel
    right: Rel
    on: tuple[tuple[str, str], ...]
    residual: Expr
    how: str

    @cached_property
    def cols(self):
        same = {r for a, r in self.on if a == r}
        return self.left.cols if self.how == "semi" else self.left.cols + tuple(c for c in self.right.cols if c not in same)

    @property
    def children(self):
        return (self.left, self.right)


@dataclass(frozen=True)
class Group(Rel):
    child: Rel
    keys: tuple[str, ...]
    aggs: tuple[Agg, ...]

    @cached_property
    def cols(self):
        return self.keys + tuple(a.out for a in self.aggs)

    @property
    def children(self):
        return (self.child,)


@dataclass(frozen=True)
class Union(Rel):
    """Bag union, by position; output names are those of the left side."""

    left: Rel
    right: Rel

    @property
    def cols(self):
        return self.left.cols

    @property
    def children(self):
        return (self.left, self.right)


@dataclass(frozen=True)
class ViewProgram:
    """Ordered assignments of queries to names; the last is the result."""

    views: tuple[tuple[str, Rel], ...]

    @property
    def result(self) -> Rel:
        return self.views[-1][1]


def nodes(rel: Rel) -> list[Rel]:
    """All nodes once, inputs first."""
    out: dict[Rel, None] = {}

    def visit(r: Rel):
        if r not in out:
            for c in r.children:
                visit(c)
            out[r] = None

    visit(rel)
    return list(out)


def rebuild(rel: Rel, children: tuple[Rel, ...]) -> Rel:
    if isinstance(rel, (Where, Project, Group)):
        return type(rel)(children[0], *(getattr(rel, f) for f in list(rel.__dataclass_fields__)[1:]))
    if isinstance(rel, Join):
        return Join(*children, rel.on, rel.residual, rel.how)
    if isinstance(rel, Union):
        return Union(*children)
    if isinstance(rel, Opaque):
        return Opaque(rel.name, rel.cols, children)
    return rel


def transform(rel: Rel, change) -> Rel:
    """Bottom-up, each node of the DAG once; ``change`` gets a rebuilt node and gives one."""
    done: dict[Rel, Rel] = {}
    for n in nodes(rel):
        done[n] = change(rebuild(n, tuple(done[c] for c in n.children)))
    return done[rel]


def normalize(rel: Rel) -> Rel:
    """Filters directly above an inner join become part of it; equalities across its sides become equi conjuncts, conditions on one side go below; a distinct of distinct rows goes."""

    def merge(n: Rel) -> Rel:
        if isinstance(n, Where) and isinstance(n.child, Join) and n.child.how == "inner":
            j = n.child
            from .expr import conjuncts

            on, rest = list(j.on), []
            for p in conjuncts(n.pred) + conjuncts(j.residual):
                a, b = (p.args if p.op == "=" and all(isinstance(x, Expr) and x.op == "col" for x in p.args) else (None, None))
                if a is not None and a.args[0] in j.left.cols and b.args[0] in j.right.cols:
                    on.append((a.args[0], b.args[0]))
                elif a is not None and b.args[0] in j.left.cols and a.args[0] in j.right.cols:
                    on.append((b.args[0], a.args[0]))
                else:
                    rest.append(p)
            sides = [j.left, j.right]
            for p in list(rest):
                k = next((k for k in (0, 1) if columns(p) and columns(p) <= set(sides[k].cols)), None)
                if k is not None:
                    sides[k] = Where(sides[k], p)
                    rest.remove(p)
            return Join(*sides, tuple(dict.fromkeys(on)), all_of(rest), "inner")
        if isinstance(n, Group) and not n.aggs and _is_key(n.child, set(n.keys)):
            # Rows that are distinct already.
            return Project(n.child, tuple((k, col(k)) for k in n.keys))
        return n

    return transform(rel, merge)


def _is_key(rel: Rel, names: set[str]) -> bool:
    """Whether no two rows agree on ``names``: they hold the keys of a grouping that filters and renamings have left."""
    if isinstance(rel, Where):
        return _is_key(rel.child, names)
    if isinstance(rel, Project):
        return _is_key(rel.child, {e.args[0] for o, e in rel.items if o in names and e.op == "col"})
    return isinstance(rel, Group) and set(rel.keys) <= names


def tagged_union(inputs: dict[str, Rel], keys: list[str]) -> Rel:
    """Several inputs as one: padded to a common schema, with a column ``source_tag``; group operators on ``keys`` then see all of them."""
    names = list(dict.fromkeys([*keys, *(c for r in inputs.values() for c in r.cols)]))
    out: Rel | None = None
    for tag, r in inputs.items():
        padded = Project(r, (("source_tag", wrap(tag)), *((c, col(c) if c in r.cols else wrap(None)) for c in names)))
        out = padded if out is None else Union(out, padded)
    return out


def scan_of(rel: Rel) -> Rel:
    """The one input of ``rel``."""
    found = {n for n in nodes(rel) if isinstance(n, (Scan, Opaque)) and not n.children}
    if len(found) != 1:
        raise ValueError(f"a query of one input is asked for; this has {len(found)}")
    return found.pop()


def counts(rel: Rel) -> tuple[int, int, int]:
    """Group-bys, joins and unions."""
    ns = nodes(rel)
    return tuple(sum(isinstance(n, k) for n in ns) for k in (Group, Join, Union))


def used(rel: Rel) -> set[str]:
    return {c for n in nodes(rel) if isinstance(n, Where) for c in columns(n.pred)}
