"""What the analyses and the synthesis found for each workload, as small tables; the analyses with what they come to on the given tables."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import api, metrics, queries, workloads
from ..analysis import candidates, groupwise, redundancy, split, taint
from ..rel.expr import TRUE, Expr, all_of, any_of, conjuncts, to_column
from ..rel.ir import Group, Join, Rel, Scan, Union, Where, normalize, scan_of
from ..rel.to_spark import to_spark
from ..sources.io import local_rows
from ..synth import cegis, compose
from ..udo.ir import pretty


def _each(spark: SparkSession, schema: str, make) -> DataFrame:
    rows = [r for n, w in workloads.WORKLOADS.items() for r in make(n, w)]
    return local_rows(spark, rows, schema)


def _over_tables(s: SparkSession, d: str, schema: str, make) -> DataFrame:
    """A row for each workload, of constants and of aggregates of its table; workloads of one table share a pass over it."""
    some: dict[str, list] = {}
    for n, w in workloads.WORKLOADS.items():
        some.setdefault(w.input, []).append(F.struct(*(x if isinstance(x, Column) else F.lit(x) for x in (n, *make(w)))).cast(f"struct<{schema}>"))
    each = [workloads.PREPARED[i](s, d).agg(F.array(*rows).alias("rows")).select(F.inline("rows")) for i, rows in some.items()]
    return reduce(DataFrame.unionByName, each)


def _cells(cols) -> Column:
    """Values of these columns that are not NULL."""
    return reduce(Column.__add__, (F.count(c) for c in sorted(cols)), F.lit(0))


def scan_conditions(rel: Rel, cond: Expr = TRUE) -> list[Expr]:
    """For each scan, as often as the query has it, the condition of the selections right above it."""
    if isinstance(rel, Scan):
        return [cond]
    if isinstance(rel, Where):
        return scan_conditions(rel.child, all_of([*conjuncts(rel.pred), *conjuncts(cond)]))
    return [c for x in rel.children for c in scan_conditions(x)]


def _met(conditions: list[Expr]) -> Column:
    """Rows that meet one of the conditions at least."""
    return F.count_if(to_column(any_of(conditions)))


def groupwise_table(s: SparkSession, d: str) -> DataFrame:
    """The columns that each query can be evaluated group by group on, and how its table falls apart on them: rows, groups, rows of the largest group."""
    some: dict[tuple, list[str]] = {}
    for n, w in workloads.WORKLOADS.items():
        some.setdefault((w.input, tuple(sorted(groupwise.groupwise(w.rel).cols))), []).append(n)
    out = []
    for (i, part), names in some.items():
        sizes = workloads.PREPARED[i](s, d).groupBy(*part).agg(F.count("*").alias("n"))
        found = sizes.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_rows"), F.count("*").alias("n_groups"), F.coalesce(F.max("n"), F.lit(0)).alias("largest"))
        out.append(found.select(F.explode(F.array(*map(F.lit, names))).alias("w"), F.lit(",".join(part)).alias("part"), "n_rows", "n_groups", "largest"))
    return reduce(DataFrame.unionByName, out)


def taint_table(s: SparkSession, d: str) -> DataFrame:
    """Dead and flow-through columns of each query, and the values that its table has in them."""

    def row(w):
        c = workloads.COLUMNS[w.input]
        dead, flow = taint.dead_columns(w.rel, c), taint.flow_through(w.rel, c)
        return ",".join(sorted(dead)), ",".join(sorted(flow)), _cells(dead), _cells(flow)

    return _over_tables(s, d, "w string, dead string, flow_through string, dead_cells long, flow_cells long", row)


def redundant_table(s: SparkSession, d: str) -> DataFrame:
    """Classes of columns that each query only uses together, and the values in its table that contraction leaves out."""

    def row(w):
        small, _ = redundancy.contract(w.rel, workloads.COLUMNS[w.input])
        gone = set(workloads.COLUMNS[w.input]) - set(scan_of(small).cols)
        return ";".join(sorted(",".join(sorted(c)) for c in redundancy.redundant(w.rel).classes if len(c) > 1)), _cells(gone)

    return _over_tables(s, d, "w string, classes string, spared_cells long", row)


def split_table(s: SparkSession, d: str) -> DataFrame:
    """The combiner at the top of each query, its parts, and for each part the rows of the table that pass the selections next to its scans."""

    def row(w):
        found = split.nary(w.rel)
        return found.kind, len(found.parts), F.concat_ws(",", *(_met(scan_conditions(p)).cast("string") for p in found.parts))

    return _over_tables(s, d, "w string, kind string, parts int, part_rows string", row)


def dominance_table(s: SparkSession, d: str) -> DataFrame:
    """Operators of each query, stages of its plan, how many of these the most dominating one dominates; rows that all its scans give on its table."""

    def row(w):
        c = candidates.operator_counts(w.rel)
        ((_, stages, most, many),) = metrics.population({w.name: to_spark(w.rel, w.frame(s, d))})
        return c["group_by"], c["join"], c["union"], stages, most, many, reduce(Column.__add__, (_met([x]) for x in scan_conditions(w.rel)))

    return _over_tables(s, d, "w string, group_by int, joins int, unions int, stages int, dominated int, long_tail boolean, scanned long", row)


def domination_table(s: SparkSession, d: str) -> DataFrame:
    """For the input of each query, how many of its operators (groupings, joins, unions) that input dominates, whether one operator can replace them all, and the rows of its table that some scan of the query lets through."""

    def row(w):
        rel = normalize(w.rel)
        found = candidates.find(rel)
        below = candidates.dominated_by(rel, scan_of(rel))
        return sum(isinstance(x, (Group, Join, Union)) for x in below), len(found), ",".join(sorted(found[0].part)) if found else "", _met(scan_conditions(rel))

    return _over_tables(s, d, "w string, dominated int, candidates int, part string, reached long", row)


def ablated(n: str, off: str) -> bool:
    """Whether the search finds a program of a workload with one analysis off, within ``ABLATION_TURNS`` turns and whatever time they take."""
    w = workloads.WORKLOADS[n]
    (c, *_) = candidates.find(normalize(w.rel))
    options = api.OptimizeOptions(unique=w.unique, timeout_s=math.inf, turns=ABLATION_TURNS, bound=queries.QUICK, **({} if off == "none" else {off: False}))
    return compose.find(c.query, c.part, options, cegis.Stats()) is not None


def ablation_table(s: SparkSession, d: str) -> DataFrame:
    """Which analyses the search needs: whether it finds a program with one of them off; a task a search."""
    some = [(n, off) for n in ABLATED for off in ("none", "split", "taint", "redundancy") if off in ("none", "split") or n in ("w3", "w13")]
    out = s.sparkContext.parallelize(some, len(some)).map(lambda x: (*x, ablated(*x))).collect()
    return local_rows(s, out, "w string, off string, found boolean")


#: Unions and joins of more than two parts, and queries with classes of redundant columns; turns that each search may take, of
#: which those that find a program need 289 at most.  A limit in seconds made the result depend on the machine.
ABLATED, ABLATION_TURNS = ("w2", "w4", "w5", "w8", "w9", "w10", "w11", "w3", "w13"), 500


def programs(s: SparkSession, d: str) -> DataFrame:
    def rows(n, w):
        o = queries.outcome(w)
        return [(n, o.status, o.via, o.reason, pretty(o.program) if o.program else "")]

    return _each(s, "w string, status string, via string, reason string, program string", rows)


def measures(s: SparkSession, d: str) -> DataFrame:
    def rows(n, w):
        o = queries.outcome(w)
        m = o.measures()
        return [(n, o.status, o.via, m["loops"], m["space"], m["sort_columns"])]

    return _each(s, "w string, status string, via string, loops int, space string, sort_columns int", rows)


def efforts(s: SparkSession, d: str) -> DataFrame:
    """What the derivation or search cost, which differs from run to run, and the length of the programs."""

    def rows(n, w):
        o = queries.outcome(w)
        return [(n, o.analyses, o.measures()["loc"], float(o.search_s), o.tried, o.counterexamples, o.checked)]

    return _each(s, "w string, analyses string, loc int, search_s double, tried int, counterexamples int, checked int", rows)


QUERIES = {
    "an_groupwise": groupwise_table, "an_taint": taint_table, "an_redundant": redundant_table, "an_split": split_table, "an_dominance": dominance_table, "an_candidates": domination_table,
    "opo_explain": programs, "opo_metrics": measures, "opo_effort": efforts, "opo_ablation": ablation_table,
}


def _values(text: str, columns: str, types: tuple[str, ...]) -> str:
    """A table of literal rows, a line each, with fields between bars."""
    rows = [[x.strip() for x in line.split("|")] for line in text.strip().splitlines()]
    cells = ["(" + ", ".join("NULL" if x == "-" else f"CAST('{x}' AS {t})" for x, t in zip(r, types)) + ")" for r in rows]
    return f"SELECT * FROM (VALUES {', '.join(cells)}) t({columns})"


# Fixed values, recorded from a run so that a later change shows; the worked examples in the tests are the check of the rules
# themselves.  Of each workload: the columns that it can be partitioned on, dead columns, flow-through columns, classes of
# redundant columns, the combiner at the top, its parts.
ANALYSES = """
w1 | u | | c | | single | 1
w2 | rf,sk | ln,ls,ok,sd | | ls,ok,sd;rf,sk | union | 5
w2a | rf,sk | d,ln,ls,ok,p,sd,t | | ls,ok,sd;rf,sk | single | 1
w2u | rf,sk | d,ln,ls,ok,sd,t | | ls,ok,sd;rf,sk | union | 2
w2j | rf,sk | d,ln,ls,ok,sd,t | | ls,ok,sd;rf,sk | join | 2
w3 | pk,rf | d,ln,ok,p,sd,t | | d,ln,ok,p,sd,t;ls,sk;pk,rf | join | 2
w3c | pk | d,ln,ls,ok,p,rf,sd,t | | d,ln,ls,ok,p,rf,sd,t | join | 2
w4 | rf,sk | ln,ok,p,sd,t | | ln,ok,p,sd,t;ls,pk;rf,sk | union | 3
w5 | u | | | | join | 5
w6 | rf,sk | d,ln,ls,ok,p,sd,t | | d,ln,ls,ok,p,sd,t;rf,sk | single | 1
w7 | ck | pr,st | ok | pr,st | single | 1
w8 | ok | d,ln,ls,p,pk,rf,sd,t | | d,ln,ls,p,pk,rf,sd,t | union | 3
w9 | pk | ln,ok | | ln,ok | join | 7
w10 | u | ts | | | union | 8
w11 | ok | d,ln,pk,sd,sk,t | | d,ln,pk,sd,sk,t | union | 3
w12 | ck | tp | ok | | single | 1
w13 | ok | d,ln,p,pk,rf,sd,t | | d,ln,p,pk,rf,sd,t;ls,sk | join | 2
w14 | u | ts | | | union | 3
w15 | u | | c | | single | 1
w16 | u | | c | | single | 1
w17 | pk | d,ln,ls,ok,q,rf,sd,t | | d,ln,ls,ok,q,rf,sd,t | single | 1
w18 | ck | | ok,pr,st,tp | ok,pr,st,tp | single | 1
w19 | rf,sk | ln,ls,ok,p,pk,sd,t | | ln,ls,ok,p,pk,sd,t;rf,sk | join | 2
w20 | ok | d,ln,ls,pk,sd,t | | d,ln,ls,pk,sd,t | join | 2
w1f | u | seg,ts | c | seg,ts | single | 1
w21 | conv_id | | | | single | 1
w22 | lang,source | | | lang,source | union | 3
"""
# Recorded likewise: status, way, loops, space and sort columns of what stands for each workload.
MEASURES = """
w1 | optimised | search | 1 | const 2 | 1
w2 | optimised | deduce | 1 | const 17 | 1
w2a | optimised | deduce | 1 | const 4 | 1
w2u | optimised | deduce | 1 | const 6 | 1
w2j | optimised | deduce | 1 | const 6 | 1
w3 | optimised | deduce | 2 | n + 5 | 2
w3c | optimised | deduce | 2 | n + 4 | 1
w4 | optimised | deduce | 1 | const 9 | 2
w5 | optimised | deduce | 1 | const 11 | 1
w6 | optimised | deduce | 1 | const 5 | 1
w7 | optimised | deduce | 2 | n + 3 | 0
w8 | optimised | deduce | 1 | const 8 | 1
w9 | optimised | deduce | 1 | const 15 | 1
w10 | optimised | deduce | 1 | const 14 | 0
w11 | optimised | deduce | 1 | const 6 | 0
w12 | optimised | deduce | 2 | n + 4 | 1
w13 | optimised | deduce | 2 | n + 4 | 2
w14 | optimised | deduce | 1 | const 2 | 0
w15 | optimised | deduce | 2 | n + 3 | 0
w16 | optimised | deduce | 2 | n + 3 | 0
w17 | optimised | deduce | 2 | n + 3 | 1
w18 | optimised | deduce | 2 | n + 2 | 0
w19 | optimised | deduce | 1 | const 4 | 0
w20 | fallback | | - | - | -
w1f | fallback | | - | - | -
w21 | optimised | search | 1 | const 2 | 1
w22 | optimised | deduce | 1 | const 7 | 0
"""
_FIELDS = [[x.strip() for x in line.split("|")] for line in ANALYSES.strip().splitlines()]


def _picked(*at: int) -> str:
    return "\n".join(" | ".join(r[k] for k in at) for r in _FIELDS)


def _views_sql() -> str:
    return "WITH " + ", ".join(f"{i} AS ({v})" for i, v in workloads.VIEWS_SQL.items()) + " "


def _measured(make) -> str:
    """SQL of a row for each workload: literals of the analyses, with aggregates of its table."""
    return _views_sql() + " UNION ALL ".join(f"SELECT '{r[0]}' AS w, {make(*r)} FROM {workloads.WORKLOADS[r[0]].input}" for r in _FIELDS)


def _cells_sql(names) -> str:
    return "CAST(" + " + ".join(["0 * count(*)", *(f"count({c})" for c in names)]) + " AS BIGINT)"


def _groupwise_sql() -> str:
    some: dict[tuple[str, str], list[str]] = {}
    for n, part, *_ in _FIELDS:
        some.setdefault((workloads.WORKLOADS[n].input, part), []).append(n)

    def one(i: str, part: str, names: list[str]) -> str:
        return f"SELECT unnest({names}) AS w, '{part}' AS part, CAST(coalesce(sum(n), 0) AS BIGINT) AS n_rows, count(*) AS n_groups, coalesce(max(n), 0) AS largest FROM (SELECT count(*) AS n FROM {i} GROUP BY {part})"

    return _views_sql() + " UNION ALL ".join(one(*k, names) for k, names in some.items())


def _spared_sql(n: str, classes: str) -> str:
    """Of each class all but the column that comes first in the table."""
    order = workloads.COLUMNS[workloads.WORKLOADS[n].input]
    return _cells_sql(c for k in classes.split(";") if k for c in sorted(k.split(","), key=order.index)[1:])


# Of each workload: how many of its operators its input dominates, its candidates, what the first is partitioned on; then for each
# part of it the rows of the table that pass the selections next to the part's scans, written down from the queries.
READS = """
w1 | 3 | 1 | u | ty IN ('view', 'purchase')
w2 | 10 | 1 | rf,sk | true ; true ; true ; true ; true
w2a | 2 | 1 | rf,sk | true
w2u | 4 | 1 | rf,sk | true ; true
w2j | 4 | 1 | rf,sk | true ; true
w3 | 3 | 1 | pk,rf | true ; true
w3c | 3 | 1 | pk | true ; true
w4 | 6 | 1 | rf,sk | true ; true ; true
w5 | 10 | 1 | u | ty = 'view' ; ty = 'purchase' ; ty = 'click' ; ty = 'signup' ; c > 5000
w6 | 2 | 1 | rf,sk | true
w7 | 4 | 1 | ck | true
w8 | 6 | 1 | ok | true ; true ; true
w9 | 14 | 1 | pk | rf = 'R' ; rf = 'A' ; rf = 'N' ; ls = 'O' ; ls = 'F' ; q > 25 ; t > 2
w10 | 15 | 1 | u | ty = 'view' ; ty = 'click' ; ty = 'purchase' ; ty = 'error' ; ty = 'signup' ; c > 20000 ; c <= 1000 ; c > 15000
w11 | 5 | 1 | ok | true ; rf = 'R' ; ls = 'F'
w12 | 5 | 1 | ck | true
w13 | 3 | 1 | ok | true ; true
w14 | 3 | 1 | u | true ; ty = 'error' AND c > 20000 ; ty = 'purchase' AND c > 20000
w15 | 2 | 1 | u | ty = 'view'
w16 | 2 | 1 | u | true
w17 | 3 | 1 | pk | true
w18 | 2 | 1 | ck | true
w19 | 3 | 1 | rf,sk | true ; d > 5
w20 | 3 | 1 | ok | true ; true
w1f | 3 | 1 | u | ty IN ('view', 'purchase')
w21 | 3 | 1 | conv_id | role IN ('user', 'assistant')
w22 | 5 | 1 | lang,source | quality = 1 ; toxic = 1 ; quality = 0
"""
_READS = {r[0]: r[1:] for r in ([x.strip() for x in line.split("|")] for line in READS.strip().splitlines())}


def _parts_sql(n: str) -> list[str]:
    return [x.strip() for x in _READS[n][3].split(";")]


def _split_sql(n: str, kind: str, parts: str) -> str:
    read = ", ".join(f"count(*) FILTER (WHERE {x})" for x in _parts_sql(n))
    return f"'{kind}' AS kind, CAST({parts} AS INTEGER) AS parts, concat_ws(',', {read}) AS part_rows"


def _candidates_sql(n: str) -> str:
    dominated, found, part, _ = _READS[n]
    some = " OR ".join(f"({x})" for x in _parts_sql(n))
    return f"CAST({dominated} AS INTEGER) AS dominated, CAST({found} AS INTEGER) AS candidates, '{part}' AS part, count(*) FILTER (WHERE {some}) AS reached"


_FOUND = "\n".join(f"{n} | {off} | {'false' if off == 'split' and n not in ('w3', 'w13') else 'true'}" for n in ABLATED for off in ("none", "split", "taint", "redundancy") if off in ("none", "split") or n in ("w3", "w13"))
#: Results that must come out so: literal values, and aggregates of the tables.
ORACLES = {
    "an_groupwise": _groupwise_sql(),
    "an_taint": _measured(lambda n, _, dead, flow, *more: f"'{dead}' AS dead, '{flow}' AS flow_through, {_cells_sql(c for c in dead.split(',') if c)} AS dead_cells, {_cells_sql(c for c in flow.split(',') if c)} AS flow_cells"),
    "an_redundant": _measured(lambda n, *r: f"'{r[3]}' AS classes, {_spared_sql(n, r[3])} AS spared_cells"),
    "an_split": _measured(lambda n, *r: _split_sql(n, r[4], r[5])),
    "an_candidates": _measured(lambda n, *r: _candidates_sql(n)),
    "opo_metrics": _values(MEASURES, "w, status, via, loops, space, sort_columns", ("VARCHAR", "VARCHAR", "VARCHAR", "INTEGER", "VARCHAR", "INTEGER")),
    "opo_ablation": _values(_FOUND, "w, off, found", ("VARCHAR", "VARCHAR", "BOOLEAN")),
}
