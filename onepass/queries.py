"""The registered queries of the reference's methods, bound to the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import api, workloads
from .compose import fuse
from .exec import arrow, naive, window
from .rel.expr import col
from .rel.to_spark import to_spark
from .synth import cegis, check
from .udo.ir import Emit, Fold, Guarded, Pass, Program, Reset, SetFlag, cell, flag

Query = Callable[[SparkSession, str], DataFrame]
#: Seconds that a registered query may search before the original plan stands.
SEARCH_S = 20
#: Sized for queries that are built on every call; ``tests`` verify on larger bounds.
QUICK = check.Bound(exhaustive=2_000, tries=120)
_known: dict[tuple, api.Outcome] = {}


def outcome(w: workloads.Workload, prefer_search: bool = False) -> api.Outcome:
    """What the synthesis found for a workload; kept, as it does not depend on the data."""
    key = (w.name, prefer_search)
    if key not in _known:
        from .analysis import candidates
        from .rel.ir import normalize

        options = api.OptimizeOptions(unique=w.unique, timeout_s=SEARCH_S, configs=(cegis.SMALL,), bound=QUICK, prefer_search=prefer_search)
        (c, *_) = candidates.find(normalize(w.rel))
        _known[key] = api.synthesize(c.query, c.part, options)
    return _known[key]


def optimised(w: workloads.Workload, backend: str = "auto", prefer_search: bool = False, combine: bool | None = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o, df = outcome(w, prefer_search), w.frame(spark, sf_dir)
        return api.lower(o, df, w.rel, backend, combine, w.unique) if o.status == "optimised" else to_spark(w.rel, df)

    return run


def chunked(w: workloads.Workload, chunks: int) -> Query:
    """A flag program over ranges of its sort column, stitched."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = w.frame(spark, sf_dir)
        return window.lower(df, outcome(w, True).program, bool(w.unique), chunks).select(*w.rel.cols)

    return run


def given(w: workloads.Workload, p: Program) -> Query:
    """A program that was written by hand, once verified against its query."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        if p not in _verified:
            verdict = check.verify(p, w.rel, QUICK, w.unique)
            if not verdict.ok:
                raise AssertionError(f"refuted on {verdict.counterexample}")
            _verified.add(p)
        df = w.frame(spark, sf_dir)
        return arrow.run(df, p, to_spark(w.rel, df).schema)

    return run


_verified: set[Program] = set()


def last_view_within(limit: int) -> Program:
    """Purchases that are the first after a view at most ``limit`` earlier: one flag, and the time of the last view in a cell."""
    view, buy = col("ty").eq("view"), col("ty").eq("purchase")
    near = buy & flag(0) & (col("us") - cell(0) <= limit)
    cmds = (Guarded(view, (SetFlag(0, True), Reset(0), Fold(0, col("us")))), Guarded(near, (Emit((("u", col("u")), ("c", col("c")))),)), Guarded(buy, (SetFlag(0, False),)))
    return Program(("u",), (("us", "asc"),), (Pass(cmds),), ("max",), 1, ("u", "c"))


def original(w: workloads.Workload) -> Query:
    return lambda spark, sf_dir: to_spark(w.rel, w.frame(spark, sf_dir))


def _part(w: workloads.Workload) -> tuple[str, ...]:
    from .analysis.groupwise import groupwise

    cols = groupwise(w.rel).cols
    return tuple(c for c in workloads.COLUMNS[w.input] if c in cols)


FLAGS = ("w1", "w15", "w16", "w21")
#: Programs with cells that the search finds by itself.
SEARCHED = ("w2", "w3", "w4", "w5", "w6", "w7", "w8", "w9", "w10", "w11", "w13", "w14", "w17", "w18", "w19", "w22")
FOLDS = ("w1", "w15", "w16", "w21")
COMBINED = ("w2", "w3", "w4", "w6", "w8", "w9", "w13", "w17")


def queries() -> dict[str, Query]:
    w = workloads.WORKLOADS
    q: dict[str, Query] = {}
    for n, x in w.items():
        q[n] = optimised(x)
        q[f"{n}_original"] = original(x)
        if not x.refused and n != "w1f":
            q[f"{n}_arrow"] = optimised(x, "arrow", n in FLAGS)
    q["w1f"] = given(w["w1f"], last_view_within(3 * 86_400_000_000))
    for n in FLAGS:
        q[f"{n}_window"] = optimised(w[n], "window", True)
        q[f"{n}_chunked"] = chunked(w[n], 16)
    for n in SEARCHED:
        q[f"{n}_search"] = optimised(w[n], "arrow", True)
    for n in FOLDS:
        q[f"{n}_fold"] = optimised(w[n], "fold", True)
    for n in COMBINED:
        q[f"{n}_combined"] = optimised(w[n], combine=True)
    for n in ("w1", "w2", "w3", "w7", "w16"):
        q[f"{n}_prepartitioned"] = lambda s, d, x=w[n]: naive.run_prepartitioned(x.frame(s, d), x.rel, _part(x))
    q["w1_naive_groupwise"] = lambda s, d: naive.run_groupwise(w["w1"].frame(s, d), w["w1"].rel, ("u",))
    q["w20_quadratic"] = lambda s, d: naive.run_quadratic(w["w20"].frame(s, d), w["w20"].rel, ("ok",))
    q["w2u_merged"] = _fused_union(w["w2u"], merged=True)
    q["w2u_seq"] = _fused_union(w["w2u"], merged=False)
    q["w2j_merged"] = _fused_join(w["w2j"])
    return q


def _programs(x: workloads.Workload):
    from .analysis import split
    from .synth.deduce import deduce, to_program

    return [to_program(deduce(p, _part(x))) for p in split.nary(x.rel).parts]


def _fused_union(x: workloads.Workload, merged: bool) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = x.frame(spark, sf_dir)
        schema = to_spark(x.rel, df).schema
        return arrow.run(df, fuse.union_merged(_programs(x)) if merged else fuse.union_seq(_programs(x)), schema)

    return run


def _fused_join(x: workloads.Workload) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = x.frame(spark, sf_dir)
        return arrow.run(df, fuse.join_merged(_programs(x), x.rel.cols), to_spark(x.rel, df).schema)

    return run


def oracle_sql() -> dict[str, str]:
    sql = {}
    for n in queries():
        base = n.split("_")[0]
        sql[n] = workloads.WORKLOADS[base].oracle
    return sql
