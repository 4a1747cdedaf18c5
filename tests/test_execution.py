"""Backends against the original and each other, plan shapes, and the entry points."""

import pytest

import __spark_entry__
from onepass import api, metrics, queries, workloads
from onepass.exec import levels, naive, window
from onepass.rel.expr import col
from onepass.rel.ir import Scan
from onepass.rel.to_spark import to_spark
from onepass.synth.deduce import deduce

from conftest import SF


def same(a, b) -> bool:
    return sorted(map(str, a.collect())) == sorted(map(str, b.collect()))


@pytest.mark.parametrize("name", ["w1", "w2", "w3", "w5", "w9", "w12", "w14", "w15", "w16", "w18", "w19", "w22"])
def test_optimised_equals_original(spark, name):
    w = workloads.WORKLOADS[name]
    want = to_spark(w.rel, w.frame(spark, SF))
    for q in (queries.optimised(w), queries.optimised(w, "arrow")):
        got = q(spark, SF)
        assert got.columns == want.columns and got.dtypes == want.dtypes and same(got, want)


@pytest.mark.parametrize("name", ["w2", "w3", "w4", "w5", "w8", "w9", "w10", "w11", "w13", "w17", "w19"])
def test_one_exchange_and_one_scan(spark, name):
    w = workloads.WORKLOADS[name]
    df = queries.optimised(w)(spark, SF)
    assert metrics.static_exchanges(df) == 1 and metrics.static_scans(df) == 1


@pytest.mark.parametrize("name", queries.FLAGS)
def test_flag_programs_by_window_and_fold(spark, name):
    w = workloads.WORKLOADS[name]
    o = queries.outcome(w, True)
    assert o.via == "search" and window.fits(o.program)
    df = w.frame(spark, SF)
    want = to_spark(w.rel, df)
    assert same(window.lower(df, o.program), want) and same(api.lower(o, df, w.rel, "fold"), want)
    assert metrics.static_exchanges(window.lower(df, o.program)) == 1


def test_arrow_plan_is_exchange_sort_map(spark):
    w = workloads.WORKLOADS["w1"]
    df = api.lower(queries.outcome(w), w.frame(spark, SF), w.rel, "arrow")
    text = metrics.plan_text(df)
    assert metrics.static_exchanges(df) == 1 and text.index("MapInArrow") < text.index("Sort") < text.index("Exchange")


def test_refusal_keeps_the_original(spark):
    w = workloads.WORKLOADS["w20"]
    q = api.optimize(w.rel, w.frame(spark, SF), api.OptimizeOptions(timeout_s=2))
    assert q.outcomes[0].status == "fallback" and q.outcomes[0].reason and q.df is q.original
    assert same(naive.run_quadratic(w.frame(spark, SF), w.rel, ("ok",)), q.original)


def test_optimize_replaces_a_part_of_a_query(spark):
    w = workloads.WORKLOADS["w19"]
    top = w.rel.group(["n"], k=("count",))
    q = api.optimize(top, w.frame(spark, SF))
    assert any(o.status == "optimised" for o in q.outcomes) and q.validate() == (0, 0)


def test_baselines(spark):
    w = workloads.WORKLOADS["w1"]
    want = to_spark(w.rel, w.frame(spark, SF))
    assert same(naive.run_groupwise(w.frame(spark, SF), w.rel, ("u",)), want)
    assert same(naive.run_prepartitioned(w.frame(spark, SF), w.rel, ("u",)), want)


def test_nulls_ties_and_empty_tables(spark):
    s = Scan("s", ("a", "b", "m"))
    q = s.group(["a", "b"], x=("sum", "m")).where(col("x") > 1).group(["a"], n=("count",), top=("max", "x"))
    rows = [(1, 1, 2), (1, None, 5), (None, 2, 7), (None, 2, None), (2, 1, None), (1, 1, 2)]
    for data in (rows, []):
        df = spark.createDataFrame(data, "a long, b long, m long")
        for combine in (False, True):
            assert same(levels.lower(df, deduce(q, ("a",)), combine), to_spark(q, df))


def test_entry_and_registry(spark):
    assert __spark_entry__.entry(spark).count() > 0
    q, o = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(o) <= set(q) and len(q) > 200
