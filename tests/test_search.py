"""The search with its analyses, literals shrunk and restored, queries read from SQL, ties at run time."""

import pytest
from pyspark.sql import functions as F

from onepass import api, metrics, queries, workloads
from onepass.analysis import candidates, redundancy
from onepass.rel import from_spark
from onepass.rel.expr import col
from onepass.rel.ir import Scan, normalize
from onepass.rel.to_spark import to_spark
from onepass.synth import cegis, check, compose, literals
from onepass.udo.ir import Emit, Fold, Guarded, Pass, Program, cell, end

from conftest import SF
from test_execution import same

QUICK = check.Bound(exhaustive=500, tries=120)


def found(rel, unique=(), **switches):
    (c, *_) = candidates.find(normalize(rel))
    return compose.find(c.query, c.part, api.OptimizeOptions(unique=unique, timeout_s=60, bound=QUICK, **switches), cegis.Stats())


@pytest.mark.parametrize("name", ["w2", "w3", "w4", "w5", "w7", "w8", "w10", "w13", "w17", "w18", "w19"])
def test_search_without_deduction(name):
    w = workloads.WORKLOADS[name]
    p = found(w.rel, w.unique)
    assert p is not None and check.verify(p, w.rel, check.Bound(exhaustive=500, tries=300, seed=77), w.unique).ok


def test_without_splitting_nothing_is_found():
    assert found(workloads.WORKLOADS["w8"].rel) is not None
    (c, *_) = candidates.find(normalize(workloads.WORKLOADS["w8"].rel))
    assert compose.find(c.query, c.part, api.OptimizeOptions(timeout_s=2, bound=QUICK, split=False), cegis.Stats()) is None


@pytest.mark.parametrize("mode", ["first", "tuple"])
def test_contracted_columns_are_put_back(mode):
    r = Scan("r", ("a", "b", "c", "d", "e"))
    v = r.group(["a", "b", "c", "d"], e=("sum", "e")).having(col("e") > 4)
    q = v.join(v.group(["a", "b"], s=("sum", "e")), ["a", "b"])
    small, classes = redundancy.contract(q, r.cols, mode)
    assert sorted(classes.values()) == [("a", "b"), ("c", "d")] and set(classes) == ({"a", "c"} if mode == "first" else {"a_b", "c_d"})
    p = found(q, contraction=mode)
    assert set(p.part) == {"a", "b"} and [c for c, _ in p.sort] == ["c", "d"] and p.out == q.cols


BIG = Scan("s", ("a", "m")).group(["a"], n=("count",)).where(col("n") > 5000)


def counting(limit):
    emit = Guarded(end() & (cell(0) > limit), (Emit((("a", col("a")), ("n", cell(0)))),))
    return Program(("a",), (), (Pass((Guarded(col("a").is_null() | ~col("a").is_null(), (Fold(0, col("a").is_null() | ~col("a").is_null()),)), emit)),), ("count",), 0, ("a", "n"))


def test_large_literals_are_shrunk_and_restored():
    by = literals.shrinking(BIG)
    assert by == {5000: 2} and literals.shrinking(literals.shrink(BIG, by)) == {}
    p = counting(5000)
    assert literals.with_literals(literals.with_literals(p, by), {v: k for k, v in by.items()}) == p
    assert check.verify(p, BIG).ok
    assert not check.verify(counting(4999), BIG).ok
    never = Program(("a",), (), (Pass(()),), (), 0, ("a", "n"))
    assert not check.verify(never, BIG).ok
    two = BIG.where(col("n") < 9000)
    assert sorted(literals.shrinking(two).items()) == [(5000, 2), (9000, 3)]
    assert found(BIG) is not None


@pytest.mark.parametrize("name", ["w1", "w2", "w3", "w4", "w5", "w7", "w9", "w11", "w12", "w17", "w19", "w22"])
def test_queries_from_sql(spark, name):
    w = workloads.WORKLOADS[name]
    df = w.frame(spark, SF)
    rel = from_spark.from_sql(spark, w.sql, {w.input: df})
    q = api.optimize(rel, {w.input: df}, api.OptimizeOptions(unique=w.unique, timeout_s=20, bound=QUICK))
    assert q.outcomes[0].status == "optimised" and same(q.df, to_spark(w.rel, df))


def test_what_the_language_lacks_is_refused(spark):
    df = spark.createDataFrame([(1, 2)], "a long, b long")
    for sql in ("SELECT a, row_number() OVER (ORDER BY b) AS n FROM t", "SELECT x.a FROM t x LEFT JOIN t y ON x.a = y.b", "SELECT upper(CAST(a AS STRING)) AS u FROM t"):
        with pytest.raises(from_spark.Unsupported):
            from_spark.from_sql(spark, sql, {"t": df})


@pytest.mark.parametrize("backend", ["window", "arrow"])
def test_ties_in_unique_columns_fail_the_query(spark, backend):
    w = workloads.WORKLOADS["w1"]
    o = queries.outcome(w, True)
    rows = "u long, ts timestamp_ntz, ty string, c long"
    ok = spark.sql("SELECT 1L u, timestamp_ntz'2024-01-01' ts, 'view' ty, 1L c UNION ALL SELECT 1L, timestamp_ntz'2024-01-02', 'purchase', 2L")
    assert api.lower(o, ok, w.rel, backend, unique=w.unique).count() == 1
    with pytest.raises(Exception, match="declared unique"):
        api.lower(o, ok.union(ok), w.rel, backend, unique=w.unique).collect()
    with pytest.raises(Exception, match="declared unique"):
        api.lower(o, ok.withColumn("ts", F.lit(None).cast("timestamp_ntz")), w.rel, backend, unique=w.unique).collect()
    assert rows and api.lower(o, ok.filter(F.lit(False)), w.rel, backend, unique=w.unique).count() == 0


def test_parts_of_a_union_that_have_an_operator(spark):
    s = Scan("s", ("a", "b", "m"))
    good = s.group(["a"], x=("sum", "m"))
    bad = s.group(["a", "b"], x=("sum", "m")).join(s.group(["a", "m"], y=("count",)), ["a"]).select("a", "x")
    df = spark.createDataFrame([(1, 1, 2), (1, 2, 3), (2, 1, 4), (2, 1, 4)], "a long, b long, m long")
    off, on = (api.optimize(good.union_all(bad), df, api.OptimizeOptions(timeout_s=1, partial_split=k)) for k in (False, True))
    assert off.df is off.original and any(o.status == "optimised" for o in on.outcomes) and on.validate() == (0, 0)


def test_reused_exchanges_are_one_stage(spark):
    df = spark.range(100).selectExpr("id % 7 as a", "id as b").groupBy("a").agg(F.sum("b").alias("s"))
    twice = df.groupBy("s").count().select("count").union(df.groupBy("s").agg(F.max("a")).select("max(a)"))
    stages = metrics.stage_domination(twice)
    assert max(k for _, k in stages) == len(stages) and len(stages) == 3


def test_unsupported_expressions_and_functions():
    from onepass.rel.expr import Expr
    from onepass.rel.ir import Agg, Group

    s = Scan("s", ("a", "m"))
    assert not candidates.supported(BIG)
    assert candidates.supported(s.where(Expr("like", (col("a"), col("m"))))) == ["the operator like is not of the language"]
    assert candidates.supported(Group(s, ("a",), (Agg("x", "median", col("m")),))) == ["the function median is not of the language"]


@pytest.mark.parametrize("name", queries.FLAGS)
def test_chunks_of_a_group_are_stitched(spark, name):
    from onepass.exec import window

    w = workloads.WORKLOADS[name]
    p, df = queries.outcome(w, True).program, w.frame(spark, SF)
    want = window.lower(df, p)
    one = df.withColumn(w.rel.cols[0], F.lit(1).cast(dict(df.dtypes)[w.rel.cols[0]])).dropDuplicates([c for c, _ in p.sort])
    for rows in (df, one, df.filter(F.lit(False))):
        want = window.lower(rows, p)
        for chunks in (2, 7, 100):
            assert same(window.lower(rows, p, chunks=chunks), want)


def test_dense_segments_are_combined(spark):
    from onepass.exec import levels
    from onepass.synth.deduce import deduce

    s = Scan("s", ("a", "b", "m"))
    q = s.group(["a", "b"], x=("sum", "m")).group(["a"], n=("count",))
    dense = spark.range(4000).selectExpr("id % 5 as a", "id % 7 as b", "id as m")
    sparse = spark.range(4000).selectExpr("id % 50 as a", "id as b", "id as m")
    assert [metrics.static_exchanges(levels.lower(x, deduce(q, ("a",)))) for x in (dense, sparse)] == [2, 1]
    for x in (dense, sparse):
        assert same(levels.lower(x, deduce(q, ("a",))), to_spark(q, x))


def test_validation_on_whole_groups_of_a_sample(spark):
    w = workloads.WORKLOADS["w19"]
    q = api.optimize(w.rel, w.frame(spark, SF))
    assert q.validate(["sk", "rf"], 4, 1) == (0, 0)
    wrong = api.OptimizedQuery(q.df.withColumn("n", F.col("n") + 1), q.original, q.outcomes)
    missing, extra = wrong.validate(["sk", "rf"], 4, 1)
    assert 0 < missing == extra < q.original.count()


@pytest.mark.parametrize("x", [1, 2, 5, 0.5, 1000, "F", ""])
def test_comparisons_by_order_are_told_apart(x):
    """Inputs lie below, at and above each literal, of whatever type and size."""
    m, s = col("m"), Scan("s", ("a", "m"))
    forms = [m > x, m >= x, m < x, m <= x, m.eq(x), m.ne(x)]
    rows = [Program(("a",), (), (Pass((Guarded(f, (Emit((("a", col("a")), ("m", m))),)),)),), (), 0, ("a", "m")) for f in forms]
    for k, f in enumerate(forms):
        told = [j for j, p in enumerate(rows) if check.verify(p, s.where(f)).ok]
        # No text is below the empty one; of equalities, any other value will do.
        assert k in told and (told == [k] or x == "")


def test_regions_between_literals():
    s = Scan("s", ("a", "m"))
    three = s.where((col("m") > 10) & (col("m") < 100) | (col("m") >= 1000))
    values = check.domain(three, s.cols, ("a",)).values["m"]
    for lo, hi in ((None, 10), (10, 100), (100, 1000), (1000, None)):
        assert any((lo is None or v > lo) and (hi is None or v < hi) for v in values if v is not None)
    assert {10, 100, 1000, None} <= set(values)


@pytest.mark.parametrize("n, off, want", [("w10", "none", True), ("w11", "split", False), ("w3", "redundancy", True)])
def test_ablation_does_not_depend_on_the_clock(monkeypatch, n, off, want):
    """On a machine so slow that a second passes between two looks at the clock."""
    import itertools
    import time

    from onepass.plans import introspect

    clock = itertools.count(time.time())
    monkeypatch.setattr(time, "time", lambda: next(clock))
    assert introspect.ablated(n, off) is want
