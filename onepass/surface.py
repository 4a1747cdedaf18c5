"""The operators around the methods, as registered queries with their SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.columns import group_sample, micros
from .operators import aggregates, joins
from .rel.expr import col
from .rel.ir import Scan, tagged_union
from .rel.to_spark import to_spark
from .sources import io
from .streaming import stream
from .workloads import VIEWS_SQL, ev, li, orders

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _sql(text: str) -> str:
    """SQL over the tables and the views ev, li and o."""
    return "WITH " + ", ".join(f"{v} AS ({VIEWS_SQL[v]})" for v in ("ev", "li", "o")) + " " + text


def entry(name: str, sql: str | None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = _sql(sql)
        return f

    return add


def _simple(name: str, source, make: Callable[[DataFrame], DataFrame], sql: str | None) -> None:
    """An entry that is one expression over one prepared input."""
    read = source if callable(source) else lambda s, d: io.read(s, d, source)
    entry(name, sql)(lambda s, d: make(read(s, d)))


def _joined(name: str, make, sql: str | None) -> None:
    """An entry over orders and customers."""
    entry(name, sql)(lambda s, d: make(orders(s, d), io.read(s, d, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"])))


# Sources and sinks.
entry("scan_parquet", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")(lambda s, d: io.read(s, d, "lineitem", ["l_orderkey", "l_quantity"], F.col("l_quantity") > 45))


def _copied(fmt: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        df = io.read(s, d, "orders", ["o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority"])
        path = io.scratch(s, f"orders-{fmt}")
        io.write_as(df, path, fmt)
        return io.read_as(s, path, fmt, df.schema)

    return run


for _f in ("csv", "json", "orc"):
    entry(f"scan_{_f}", "SELECT o_orderkey, o_custkey, o_orderstatus, o_orderpriority FROM orders")(_copied(_f))


_every_table = " UNION ALL ".join(f"SELECT '{t}' AS t, count(*) AS n FROM {t}" for t in io.TABLES)


@entry("scan_view", _every_table)
def _scan_view(s, d):
    io.register(s, d)
    return s.sql(_every_table)


def _event_files(s, d, n):
    """The events as a stream of ``n`` files, which a file source needs in a folder."""
    e = io.read(s, d, "events", ["event_id", "user_id", "event_type"])
    path = io.scratch(s, "events")
    io.write(e.repartition(n), path)
    return io.read_stream(s, path, e.schema)


@entry("stream_files", "SELECT event_id, user_id, event_type FROM events")
def _stream_files(s, d):
    return stream.finish(s, _event_files(s, d, 4)).drop("__batch")


@entry("stream_rate", "SELECT CAST(range AS BIGINT) AS value FROM range(40)")
def _stream_rate(s, d):
    """Rows of the rate source, which counts from 0: as many micro-batches as give the first 40 values."""
    return stream.first_rows(s, io.rate_stream(s, 20, 2), 40)


@entry("sink_memory", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _sink_memory(s, d):
    return io.memory(s, _event_files(s, d, 2).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


def _bucketed(s, d, table):
    df = ev(s, d)
    s.sql(f"DROP TABLE IF EXISTS {table}")
    io.write_bucketed(df, table, ["u"], ["ts"], 8)
    return io.read_bucketed(s, table)


entry("scan_bucketed", "SELECT u, CAST(sum(c) AS BIGINT) AS c FROM ev GROUP BY u")(lambda s, d: _bucketed(s, d, "onepass_scan_bucketed").groupBy("u").agg(F.sum("c").alias("c")))
entry("write_bucketed", "SELECT u, ts, ty, c FROM ev")(lambda s, d: _bucketed(s, d, "onepass_write_bucketed").select("u", "ts", "ty", "c"))


@entry("write_parquet", "SELECT ok, q FROM li WHERE rf = 'R'")
def _write_parquet(s, d):
    path = io.scratch(s, "li")
    io.write(li(s, d).filter("rf = 'R'").select("ok", "q"), path)
    return s.read.parquet(path)


@entry("write_partitioned", "SELECT ok, q, rf FROM li WHERE rf = 'A'")
def _write_partitioned(s, d):
    path = io.scratch(s, "li-by-rf")
    io.write(li(s, d).select("ok", "q", "rf"), path, ["rf"])
    return s.read.parquet(path).filter("rf = 'A'").select("ok", "q", F.col("rf").cast("string").alias("rf"))


@entry("sink_noop", "SELECT count(*) AS n FROM li")
def _noop(s, d):
    df = li(s, d)
    io.run(df.select("ok"))
    return df.agg(F.count("*").alias("n"))


# Projection and filter.
_simple("project", li, lambda x: x.select("ok", "q"), "SELECT ok, q FROM li")
_simple("derive", li, lambda x: x.select("ok", (F.col("q") * F.col("p")).alias("v")), "SELECT ok, q * p AS v FROM li")
_simple("rename", li, lambda x: x.select("ok", "q").withColumnsRenamed({"q": "quantity"}), "SELECT ok, q AS quantity FROM li")
_simple("cast", li, lambda x: x.select("ok", F.col("q").cast("string").alias("q"), F.col("sd").cast("date").alias("sd")), "SELECT ok, CAST(q AS VARCHAR) AS q, CAST(sd AS DATE) AS sd FROM li")
_simple("case_when", li, lambda x: x.select("ok", F.when(F.col("q") > 25, "big").when(F.col("q") > 10, "mid").otherwise("small").alias("k")), "SELECT ok, CASE WHEN q > 25 THEN 'big' WHEN q > 10 THEN 'mid' ELSE 'small' END AS k FROM li")
_simple("coalesce", li, lambda x: x.select("ok", F.coalesce(F.when(F.col("q") > 25, F.col("q")), F.lit(0).cast("bigint")).alias("q")), "SELECT ok, coalesce(CASE WHEN q > 25 THEN q END, 0) AS q FROM li")
for _n, _p, _w in (
    ("filter_cmp", "q > 25 and p < 3000000", "q > 25 AND p < 3000000"),
    ("filter_between", "q between 10 and 12", "q BETWEEN 10 AND 12"),
    ("filter_in", "rf in ('A', 'R')", "rf IN ('A', 'R')"),
    ("filter_null", "nullif(rf, 'A') is null", "nullif(rf, 'A') IS NULL"),
    ("filter_nullsafe_eq", "nullif(rf, 'A') <=> null", "nullif(rf, 'A') IS NOT DISTINCT FROM NULL"),
    ("filter_bool", "not (q > 25 or ls = 'F')", "NOT (q > 25 OR ls = 'F')"),
):
    _simple(_n, li, lambda x, p=_p: x.filter(p).select("ok", "q", "rf"), f"SELECT ok, q, rf FROM li WHERE {_w}")
_simple("filter_like", "part", lambda x: x.filter(F.col("p_type").like("%E%")).select("p_partkey", "p_type"), "SELECT p_partkey, p_type FROM part WHERE p_type LIKE '%E%'")

# Joins.
_on = "ck = c_custkey"
for _h, _q in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("right", "RIGHT JOIN"), ("full", "FULL JOIN")):
    _joined(f"join_{_h}", lambda o, c, h=_h: o.join(c, F.expr(_on), h).select("ok", "ck", "c_custkey"), f"SELECT ok, ck, c_custkey FROM o {_q} customer ON ck = c_custkey")
_joined("join_semi", lambda o, c: c.join(o.filter("st = 'F'"), F.expr(_on), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM o WHERE ck = c_custkey AND st = 'F')")
_joined("join_anti", lambda o, c: c.join(o.filter("st = 'F'"), F.expr(_on), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM o WHERE ck = c_custkey AND st = 'F')")


@entry("join_null_aware_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT ck FROM o WHERE st = 'F' AND ck IS NOT NULL)")
def _null_anti(s, d):
    io.register(s, d, ["customer"])
    orders(s, d).createOrReplaceTempView("o_view")
    return s.sql("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT ck FROM o_view WHERE st = 'F' AND ck IS NOT NULL)")


for _n, _h in (("join_broadcast", "broadcast"), ("join_shuffle_hash", "shuffle_hash"), ("join_sort_merge", "merge"), ("join_nested_loop", "shuffle_replicate_nl")):
    entry(_n, "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")(lambda s, d, h=_h: joins.hinted(io.read(s, d, "nation"), io.read(s, d, "region"), F.expr("n_regionkey = r_regionkey"), h).select("n_name", "r_name"))
entry("join_cross", "SELECT n_name, r_name FROM nation, region")(lambda s, d: io.read(s, d, "nation").crossJoin(io.read(s, d, "region")).select("n_name", "r_name"))
entry("join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")(lambda s, d: (lambda n: n.alias("x").join(n.alias("y"), F.expr("x.n_regionkey = y.n_regionkey and x.n_nationkey < y.n_nationkey")).select(F.col("x.n_name").alias("a"), F.col("y.n_name").alias("b")))(io.read(s, d, "nation")))
entry("join_natural_multiway", "SELECT r_name, count(*) AS n FROM region JOIN nation ON n_regionkey = r_regionkey JOIN supplier ON s_nationkey = n_nationkey GROUP BY 1")(lambda s, d: io.read(s, d, "supplier").join(io.read(s, d, "nation"), F.expr("s_nationkey = n_nationkey")).join(io.read(s, d, "region"), F.expr("n_regionkey = r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n")))
entry("join_theta", "SELECT a.s_suppkey AS a, b.n_nationkey AS b FROM supplier a JOIN nation b ON a.s_nationkey > b.n_nationkey")(lambda s, d: io.read(s, d, "supplier").join(io.read(s, d, "nation"), F.expr("s_nationkey > n_nationkey")).select(F.col("s_suppkey").alias("a"), F.col("n_nationkey").alias("b")))


def _timed(s, d, ty):
    return ev(s, d).filter(F.col("ty") == ty).select("u", micros("ts").alias("us"), "c")


_DAY = 86_400_000_000
_T = "a AS (SELECT u, epoch_us(ts) AS us, c FROM ev WHERE ty = '{}'), b AS (SELECT u, epoch_us(ts) AS us, c FROM ev WHERE ty = '{}')"


def _timed_sql(body: str) -> str:
    return ", " + _T.format("view", "purchase") + " " + body


def _entry_timed(name: str, body: str):
    def add(f):
        QUERIES[name] = f
        ORACLES[name] = _sql("§").replace(" §", _timed_sql(body))
        return f

    return add


_entry_timed("join_band", f"SELECT a.u, a.us, b.us AS pus FROM a JOIN b ON a.u = b.u AND b.us - a.us BETWEEN 0 AND {2 * _DAY}")(lambda s, d: joins.band(_timed(s, d, "view").select("u", "us"), _timed(s, d, "purchase").select("u", F.col("us").alias("pus")), "u", "us", "pus", 0, 2 * _DAY).select("u", "us", "pus"))
_entry_timed("join_interval", f"SELECT b.u, b.us, a.us AS lo FROM b JOIN a ON a.u = b.u AND b.us BETWEEN a.us AND a.us + {_DAY}")(lambda s, d: joins.interval(_timed(s, d, "purchase").select("u", "us"), _timed(s, d, "view").select("u", F.col("us").alias("lo"), (F.col("us") + _DAY).alias("hi")), "u", "us", "lo", "hi", _DAY).select("u", "us", "lo"))
_entry_timed("join_asof_backward", "SELECT b.u, b.us, a.c AS c_asof FROM b ASOF LEFT JOIN a ON b.u = a.u AND b.us >= a.us")(lambda s, d: joins.asof(_timed(s, d, "purchase").select("u", "us"), _timed(s, d, "view"), "u", "us", "c"))
_entry_timed("join_asof_forward", "SELECT b.u, b.us, a.c AS c_asof FROM b ASOF LEFT JOIN a ON b.u = a.u AND b.us <= a.us")(lambda s, d: joins.asof(_timed(s, d, "purchase").select("u", "us"), _timed(s, d, "view"), "u", "us", "c", "forward"))
_entry_timed("join_asof_tolerance", f"SELECT b.u, b.us, CASE WHEN b.us - a.us <= {_DAY} THEN a.c END AS c_asof FROM b ASOF LEFT JOIN a ON b.u = a.u AND b.us >= a.us")(lambda s, d: joins.asof(_timed(s, d, "purchase").select("u", "us"), _timed(s, d, "view"), "u", "us", "c", tolerance=_DAY))
_joined("join_lateral_topk", lambda o, c: joins.lateral_top(c, o, "c_custkey", "ck", [F.col("tp").desc(), F.col("ok")], 2).select("ck", "ok", "tp"), "SELECT ck, ok, tp FROM customer, LATERAL (SELECT * FROM o WHERE ck = c_custkey ORDER BY tp DESC, ok LIMIT 2)")

# Aggregation.
for _n, _e, _q in (
    ("agg_sum", lambda: F.sum("q"), "CAST(sum(q) AS BIGINT)"),
    ("agg_count", lambda: F.count("*"), "count(*)"),
    ("agg_min", lambda: F.min("p"), "min(p)"),
    ("agg_max", lambda: F.max("p"), "max(p)"),
    ("agg_avg", lambda: F.sum("q").cast("double") / F.count("q"), "CAST(sum(q) AS DOUBLE) / count(q)"),
    ("agg_stddev", lambda: F.round(F.stddev_samp("q"), 6), "round(stddev_samp(q), 6)"),
    ("agg_bool", lambda: F.bool_and(F.col("q") > 0) & F.bool_or(F.col("q") > 49), "bool_and(q > 0) AND bool_or(q > 49)"),
    ("agg_count_if", lambda: F.count_if(F.col("q") > 25), "count(*) FILTER (WHERE q > 25)"),
    ("agg_count_distinct", lambda: F.count_distinct("pk"), "count(DISTINCT pk)"),
    ("agg_sum_distinct", lambda: F.sum_distinct("q"), "CAST(sum(DISTINCT q) AS BIGINT)"),
    ("agg_percentile_exact", lambda: F.percentile("q", 0.5), "quantile_cont(q, 0.5)"),
    ("agg_collect_sorted", lambda: F.array_sort(F.collect_set("ln")), "list_sort(list(DISTINCT ln))"),
    ("agg_argmin", lambda: F.min_by("ok", F.struct("p", "ok", "ln")), "arg_min(ok, (p, ok, ln))"),
    ("agg_argmax", lambda: F.max_by("ok", F.struct("p", "ok", "ln")), "arg_max(ok, (p, ok, ln))"),
):
    _simple(_n, li, lambda x, e=_e: x.groupBy("sk").agg(e().alias("v")), f"SELECT sk, {_q} AS v FROM li GROUP BY sk")
_simple("agg_mode", ev, lambda x: x.groupBy("u", "ty").agg(F.count("*").alias("n")).groupBy("u").agg(F.max_by("ty", F.struct("n", "ty")).alias("v")), "SELECT u, arg_max(ty, (n, ty)) AS v FROM (SELECT u, ty, count(*) AS n FROM ev GROUP BY 1, 2) GROUP BY u")
_simple("agg_global", li, lambda x: x.agg(F.count("*").alias("n"), F.sum("q").alias("s")), "SELECT count(*) AS n, CAST(sum(q) AS BIGINT) AS s FROM li")
_simple("agg_empty_input", li, lambda x: x.filter("q < 0").agg(F.count("*").alias("n"), F.sum("q").alias("s")), "SELECT count(*) AS n, CAST(sum(q) AS BIGINT) AS s FROM li WHERE q < 0")
_simple("agg_filtered", ev, lambda x: x.groupBy("u").agg(F.sum(F.when(F.col("ty") == "purchase", F.col("c"))).alias("s")), "SELECT u, CAST(sum(c) FILTER (WHERE ty = 'purchase') AS BIGINT) AS s FROM ev GROUP BY u")
_simple("agg_having", ev, lambda x: x.groupBy("u").agg(F.count("*").alias("n")).filter("n > 60"), "SELECT u, count(*) AS n FROM ev GROUP BY u HAVING count(*) > 60")
_simple("agg_distinct_rows", li, lambda x: x.select("sk", "rf").distinct(), "SELECT DISTINCT sk, rf FROM li")
_simple("agg_approx_distinct", li, lambda x: x.groupBy("sk").agg(F.approx_count_distinct("pk").alias("v")), None)
_simple("agg_percentile_approx", li, lambda x: x.groupBy("sk").agg(F.percentile_approx("q", 0.5).alias("v")), None)


def _two() -> dict:
    return dict(part=["sk"], by=["pk"], inner={"m": F.sum("q")}, outer={"n": F.count("*"), "top": F.max("m")})


_two_sql = "SELECT sk, count(*) AS n, max(m) AS top FROM (SELECT sk, pk, CAST(sum(q) AS BIGINT) AS m FROM li GROUP BY 1, 2) GROUP BY sk"
_simple("agg_partial_final", li, lambda x: aggregates.two_level(x, combine=True, **_two()), _two_sql)
_simple("agg_two_level_same_shuffle", li, lambda x: aggregates.two_level(x, **_two()), _two_sql)
_simple("agg_salted", li, lambda x: aggregates.salted_sum(x, "rf", "q"), "SELECT rf, CAST(sum(q) AS BIGINT) AS sum_q FROM li GROUP BY rf")
_simple("agg_hash_vs_sort", li, lambda x: aggregates.by_kinds(x, "sk", "q", "rf"), "SELECT k.kind, sk, s, m FROM (SELECT sk, CAST(sum(q) AS BIGINT) AS s, max(rf) AS m FROM li GROUP BY sk), (VALUES ('hash'), ('object_hash'), ('sort')) k(kind)")
for _n, _q in (("cube", "CUBE (rf, ls)"), ("rollup", "ROLLUP (rf, ls)"), ("sets", "GROUPING SETS ((rf), (ls))")):
    _simple(f"group_{_n}", li, lambda x, n=_n: (x.cube("rf", "ls") if n == "cube" else x.rollup("rf", "ls") if n == "rollup" else x.groupingSets([["rf"], ["ls"]], "rf", "ls")).agg(F.sum("q").alias("s")), f"SELECT rf, ls, CAST(sum(q) AS BIGINT) AS s FROM li GROUP BY {_q}")
_simple("grouping_id", li, lambda x: x.cube("rf", "ls").agg(F.grouping_id().alias("g"), F.count("*").alias("n")), "SELECT rf, ls, grouping(rf, ls) AS g, count(*) AS n FROM li GROUP BY CUBE (rf, ls)")

# Windows.
def _by_date():
    return Window.partitionBy("ck").orderBy("od", "ok")



def _ties():
    return Window.partitionBy("ck").orderBy("pr")


for _n, _e, _q in (
    ("row_number", lambda: F.row_number().over(_by_date()), "row_number() OVER (PARTITION BY ck ORDER BY od, ok)"),
    ("rank", lambda: F.rank().over(_ties()), "rank() OVER (PARTITION BY ck ORDER BY pr)"),
    ("dense_rank", lambda: F.dense_rank().over(_ties()), "dense_rank() OVER (PARTITION BY ck ORDER BY pr)"),
    ("ntile", lambda: F.ntile(3).over(_by_date()), "ntile(3) OVER (PARTITION BY ck ORDER BY od, ok)"),
    ("percent_rank", lambda: F.percent_rank().over(_ties()), "percent_rank() OVER (PARTITION BY ck ORDER BY pr)"),
    ("cume_dist", lambda: F.cume_dist().over(_ties()), "cume_dist() OVER (PARTITION BY ck ORDER BY pr)"),
):
    _simple(f"win_{_n}", orders, lambda x, e=_e: x.select("ck", "ok", e().alias("v")), f"SELECT ck, ok, {_q} AS v FROM o")
def _seq():
    return Window.partitionBy("u").orderBy("ts")



def _all():
    return _seq().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


_o = "OVER (PARTITION BY u ORDER BY ts"
for _n, _e, _q in (
    ("lag", lambda: F.lag("c").over(_seq()), f"lag(c) {_o})"),
    ("lead", lambda: F.lead("c").over(_seq()), f"lead(c) {_o})"),
    ("first", lambda: F.first("c").over(_seq()), f"first_value(c) {_o})"),
    ("last", lambda: F.last("c").over(_all()), f"last_value(c) {_o} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    ("nth", lambda: F.nth_value("c", 2).over(_all()), f"nth_value(c, 2) {_o} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    ("last_ignore_nulls", lambda: F.last(F.when(F.col("ty") == "view", F.col("c")), ignorenulls=True).over(_seq().rowsBetween(Window.unboundedPreceding, 0)), f"last_value(CASE WHEN ty = 'view' THEN c END IGNORE NULLS) {_o} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"),
    ("running_sum", lambda: F.sum("c").over(_seq().rowsBetween(Window.unboundedPreceding, 0)), f"CAST(sum(c) {_o} ROWS UNBOUNDED PRECEDING) AS BIGINT)"),
    ("moving_rows", lambda: F.sum("c").over(_seq().rowsBetween(-2, 0)), f"CAST(sum(c) {_o} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT)"),
    ("total", lambda: F.sum("c").over(Window.partitionBy("u")), "CAST(sum(c) OVER (PARTITION BY u) AS BIGINT)"),
):
    _simple(f"win_{_n}", ev, lambda x, e=_e: x.select("u", "ts", e().alias("v")), f"SELECT u, ts, {_q} AS v FROM ev")
_simple("win_range_interval", lambda s, d: ev(s, d).withColumn("us", micros("ts")), lambda x: x.select("u", "us", F.count("*").over(Window.partitionBy("u").orderBy("us").rangeBetween(-_DAY, 0)).alias("v")), f"SELECT u, epoch_us(ts) AS us, count(*) OVER (PARTITION BY u ORDER BY epoch_us(ts) RANGE BETWEEN {_DAY} PRECEDING AND CURRENT ROW) AS v FROM ev")
_simple("win_sessionize", lambda s, d: ev(s, d).withColumn("us", micros("ts")), lambda x: aggregates.segments(x, ["u"], [F.col("us")], F.coalesce(F.col("us") - F.lag("us").over(Window.partitionBy("u").orderBy("us")) > _DAY, F.lit(False)), "v").select("u", "us", "v"), f"SELECT u, us, CAST(1 + sum(gap) OVER (PARTITION BY u ORDER BY us ROWS UNBOUNDED PRECEDING) AS BIGINT) AS v FROM (SELECT u, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY u ORDER BY ts) > {_DAY} THEN 1 ELSE 0 END AS gap FROM ev)")
_simple("win_segment", ev, lambda x: aggregates.segments(x, ["u"], [F.col("ts")], F.coalesce(F.col("ty") != F.lag("ty").over(_seq()), F.lit(False)), "v").select("u", "ts", "v"), "SELECT u, ts, CAST(1 + sum(gap) OVER (PARTITION BY u ORDER BY ts ROWS UNBOUNDED PRECEDING) AS BIGINT) AS v FROM (SELECT u, ts, CASE WHEN ty <> lag(ty) OVER (PARTITION BY u ORDER BY ts) THEN 1 ELSE 0 END AS gap FROM ev)")

# Sorting, limits, sets.
_simple("sort_global", orders, lambda x: x.select("ok", "od").orderBy("od", "ok"), "SELECT ok, od FROM o ORDER BY od, ok")
_simple("sort_multi_dir", orders, lambda x: x.select("ck", "ok").orderBy(F.col("ck").desc(), "ok"), "SELECT ck, ok FROM o ORDER BY ck DESC, ok")
_simple("sort_nulls", orders, lambda x: x.select("ok", F.when(F.col("st") == "F", F.col("tp")).alias("v")).orderBy(F.col("v").asc_nulls_last(), "ok"), "SELECT ok, CASE WHEN st = 'F' THEN tp END AS v FROM o ORDER BY v ASC NULLS LAST, ok")
_simple("sort_within_partitions", orders, lambda x: x.select("ck", "ok").repartition("ck").sortWithinPartitions("ck", "ok"), "SELECT ck, ok FROM o")
_simple("limit_topk", orders, lambda x: x.select("ok", "tp").orderBy(F.col("tp").desc(), "ok").limit(20), "SELECT ok, tp FROM o ORDER BY tp DESC, ok LIMIT 20")
_simple("limit_offset", orders, lambda x: x.select("ok", "tp").orderBy(F.col("tp").desc(), "ok").offset(10).limit(20), "SELECT ok, tp FROM o ORDER BY tp DESC, ok LIMIT 20 OFFSET 10")
_simple("topk_per_key", ev, lambda x: joins.top_per_key(x, ["u"], [F.col("c").desc(), F.col("ts")], 3).select("u", "ts", "c"), "SELECT u, ts, c FROM ev QUALIFY row_number() OVER (PARTITION BY u ORDER BY c DESC, ts) <= 3")


def _of(x: DataFrame, ty: str, c: int = 10000) -> DataFrame:
    return x.filter((F.col("ty") == ty) & (F.col("c") > c)).select("u")


_va, _vb = "(SELECT u FROM ev WHERE ty = 'view' AND c > 10000)", "(SELECT u FROM ev WHERE ty = 'error' AND c > 10000)"
for _n, _m, _q in (("union_all", "union", "UNION ALL"), ("intersect", "intersect", "INTERSECT"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL")):
    _simple(f"set_{_n}", ev, lambda x, m=_m: getattr(_of(x, "view"), m)(_of(x, "error")), f"{_va} {_q} {_vb}")
_simple("set_union_distinct", ev, lambda x: _of(x, "view").union(_of(x, "error")).distinct(), f"{_va} UNION {_vb}")
_simple("set_union_by_name", ev, lambda x: x.filter("ty = 'view'").select("u", "c").unionByName(x.filter("ty = 'error'").select("c", "u")), "SELECT u, c FROM ev WHERE ty IN ('view', 'error')")
_simple("set_bag_equal", ev, lambda x: x.select("u").exceptAll(x.select("u")).agg(F.count("*").alias("missing")), "SELECT count(*) AS missing FROM (SELECT u FROM ev EXCEPT ALL SELECT u FROM ev)")

def _tagged(x: DataFrame) -> DataFrame:
    """Two inputs as one, padded to a common schema."""
    a = x.filter("ty = 'view'").groupBy("u").agg(F.count("*").alias("views"))
    b = x.filter("ty = 'purchase'").groupBy("u").agg(F.sum("c").alias("spent"))
    rel = tagged_union({"v": Scan("a", ("u", "views")), "p": Scan("b", ("u", "spent"))}, ["u"])
    return to_spark(rel, {"a": a, "b": b}).select("source_tag", "u", F.col("views").cast("bigint").alias("views"), F.col("spent").cast("bigint").alias("spent"))


def _distinct_union(x: DataFrame) -> DataFrame:
    e = Scan("ev", ("u", "ts", "ty", "c"))
    return to_spark(e.where(col("c") > 30000).select("u", "ty").union_distinct(e.where(col("ty").eq("view")).select("u", "ty")), x)


# Scalar functions.
for _n, _e, _q in (
    ("fn_case", lambda: F.concat(F.upper("p_name"), F.lower("p_type")), "upper(p_name) || lower(p_type)"),
    ("fn_substr", lambda: F.substring("p_name", 2, 3), "substr(p_name, 2, 3)"),
    ("fn_concat", lambda: F.concat_ws("-", "p_brand", "p_type"), "concat_ws('-', p_brand, p_type)"),
    ("fn_trim", lambda: F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))), "trim('  ' || p_brand || ' ')"),
    ("fn_pad", lambda: F.lpad(F.col("p_partkey").cast("string"), 8, "0"), "lpad(CAST(p_partkey AS VARCHAR), 8, '0')"),
    ("fn_replace", lambda: F.replace("p_type", F.lit("E"), F.lit("3")), "replace(p_type, 'E', '3')"),
    ("fn_regex", lambda: F.regexp_replace("p_type", "[AEIOU]+", "_"), "regexp_replace(p_type, '[AEIOU]+', '_', 'g')"),
    ("fn_split", lambda: F.element_at(F.split("p_name", " "), 1), "split_part(p_name, ' ', 1)"),
    ("fn_length", lambda: F.length("p_name").cast("bigint"), "length(p_name)"),
    ("fn_position", lambda: F.instr("p_type", "A").cast("bigint"), "instr(p_type, 'A')"),
):
    _simple(_n, "part", lambda x, e=_e: x.select("p_partkey", e().alias("v")), f"SELECT p_partkey, {_q} AS v FROM part")
for _n, _e, _q in (
    ("fn_date_trunc", lambda: F.date_trunc("month", F.col("od")).cast("timestamp_ntz"), "CAST(date_trunc('month', od) AS TIMESTAMP)"),
    ("fn_date_diff", lambda: F.date_diff(F.col("od").cast("date"), F.lit("1992-01-01").cast("date")).cast("bigint"), "date_diff('day', DATE '1992-01-01', CAST(od AS DATE))"),
    ("fn_date_add", lambda: F.date_add(F.col("od").cast("date"), 30), "CAST(CAST(od AS DATE) + INTERVAL 30 DAY AS DATE)"),
    ("fn_extract", lambda: (F.year("od") * 100 + F.month("od")).cast("bigint"), "year(od) * 100 + month(od)"),
    ("fn_format", lambda: F.date_format("od", "yyyy/MM/dd"), "strftime(od, '%Y/%m/%d')"),
    ("fn_epoch", lambda: micros("od"), "epoch_us(od)"),
):
    _simple(_n, orders, lambda x, e=_e: x.select("ok", e().alias("v")), f"SELECT ok, {_q} AS v FROM o")
for _n, _e, _q in (
    ("fn_round", lambda: F.round(F.col("p") / 100, 0).cast("bigint"), "CAST(round(p / 100) AS BIGINT)"),
    ("fn_floor_ceil", lambda: F.floor(F.col("p") / 1000) + F.ceil(F.col("p") / 1000), "CAST(floor(p / 1000) + ceil(p / 1000) AS BIGINT)"),
    ("fn_mod", lambda: F.col("p") % 7, "p % 7"),
    ("fn_abs_sign", lambda: F.abs(F.col("q") - 25) * F.sign(F.col("q") - 25).cast("bigint"), "abs(q - 25) * sign(q - 25)"),
    ("fn_power", lambda: F.pow("q", F.lit(2)), "pow(q, 2)"),
    ("fn_greatest", lambda: F.greatest("q", "ln", "d"), "greatest(q, ln, d)"),
    ("fn_decimal", lambda: (F.col("p").cast("decimal(18,2)") / 100).cast("decimal(18,2)"), "CAST(CAST(p AS DECIMAL(18,2)) / 100 AS DECIMAL(18,2))"),
    ("fn_array_build", lambda: F.array("q", "ln"), "[q, ln]"),
    ("fn_array_sort", lambda: F.array_sort(F.array("q", "ln", "d")), "list_sort([q, ln, d])"),
    ("fn_transform", lambda: F.transform(F.array("q", "ln"), lambda x: x * 2), "list_transform([q, ln], lambda x: x * 2)"),
    ("fn_array_filter", lambda: F.filter(F.array("q", "ln", "d"), lambda x: x > 5), "list_filter([q, ln, d], lambda x: x > 5)"),
    ("fn_fold", lambda: F.aggregate(F.array("q", "ln", "d"), F.lit(0).cast("bigint"), lambda a, x: a + x), "q + ln + d"),
    ("fn_struct", lambda: F.struct(F.col("q").alias("a"), F.col("ln").alias("b"))["a"], "{'a': q, 'b': ln}.a"),
    ("fn_map", lambda: F.element_at(F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array("q", "ln")), "b"), "map(['a', 'b'], [q, ln])['b']"),
):
    _simple(_n, li, lambda x, e=_e: x.select("ok", e().alias("v")), f"SELECT ok, {_q} AS v FROM li")
_simple("fn_explode", li, lambda x: x.select("ok", F.explode(F.array("q", "ln")).alias("v")), "SELECT ok, unnest([q, ln]) AS v FROM li")
_simple("fn_inline", li, lambda x: x.select("ok", F.inline(F.array(F.struct(F.col("q").alias("a"), F.col("ln").alias("b"))))), "SELECT ok, q AS a, ln AS b FROM li")
_simple("fn_json_get", "events", lambda x: x.select("event_id", F.get_json_object("props", "$.page").alias("v")), "SELECT event_id, json_extract_string(props, '$.page') AS v FROM events")
_simple("fn_json_parse", "events", lambda x: x.select("event_id", F.size(F.json_object_keys("props")).cast("bigint").alias("v")), "SELECT event_id, len(json_keys(props)) AS v FROM events")


# Subqueries and reshaping, by SQL.
def _by_sql(name: str, sql: str, oracle: str | None = None) -> None:
    def run(s: SparkSession, d: str) -> DataFrame:
        for n, f in (("ev", ev), ("li", li), ("o", orders)):
            f(s, d).createOrReplaceTempView(n)
        io.register(s, d, ["customer"])
        return s.sql(sql)

    entry(name, oracle or sql)(run)


_by_sql("sub_scalar", "SELECT ok, tp FROM o WHERE tp > (SELECT max(tp) - 100000 FROM o)")
_by_sql("sub_exists", "SELECT ok FROM o WHERE EXISTS (SELECT 1 FROM li WHERE li.ok = o.ok AND q > 48)")
_by_sql("sub_in", "SELECT ok FROM o WHERE ok IN (SELECT ok FROM li WHERE rf = 'R')")
_by_sql("sub_correlated", "SELECT ok, ln FROM li a WHERE q > (SELECT CAST(sum(q) AS DOUBLE) / count(*) FROM li b WHERE b.pk = a.pk)")
_by_sql("sub_cte", "SELECT x.ck, x.n FROM (SELECT ck, count(*) AS n FROM o GROUP BY ck) x JOIN (SELECT max(n) AS m FROM (SELECT ck, count(*) AS n FROM o GROUP BY ck)) y ON x.n = y.m")
_simple("pivot", ev, lambda x: x.groupBy("u").pivot("ty", ["view", "click"]).agg(F.sum("c")), "SELECT u, CAST(sum(c) FILTER (WHERE ty = 'view') AS BIGINT) AS view, CAST(sum(c) FILTER (WHERE ty = 'click') AS BIGINT) AS click FROM ev GROUP BY u")
_simple("unpivot", li, lambda x: x.select("ok", "q", "ln").unpivot("ok", ["q", "ln"], "k", "v"), "SELECT ok, 'q' AS k, q AS v FROM li UNION ALL SELECT ok, 'ln', ln FROM li")
_simple("stack", li, lambda x: x.selectExpr("ok", "stack(2, 'q', q, 'ln', ln) as (k, v)"), "SELECT ok, 'q' AS k, q AS v FROM li UNION ALL SELECT ok, 'ln', ln FROM li")
_simple("sample_bernoulli", ev, lambda x: x.sample(0.1, seed=7), None)
_simple("set_tagged_union", ev, lambda x: _tagged(x), "SELECT source_tag, u, views, spent FROM (SELECT 'v' AS source_tag, u, count(*) AS views, CAST(NULL AS BIGINT) AS spent FROM ev WHERE ty = 'view' GROUP BY u UNION ALL SELECT 'p', u, NULL, CAST(sum(c) AS BIGINT) FROM ev WHERE ty = 'purchase' GROUP BY u)")
_simple("rel_union_distinct", ev, lambda x: _distinct_union(x), "SELECT u, ty FROM ev WHERE c > 30000 UNION SELECT u, ty FROM ev WHERE ty = 'view'")
_simple("sample_groups", ev, lambda x: x.filter(group_sample(["u"], 10, 2)), None)

# Functions in Python.
_cents = T.StructType([T.StructField("ok", T.LongType()), T.StructField("v", T.LongType())])
_udf_sql = "SELECT ok, q * 2 AS v FROM li"
_simple("udf_scalar", li, lambda x: x.select("ok", F.udf(lambda q: q * 2, "long")("q").alias("v")), _udf_sql)


def _doubled(q: pd.Series) -> pd.Series:
    return q * 2


def _doubled_batches(batches):
    import pyarrow.compute as pc

    for b in batches:
        yield pa.RecordBatch.from_arrays([b.column(0), pc.multiply(b.column(1), 2)], names=["ok", "v"])


_simple("udf_pandas", li, lambda x: x.select("ok", F.pandas_udf(_doubled, "long")("q").alias("v")), _udf_sql)
_simple("map_in_arrow", li, lambda x: x.select("ok", "q").mapInArrow(_doubled_batches, _cents), _udf_sql)
_simple("udf_arrow", li, lambda x: x.select("ok", F.arrow_udf(lambda q: pa.compute.multiply(q, 2), "long")("q").alias("v")), _udf_sql)


def _total(q: pd.Series) -> int:
    return int(q.sum())


_total.__annotations__ = {"q": pd.Series, "return": int}
_simple("udaf_grouped", ev, lambda x: x.groupBy("u").agg(F.pandas_udf(_total, "long")("c").alias("v")), "SELECT u, CAST(sum(c) AS BIGINT) AS v FROM ev GROUP BY u")


def _group_total(t: pa.Table) -> pa.Table:
    import pyarrow.compute as pc

    return pa.table({"u": t.column("u").slice(0, 1), "v": pa.array([pc.sum(t.column("c")).as_py()], pa.int64())})


_simple("apply_in_arrow", ev, lambda x: x.select("u", "c").groupBy("u").applyInArrow(_group_total, "u long, v long"), "SELECT u, CAST(sum(c) AS BIGINT) AS v FROM ev GROUP BY u")


class _Digits:
    def eval(self, n: int):
        for k in range(n):
            yield (k,)


@entry("udtf", "SELECT ok, CAST(unnest(range(ln)) AS INTEGER) AS k FROM li")
def _udtf(s, d):
    s.udtf.register("onepass_digits", F.udtf(_Digits, returnType="k: int"))
    li(s, d).select("ok", F.col("ln").cast("int").alias("ln")).createOrReplaceTempView("onepass_lines")
    return s.sql("SELECT ok, k FROM onepass_lines, LATERAL onepass_digits(ln)")


# Streams: replayed files, run to their end.
for _n, _f, _q in stream.ENTRIES:
    entry(_n, _q)(_f)
