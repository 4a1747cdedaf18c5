"""A sample of the registered operators against their SQL in DuckDB."""

import os
from collections import Counter

import duckdb
import pytest

import __spark_entry__

from conftest import SF

NAMES = ["join_full", "join_null_aware_anti", "join_band", "join_asof_backward", "join_asof_forward", "join_asof_tolerance", "agg_empty_input", "agg_two_level_same_shuffle", "group_cube", "win_sessionize", "win_last_ignore_nulls", "topk_per_key", "set_except_all", "fn_fold", "sub_correlated", "scan_bucketed", "write_partitioned", "st_dedup", "udf_arrow", "w2j_merged", "w20_original"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in os.listdir(SF):
        con.execute(f"CREATE VIEW {t[:-8]} AS SELECT * FROM '{SF}/{t}'")
    return con


def plain(v):
    return float(f"{float(v):.10g}") if isinstance(v, float) or type(v).__name__ == "Decimal" else tuple(v) if isinstance(v, list) else v


@pytest.mark.parametrize("name", NAMES)
def test_against_oracle(spark, duck, name):
    df = __spark_entry__.queries()[name](spark, SF)
    r = duck.execute(__spark_entry__.oracle_sql()[name])
    cols = [c[0] for c in r.description]
    assert sorted(cols) == sorted(df.columns)
    want = Counter(tuple(plain(row[cols.index(c)]) for c in sorted(cols)) for row in r.fetchall())
    assert Counter(tuple(plain(row[c]) for c in sorted(cols)) for row in df.collect()) == want


def test_streamed_operator_agrees_with_batch(spark):
    """What the watermark has passed is emitted, nothing else."""
    q = __spark_entry__.queries()
    got, batch = (Counter((r.u, r.c) for r in q[n](spark, SF).collect()) for n in ("st_stateful_opo", "w1"))
    assert got <= batch and sum(got.values()) >= 0.9 * sum(batch.values())


@pytest.mark.parametrize("form", ["inner", "left", "right", "full"])
def test_joins_of_whole_tables(spark, duck, form):
    test_against_oracle(spark, duck, f"join_{form}")
    assert "%" not in __spark_entry__.oracle_sql()[f"join_{form}"].split("FROM o ")[-1]


def test_ablation_comes_out_as_in_its_sql(spark, duck):
    test_against_oracle(spark, duck, "opo_ablation")


ANALYSES = ["an_candidates", "an_dominance", "an_groupwise", "an_redundant", "an_split", "an_taint"]


@pytest.mark.parametrize("name", ANALYSES)
def test_analyses_read_the_tables(spark, duck, name):
    df = __spark_entry__.queries()[name](spark, SF)
    assert {os.path.basename(f) for f in df.inputFiles()} >= {"events.parquet", "lineitem.parquet", "orders.parquet", "conversations.parquet", "documents.parquet", "labels.parquet"}
    if name in __spark_entry__.oracle_sql():
        test_against_oracle(spark, duck, name)


def test_dominance_counts_the_rows_of_all_scans(spark, duck):
    got = {r.w: r.scanned for r in __spark_entry__.queries()["an_dominance"](spark, SF).collect()}
    events = "SELECT count(*) FILTER (WHERE event_type = '{}') FROM events"
    views, buys = (duck.execute(events.format(k)).fetchone()[0] for k in ("view", "purchase"))
    (lines,) = duck.execute("SELECT count(*) FROM lineitem").fetchone()
    assert got["w15"] == 2 * views and got["w1"] == views + 2 * buys and got["w2"] == 5 * lines and got["w17"] == 2 * lines
