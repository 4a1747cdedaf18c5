"""Structured Streaming over replayed slices of the events, each run to its end, and one-pass operators on streams."""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.columns import cents
from ..rel.expr import col
from ..sources import io
from ..udo.ir import Emit, Guarded, Machine, Pass, Program, SetFlag, flag, order_key

SLICES = 4


def replay(spark: SparkSession, sf_dir: str, late: bool = False, flush: bool = False) -> DataFrame:
    """The events as a stream of files in order of time, one for each of ``SLICES`` spans: a copy is written first.

    ``late``: then the first span once more, long behind the watermark.
    ``flush``: at last two single rows of user -1, far ahead, which move the watermark past all others.
    """
    e = io.read(spark, sf_dir, "events").select(F.col("user_id").alias("u"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("ty"), cents("value").alias("c"))
    path = io.scratch(spark, "events-slices")
    lo, hi = e.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    step = ((hi or 0) - (lo or 0)) // SLICES + 1
    for k in range(SLICES):  # one after another, as a file source reads in order of modification
        span = (F.unix_micros("ts") - F.lit(lo or 0)) / step
        e.filter(F.floor(span) == k).coalesce(1).write.mode("append").parquet(path)
    if late:
        e.filter(F.floor((F.unix_micros("ts") - F.lit(lo or 0)) / step) == 0).coalesce(1).write.mode("append").parquet(path)
    for days in (100, 200) if flush else ():
        ahead = F.timestamp_micros(F.lit((hi or 0) + days * 86_400_000_000))
        spark.range(1).select(F.lit(-1).cast("bigint").alias("u"), ahead.alias("ts"), F.lit("flush").alias("ty"), F.lit(0).cast("bigint").alias("c")).coalesce(1).write.mode("append").parquet(path)
    return io.read_stream(spark, path, e.schema)


def first_rows(spark: SparkSession, df: DataFrame, n: int) -> DataFrame:
    """The first ``n`` rows by ``value`` of a source that never ends, a micro-batch for each start of the stream."""
    name = f"s{uuid.uuid4().hex}"
    out, marks = io.scratch(spark, name), io.scratch(spark, f"{name}-marks")

    def keep(batch: DataFrame, k: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={k}")

    def there() -> int:
        return spark.read.option("recursiveFileLookup", True).schema("value long").parquet(out).count()

    spark.createDataFrame([], "value long").write.parquet(f"{out}/batch=none")
    while there() < n:
        df.select("value").writeStream.foreachBatch(keep).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("recursiveFileLookup", True).schema("value long").parquet(out).filter(F.col("value") < n)


def finish(spark: SparkSession, df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns its output as a table of the shared folder."""
    name = f"s{uuid.uuid4().hex}"
    out, marks = io.scratch(spark, name), io.scratch(spark, f"{name}-marks")

    def keep(batch: DataFrame, n: int) -> None:
        batch.withColumn("__batch", F.lit(n)).write.mode("append").parquet(f"{out}/batch={n}")

    df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("recursiveFileLookup", True).schema(f"{_ddl(df)}, __batch int").parquet(out)


def _ddl(df: DataFrame) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)


def final(spark: SparkSession, df: DataFrame, keys: list[str]) -> DataFrame:
    """Of a stream in complete or update mode: the last row of each key."""
    rows = finish(spark, df, "update")
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*[c for c in rows.columns if c not in (*keys, "__batch")]), "__batch").alias("x")).select(*keys, "x.*")


def tumbling(s: SparkSession, d: str) -> DataFrame:
    g = replay(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "7 days"), "ty").agg(F.count("*").alias("n"), F.sum("c").alias("s"))
    return final(s, g.select(F.unix_micros("window.start").alias("w"), "ty", "n", "s"), ["w", "ty"])


def sliding(s: SparkSession, d: str) -> DataFrame:
    g = replay(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return final(s, g.select(F.unix_micros("window.start").alias("w"), "n"), ["w"])


def sessions(s: SparkSession, d: str) -> DataFrame:
    """All sessions, as the last rows move the watermark past them."""
    g = replay(s, d, flush=True).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "12 hours"), "u").agg(F.count("*").alias("n"))
    return finish(s, g.select("u", "n")).filter("u >= 0").drop("__batch")


def dedup(s: SparkSession, d: str) -> DataFrame:
    rows = replay(s, d)
    return finish(s, rows.union(rows).withWatermark("ts", "365000 days").dropDuplicates(["u", "ts"]).select("u", "c")).drop("__batch")


def late(s: SparkSession, d: str) -> DataFrame:
    """Rows far behind the watermark are dropped by the aggregate; counts by day of what was in time."""
    g = replay(s, d, late=True, flush=True).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"), F.max("u").alias("u"))
    return finish(s, g.select(F.unix_micros("window.start").alias("w"), "n", "u")).filter("u >= 0").drop("__batch", "u")


def static_join(s: SparkSession, d: str) -> DataFrame:
    c = io.read(s, d, "customer", ["c_custkey", "c_mktsegment"])
    return finish(s, replay(s, d).join(c, F.expr("u = c_custkey")).select("u", "c", "c_mktsegment")).drop("__batch")


def stream_join(s: SparkSession, d: str) -> DataFrame:
    e = replay(s, d)
    a = e.filter("ty = 'view'").select(F.col("u").alias("vu"), F.col("ts").alias("vts")).withWatermark("vts", "40 days")
    b = e.filter("ty = 'purchase'").select("u", "ts").withWatermark("ts", "40 days")
    met = b.join(a, F.expr("u = vu AND ts >= vts AND ts <= vts + interval 1 day"))
    return finish(s, met.select("u", F.unix_micros("vts").alias("v"), F.unix_micros("ts").alias("p"))).drop("__batch")


def first_after(kind: str, then: str) -> Program:
    """Rows of kind ``then`` that are the first of it after one of ``kind``: one flag."""
    a, b = col("ty").eq(kind), col("ty").eq(then)
    cmds = (Guarded(b & flag(0), (Emit((("u", col("u")), ("c", col("c")))), SetFlag(0, False))), Guarded(a, (SetFlag(0, True),)))
    return Program(("u",), (("ts", "asc"),), (Pass(cmds),), (), 1, ("u", "c"))


def run_operator(df: DataFrame, p: Program, time: str, schema: str, delay: str = "1 hour") -> DataFrame:
    """A one-pass operator on a stream.

    A group's rows wait in its state until the watermark has passed them, and
    then go through the program in order; of them only the program's own state
    stays, which is constant.  Rows behind the watermark are dropped, never
    folded late.
    """
    Machine(p)
    names = [x.split()[0] for x in schema.split(", ")]
    cols = sorted(p.reads | {time})

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        waiting, kept, done = pickle.loads(state.get[0]) if state.exists else ([], None, pd.Timestamp(0))
        for b in batches:
            # Rows that are not after what went through already are late.
            waiting += [r for r in b[cols].astype(object).to_dict("records") if r[time] > done]
        mark = max(done, pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms"))
        machine = Machine(p, kept)
        waiting.sort(key=order_key(p))
        out = [t for r in waiting if r[time] <= mark for t in machine.step(r)]
        waiting = [r for r in waiting if r[time] > mark]
        if waiting:
            state.setTimeoutTimestamp(int(min(r[time] for r in waiting).timestamp() * 1000) + 1)
        state.update((pickle.dumps((waiting, machine.state, mark)),))
        if out:
            yield pd.DataFrame(out, columns=names)

    return df.select(*cols).withWatermark(time, delay).groupBy(*p.part).applyInPandasWithState(step, schema, "held binary", "append", GroupStateTimeout.EventTimeTimeout)


def stateful(s: SparkSession, d: str) -> DataFrame:
    rows = replay(s, d, flush=True)
    return finish(s, run_operator(rows, first_after("view", "purchase"), "ts", "u long, c long")).drop("__batch")


ENTRIES = [
    ("st_tumbling", tumbling, "SELECT (epoch_us(ts) // 604800000000) * 604800000000 AS w, ty, count(*) AS n, CAST(sum(c) AS BIGINT) AS s FROM ev GROUP BY 1, 2"),
    ("st_sliding", sliding, "SELECT w, count(*) AS n FROM (SELECT unnest([epoch_us(ts) // 86400000000, epoch_us(ts) // 86400000000 - 1]) * 86400000000 AS w FROM ev) GROUP BY w"),
    ("st_session", sessions, "SELECT u, count(*) AS n FROM (SELECT u, sum(g) OVER (PARTITION BY u ORDER BY ts) AS k FROM (SELECT u, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY u ORDER BY ts) > INTERVAL 12 HOUR THEN 1 ELSE 0 END AS g FROM ev)) GROUP BY u, k"),
    ("st_watermark_late", late, "SELECT epoch_us(date_trunc('day', ts)) AS w, count(*) AS n FROM ev GROUP BY 1"),
    ("st_dedup", dedup, "SELECT u, c FROM ev"),
    ("st_stream_static_join", static_join, "SELECT u, c, c_mktsegment FROM ev JOIN customer ON u = c_custkey"),
    ("st_stream_stream_join", stream_join, "SELECT b.u, epoch_us(a.ts) AS v, epoch_us(b.ts) AS p FROM ev a JOIN ev b ON a.u = b.u AND a.ty = 'view' AND b.ty = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY"),
    ("st_stateful_opo", stateful, "SELECT u, c FROM ev e WHERE ty = 'purchase' AND EXISTS (SELECT 1 FROM ev v WHERE v.u = e.u AND v.ty = 'view' AND v.ts < e.ts AND NOT EXISTS (SELECT 1 FROM ev p WHERE p.u = e.u AND p.ty = 'purchase' AND p.ts > v.ts AND p.ts < e.ts))"),
]
