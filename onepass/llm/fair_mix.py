"""Mixing sources to target weights by weighted fair queueing.

Each source is a flow whose documents queue in a fixed pseudo-random order, up
to ``MAX_REPEATS`` times over.  A queued document's virtual finish time is the
words of its source up to and with it, divided by the source's target.  The mix
sorts by finish time, in ranges, and takes documents until the budget is full.
All sources run at an even pace in virtual time, so ranges of equal length hold
about as many words.  Both running sums are two-level prefix sums (sums by
range, then a window within it), so that no source, however large, is in one
task.  Texts are read once; what finishes too late for any budget is left out
before the sort.  JVM-side throughout.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .store import Tables

MAX_REPEATS = 3
#: Hexadecimal digits of the shuffle key that make a bucket; 4 gives 65536 buckets a source.
DIGITS = 3
#: Ranges of finish times in a unit of virtual time: so many at least, and one for each so many documents.
TIME_STEPS, RANGE_DOCUMENTS = 4096, 1 << 15


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def targets(sizes: DataFrame) -> DataFrame:
    """``(source, sid, source_size, largest, documents, target)`` from ``(source, size)``.

    Sources by code point, null last, weigh 1, 2, 3, repeating.  A target stops
    at ``MAX_REPEATS`` times its source's size; the excess is shared again by
    weight.  That is the level ``x`` at which all ``min(cap, x * weight)`` add
    up to the total: found by one pass over the sources in order of cap / weight.
    """
    by_name, by_ratio = Window.orderBy(F.col("source").asc_nulls_last()), Window.orderBy("ratio", "sid")
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.max("size").alias("largest"), F.count("*").alias("documents")).withColumn("sid", F.row_number().over(by_name))
    s = s.withColumn("weight", (F.col("sid") - 1) % 3 + 1).withColumn("cap", F.col("source_size") * MAX_REPEATS)
    s = s.withColumn("ratio", F.col("cap").cast("double") / F.col("weight"))
    rest = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    weights = F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    s = s.withColumn("level", rest.cast("double") / weights.cast("double"))
    found = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "sid", "level"))).over(everything)
    return s.select("source", "sid", "source_size", "largest", "documents", F.least(F.col("cap").cast("double"), found["level"] * F.col("weight")).alias("target"))


def fair_queue(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix") -> DataFrame:
    """Every queued document up to the budget, in order of virtual finish time.

    ``(doc_id, size, sid, upto, pass_no, finish, place)``; ``upto`` are the
    source's words up to and with the document in its first pass, ``place`` the
    words of the mix up to and with it.
    """
    return _queue(Tables(docs.sparkSession).save(_sized(docs, id_col, text_col, source_col, seed)))[0]


def _sized(docs, id_col, text_col, source_col, seed, carry=()):
    key = F.md5(F.concat_ws(":", F.lit(seed), F.col(id_col).cast("string")))
    size, none = word_count(F.col(text_col)), F.md5(F.lit(seed))
    # Rows without an id have one key; in its order by size they make buckets of their own.
    no_id = F.col(id_col).isNull()
    bucket = F.struct(F.substring(key, 1, DIGITS).alias("a"), F.when(no_id, none).when(key < none, "").otherwise("~").alias("b"), F.when(no_id, size).otherwise(0).alias("c"))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), size.alias("size"), F.col(source_col).cast("string").alias("source"), key.alias("key"), bucket.alias("bucket"), *(F.col(c).alias(f"carried_{c}") for c in carry))


def _limits(sources: DataFrame) -> DataFrame:
    """One row: the budget, a finish time that nothing in the mix exceeds, and ranges in a unit of time.

    What finishes up to time 1 is within the budget.  From then on, sources
    that still have a unit of time to run fill what the sources' last
    documents have left open, at the pace of their targets.
    """
    pace = F.sum(F.when(F.col("source_size") * MAX_REPEATS >= 2 * F.col("target"), F.col("target")))
    late = F.sum("largest") / pace
    return sources.agg(
        F.sum("source_size").alias("budget"),
        F.when(late <= 1, 1 + late + 1e-6).otherwise(F.lit(float("inf"))).alias("latest"),
        F.greatest(F.lit(TIME_STEPS), F.sum("documents") / RANGE_DOCUMENTS).alias("steps"),
    )


def _queue(rows: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    sources = targets(rows)
    carried = [c for c in rows.columns if c.startswith("carried_")]
    dealt = rows.join(F.broadcast(sources), rows.source.eqNullSafe(sources.source)).select("doc_id", "size", "key", "bucket", *carried, sources.sid, "source_size", "target")
    full = dealt.filter("size > 0")
    sums = full.groupBy("sid", "bucket").agg(F.sum("size").alias("n"))
    sums = sums.select("sid", "bucket", (F.sum("n").over(Window.partitionBy("sid").orderBy("bucket")) - F.col("n")).alias("lead_in"))
    inside = F.sum("size").over(Window.partitionBy("sid", "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0))
    queued = full.withColumn("inside", inside).join(sums, ["sid", "bucket"]).withColumn("upto", F.col("lead_in") + F.col("inside"))
    passes = queued.withColumn("pass_no", F.explode(F.array(*(F.lit(i) for i in range(1, MAX_REPEATS + 1)))))
    finish = ((F.col("pass_no") - 1) * F.col("source_size") + F.col("upto")).cast("double") / F.col("target")
    passes = passes.withColumn("finish", finish).crossJoin(F.broadcast(_limits(sources))).filter("finish <= latest")
    passes = passes.withColumn("slot", F.floor(F.col("finish") * F.col("steps"))).select("doc_id", "size", "sid", "upto", "pass_no", "finish", "slot", "budget")
    slots = passes.groupBy("slot", "budget").agg(F.sum("size").alias("n"))
    slots = slots.select("slot", (F.sum("n").over(Window.orderBy("slot")) - F.col("n")).alias("before"), "budget").filter("before < budget").drop("budget")
    in_slot = Window.partitionBy("slot").orderBy("finish", "sid", "upto", "pass_no").rowsBetween(Window.unboundedPreceding, 0)
    placed = passes.join(slots, "slot").withColumn("place", F.col("before") + F.sum("size").over(in_slot)).filter("place <= budget")
    return placed.select("doc_id", "size", "sid", "upto", "pass_no", "finish", "place"), queued, dealt


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix", carry: tuple[str, ...] = ()) -> DataFrame:
    """``(doc_id, size, source_size, target, taken)``, a row for each row of ``docs``, and its columns named in ``carry``.

    Null or blank texts have size 0 and nothing is taken of them.  A null
    source is a source of its own, the last.  Rows that repeat a ``doc_id`` are
    documents of their own; equal ones may swap their figures.  Other columns
    are not read.  An empty table gives an empty result.  Sources are few: one
    row for each is broadcast.
    """
    tables = Tables(docs.sparkSession)
    placed, queued, dealt = _queue(tables.save(_sized(docs, id_col, text_col, source_col, seed, carry)))
    taken = placed.groupBy("sid", "upto").agg(F.sum("size").alias("taken"))
    more = [F.col(f"carried_{c}") for c in carry]
    found = queued.join(taken, ["sid", "upto"], "left").select("doc_id", "size", "source_size", "target", "taken", *more)
    out = found.unionByName(dealt.filter("size = 0").select("doc_id", "size", "source_size", "target", F.lit(None).cast("long").alias("taken"), *more))
    carried = [F.col(f"carried_{c}").alias(c) for c in carry]
    return tables.finish(out.select(F.col("doc_id").alias(id_col), "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), *carried))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, md5(concat_ws(':', 'mix', CAST(doc_id AS VARCHAR))) AS key,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size
  FROM documents),
s0 AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
s1 AS (SELECT *, row_number() OVER (ORDER BY source ASC NULLS LAST) AS sid FROM s0),
s2 AS (SELECT *, (sid - 1) % 3 + 1 AS weight, 3 * source_size AS cap FROM s1),
s3 AS (SELECT *, CAST(cap AS DOUBLE) / weight AS ratio FROM s2),
s4 AS (SELECT *, CAST(sum(source_size) OVER () - coalesce(sum(cap) OVER w, 0) AS DOUBLE)
              / CAST(sum(weight) OVER () - coalesce(sum(weight) OVER w, 0) AS DOUBLE) AS level
       FROM s3 WINDOW w AS (ORDER BY ratio, sid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
lv AS (SELECT level FROM s4 WHERE level <= ratio ORDER BY ratio, sid LIMIT 1),
s AS (SELECT s4.*, least(CAST(cap AS DOUBLE), lv.level * weight) AS target FROM s4, lv),
q AS (SELECT d.doc_id, d.size, s.sid, s.source_size, s.target,
             CAST(sum(d.size) OVER (PARTITION BY s.sid ORDER BY d.key, d.doc_id, d.size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto
      FROM d JOIN s ON d.source IS NOT DISTINCT FROM s.source),
p AS (SELECT q.*, n.pass_no, CAST((n.pass_no - 1) * source_size + upto AS DOUBLE) / target AS finish
      FROM q, (SELECT unnest([1, 2, 3]) AS pass_no) n WHERE size > 0),
r AS (SELECT *, sum(size) OVER (ORDER BY finish, sid, upto, pass_no ROWS UNBOUNDED PRECEDING) AS place FROM p),
t AS (SELECT sid, upto, CAST(sum(size) AS BIGINT) AS taken FROM r WHERE place <= (SELECT sum(source_size) FROM s0) GROUP BY sid, upto)
SELECT q.doc_id, q.size, q.source_size, q.target, CASE WHEN q.size > 0 THEN coalesce(t.taken, 0) ELSE 0 END AS taken
FROM q LEFT JOIN t ON q.sid = t.sid AND q.upto = t.upto
"""
