"""Cost measures: plan shapes, wall time, and task time and shuffle from Spark's event log."""

from __future__ import annotations

import json
import re
import time
from pathlib import Path
from statistics import median

from pyspark.sql import DataFrame

from .api import Outcome
from .rel.ir import Rel, counts


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def static_exchanges(df: DataFrame) -> int:
    """Shuffles of the initial plan."""
    return plan_text(df).count("Exchange hashpartitioning") + plan_text(df).count("Exchange rangepartitioning") + plan_text(df).count("Exchange SinglePartition")


def static_scans(df: DataFrame) -> int:
    return plan_text(df).count("FileScan")


def stages(df: DataFrame) -> int:
    """Stages of the initial plan: one more than its shuffles."""
    return static_exchanges(df) + 1


def timed(df_of, runs: int = 3) -> float:
    """Median seconds of running what ``df_of()`` gives to the noop sink."""
    took = []
    for _ in range(runs):
        df = df_of()
        start = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - start)
    return median(took)


def event_log(path: str) -> dict[str, float]:
    """Sum of task times, CPU times and shuffled bytes of an uncompressed event log (a file, or a folder of files)."""
    out = {"task_s": 0.0, "cpu_s": 0.0, "shuffle_bytes": 0.0, "stages": 0.0}
    top = Path(path)
    for f in [top] if top.is_file() else sorted(p for p in top.rglob("*") if p.is_file()):
        for line in f.open(errors="replace"):
            if '"SparkListenerTaskEnd"' in line:
                m = json.loads(line).get("Task Metrics") or {}
                out["task_s"] += m.get("Executor Run Time", 0) / 1e3
                out["cpu_s"] += m.get("Executor CPU Time", 0) / 1e9
                out["shuffle_bytes"] += m.get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
            elif '"SparkListenerStageCompleted"' in line:
                out["stages"] += 1
    return out


def stage_graph(df: DataFrame) -> tuple[dict[int, set[int]], set[int]]:
    """The stages of the initial plan: for each the stages that it reads, and those that read a table; the result is stage 0.

    Exchanges of equal canonical plans are one stage, as Spark runs them once and reuses them.
    """
    plan = df._jdf.queryExecution().executedPlan()
    plan = plan.initialPlan() if plan.getClass().getSimpleName() == "AdaptiveSparkPlanExec" else plan
    numbers: dict[str, int] = {}
    reads: dict[int, set[int]] = {0: set()}
    scans: set[int] = set()

    def walk(p, stage: int) -> None:
        kind = p.getClass().getSimpleName()
        if kind in ("ShuffleExchangeExec", "ReusedExchangeExec", "BroadcastExchangeExec"):
            key = re.sub(r"plan_id=\d+", "", p.canonicalized().toString())
            known = key in numbers
            n = numbers.setdefault(key, len(numbers) + 1)
            reads[stage].add(n)
            if known:
                return
            reads[n] = set()
            stage = n
        children = p.children()
        if children.size() == 0:
            scans.add(stage)
        for k in range(children.size()):
            walk(children.apply(k), stage)

    walk(plan, 0)
    return reads, scans


def stage_domination(df: DataFrame) -> list[tuple[int, int]]:
    """For each stage of the initial plan but the last, the number of other stages that it dominates: all they read comes through it."""
    reads, scans = stage_graph(df)

    def free(without: int) -> set[int]:
        """Stages that some table reaches around one stage."""
        found = scans - {without}
        while True:
            more = {s for s, r in reads.items() if s != without and r & found} - found
            if not more:
                return found
            found |= more

    return [(s, len(set(reads) - free(s) - {s})) for s in sorted(reads) if s]


def population(named: dict[str, DataFrame], least: int = 3) -> list[tuple[str, int, int, bool]]:
    """For each plan its stages, the most that one of them dominates, and whether that is ``least`` or more."""
    out = []
    for n, df in named.items():
        found = stage_domination(df)
        most = max((k for _, k in found), default=0)
        out.append((n, len(found) + 1, most, most >= least))
    return out


def row(name: str, rel: Rel, o: Outcome) -> dict:
    g, j, u = counts(rel)
    return {"name": name, "group_by": g, "join": j, "union": u, "status": o.status, "via": o.via, "analyses": o.analyses, "backend": o.backend} | o.measures()


def speedup(pairs: dict[str, tuple[float, float]]) -> dict[str, float]:
    """Least, mean and most of original over optimised time."""
    r = [a / b for a, b in pairs.values()]
    return {"least": min(r), "mean": sum(r) / len(r), "most": max(r)} if r else {}
