"""Cost and accuracy measures."""

from __future__ import annotations

import time
from statistics import median

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from basketgrove.operators.tree import node_counts
from basketgrove.sources.tables import drain


def node_totals(paths: DataFrame, slots: list[int], slot: Column) -> DataFrame:
    """(p, single_tree, multi_tree): nodes over all trees; ``slot`` is the number that is dealt modulo p."""
    found = node_counts(paths, slots, slot)
    single = found.filter("p = 0").select(F.col("n_nodes").alias("single_tree"))
    return found.filter("p > 0").crossJoin(F.broadcast(single)).select("p", "single_tree", F.col("n_nodes").alias("multi_tree"))


def extra_nodes(totals: DataFrame) -> DataFrame:
    return totals.select("p", (F.col("multi_tree") - F.col("single_tree")).alias("extra"), F.round(F.col("multi_tree") / F.col("single_tree"), 6).alias("ratio"))


def pattern_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(missing, extra): rows of b that a lacks, and of a that b lacks; both 0 when a is exact."""
    missing = b.exceptAll(a).agg(F.count("*").alias("missing"))
    return missing.crossJoin(a.exceptAll(b).agg(F.count("*").alias("extra")))


def timed(make, repeat: int = 3) -> float:
    """Median seconds of building and draining a result."""
    runs = []
    for _ in range(repeat):
        start = time.perf_counter()
        drain(make())
        runs.append(time.perf_counter() - start)
    return median(runs)


def speedup(one: float, many: float) -> float:
    return one / many


def advantage(single: dict[int, float], multi: dict[int, float]) -> dict[int, tuple[float, float]]:
    """Per p: the share of multi-tree time saved, and how much higher the single tree's speed-up is."""
    return {p: ((multi[p] - single[p]) / multi[p], speedup(single[1], single[p]) / speedup(multi[1], multi[p]) - 1) for p in single if p in multi}


def scan_count(df: DataFrame) -> int:
    """File scans in the physical plan."""
    return df._jdf.queryExecution().executedPlan().toString().count("FileScan ")


def task_skew(df: DataFrame) -> DataFrame:
    """Rows per partition of a result."""
    return df.groupBy(F.spark_partition_id().alias("part")).agg(F.count("*").alias("n_rows"))


def last_stage(spark) -> int:
    """The number of the newest stage so far; -1 before the first."""
    return max((s["stage"] for s in stage_metrics(spark, -1)), default=-1)


def stage_metrics(spark, after: int) -> list[dict]:
    """What the scheduler measured for the stages that ended after stage ``after``: tasks, their seconds (all, longest,
    median), source and shuffle rows and bytes."""
    sc, gateway = spark.sparkContext._jsc.sc(), spark.sparkContext._gateway
    sc.listenerBus().waitUntilEmpty()
    store = sc.statusStore()
    stages = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    quantiles = gateway.new_array(gateway.jvm.double, 2)
    quantiles[0], quantiles[1] = 0.5, 1.0
    out = []
    for k in range(stages.length()):
        s = stages.apply(k)
        if s.stageId() <= after or s.status().toString() != "COMPLETE":
            continue
        summary = store.taskSummary(s.stageId(), s.attemptId(), quantiles)
        times = summary.get().executorRunTime() if summary.isDefined() else None
        out.append({
            "stage": s.stageId(), "tasks": s.numTasks(), "seconds": s.executorRunTime() / 1e3,
            "median_s": times.apply(0) / 1e3 if times else 0.0, "longest_s": times.apply(1) / 1e3 if times else 0.0,
            "input_rows": s.inputRecords(), "shuffle_bytes": s.shuffleWriteBytes(), "shuffle_rows": s.shuffleWriteRecords(),
        })
    return sorted(out, key=lambda s: s["stage"])


def queue_overhead(stages: list[dict]) -> dict[str, int]:
    """What routing costs here instead of queue locks: rows and bytes that went through shuffles."""
    return {"shuffle_rows": sum(s["shuffle_rows"] for s in stages), "shuffle_bytes": sum(s["shuffle_bytes"] for s in stages)}


def stage_skew(stages: list[dict]) -> float:
    """Longest over mean task seconds of the stage that took the most time."""
    s = max(stages, key=lambda s: s["seconds"], default=None)
    return s["longest_s"] * s["tasks"] / s["seconds"] if s and s["seconds"] else 1.0
