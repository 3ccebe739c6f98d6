"""Tables made of run traces and states."""

from __future__ import annotations

from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.operators.lookup import requests_per_owner

__all__ = ["converged_share", "exchange_report", "exchange_volume", "graph_bytes", "hooks_by_round", "requests_per_owner", "retired_share", "run_volume", "scope_counts", "speedup", "step_breakdown", "trace_frame", "trace_report", "volume_total"]


def trace_frame(spark: SparkSession, trace: list[dict[str, Any]], **labels: str) -> DataFrame:
    """One row a round; a trace is as long as the rounds, so a local table is right."""
    rows = [{**labels, **{k: (float(v) if k.endswith("pct") else v) for k, v in t.items()}} for t in trace]
    return spark.createDataFrame(rows)


def converged_share(trace: list[dict[str, Any]], n: int, spark: SparkSession) -> DataFrame:
    """(round, converged, pct): vertices in retired components after each round of the star method."""
    rows = [(t["round"], n - t["active"] if t["converged_pct"] < 100 else n, round(t["converged_pct"], 6)) for t in trace]
    return spark.createDataFrame(rows, "round int, converged long, pct double")


def retired_share(forest: DataFrame, rounds: int) -> DataFrame:
    """(round, converged) from the last forest: vertices whose component had retired by each round."""
    spark = forest.sparkSession
    per = forest.where("retired_round > 0").groupBy(F.col("retired_round").alias("r")).agg(F.count("*").alias("c"))
    return spark.range(1, rounds + 1).select(F.col("id").cast("int").alias("round")).join(F.broadcast(per), F.col("r") <= F.col("round"), "left").groupBy("round").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("converged"))


def scope_counts(trace: list[dict[str, Any]], spark: SparkSession) -> DataFrame:
    """Vertices each step of the star method had to look at: (round, conditional, unconditional, shortcut, starcheck).

    Conditional hooking touches the non-stars that the round before left (none before the first,
    where all are stars); unconditional hooking reads from the non-stars after conditional hooking; the shortcut and the star
    checks touch the non-stars after unconditional hooking.
    """
    before, rows = 0, []
    for t in trace:
        rows.append((t["round"], before, t["scope_conditional"], t["scope_unconditional"], t["scope_unconditional"]))
        before = t["scope_unconditional"]
    return spark.createDataFrame(rows, "round int, conditional long, unconditional long, shortcut long, starcheck long")


def step_breakdown(trace: list[dict[str, Any]], spark: SparkSession) -> DataFrame:
    """(step, ms, hooks) of a star run: each step's time with its star check, and the hooks it made."""
    rows = [("conditional", sum(t["ms_conditional"] for t in trace), sum(t["cond_hooks"] for t in trace)), ("unconditional", sum(t["ms_unconditional"] for t in trace), sum(t["uncond_hooks"] for t in trace)), ("shortcut", sum(t["ms_shortcut"] for t in trace), sum(t["moved"] for t in trace))]
    return spark.createDataFrame(rows, "step string, ms long, hooks long")


def hooks_by_round(trace: list[dict[str, Any]], spark: SparkSession) -> DataFrame:
    """(round, conditional, unconditional, shortcut): vertices that each step of the star method moved."""
    return spark.createDataFrame([(t["round"], t["cond_hooks"], t["uncond_hooks"], t["moved"]) for t in trace], "round int, conditional long, unconditional long, shortcut long")


def speedup(times: DataFrame, base: str = "slow", other: str = "fast") -> DataFrame:
    """avg, min and max of base/other over rows that hold both times."""
    r = F.col(base) / F.col(other)
    return times.agg(F.avg(r).alias("avg_ratio"), F.min(r).alias("min_ratio"), F.max(r).alias("max_ratio"))


def trace_report(traces: DataFrame) -> DataFrame:
    """Seconds by (graph, method, round) with all subtotals."""
    return traces.rollup("graph", "method", "round").agg(F.sum("ms").alias("ms"))


def exchange_report(df: DataFrame) -> dict[str, int]:
    """How many exchanges of each kind the physical plan has (before adaptive changes)."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {k: plan.count(k) for k in ("Exchange hashpartitioning", "Exchange rangepartitioning", "Exchange SinglePartition", "BroadcastExchange")}


def exchange_volume(df: DataFrame) -> list[dict[str, Any]]:
    """Runs df and gives, for each exchange of the plan that ran, what the model calls W and S: rows,
    bytes and 8-byte words moved, and messages (blocks from each map task to each partition)."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    out: list[dict[str, Any]] = []

    def walk(node) -> None:
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.finalPhysicalPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        if kind in ("ShuffleExchangeExec", "BroadcastExchangeExec"):
            seen = node.metrics()
            get = lambda k: seen.apply(k).value() if seen.contains(k) else 0
            wide = kind == "ShuffleExchangeExec"
            moved = get("shuffleBytesWritten") if wide else get("dataSize")
            maps = node.inputRDD().getNumPartitions() if wide else 1
            rows = get("shuffleRecordsWritten") if wide else get("numOutputRows")
            out.append({"exchange": "shuffle" if wide else "broadcast", "rows": rows, "bytes": moved, "words": moved // 8, "messages": maps * (get("numPartitions") if wide else 1)})
        children = node.children()
        for i in range(children.size()):
            walk(children.apply(i))

    walk(qe.executedPlan())
    return out


def run_volume(spark: SparkSession, call: Callable[[], Any]) -> tuple[Any, list[dict[str, Any]]]:
    """call()'s result, and a row for each stage it ran: tasks, rows and bytes shuffled, bytes spilled, CPU
    seconds, and the largest JVM heap and execution memory of an executor where Spark has sampled them."""
    gateway, store = spark.sparkContext._gateway, spark.sparkContext._jsc.sc().statusStore()

    def stages() -> dict[tuple[int, int], Any]:
        found = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
        each = (found.apply(i) for i in range(found.size()))
        return {(x.stageId(), x.attemptId()): x for x in each if x.status().toString() == "COMPLETE"}

    before = set(stages())
    result = call()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    out = []
    for (k, _), x in sorted(stages().items()):
        if (k, _) in before:
            continue
        peak = x.peakExecutorMetrics()
        heap = peak.get().getMetricValue("JVMHeapMemory") if peak.isDefined() else 0
        execution = peak.get().getMetricValue("OnHeapExecutionMemory") if peak.isDefined() else 0
        out.append({"stage": k, "tasks": x.numCompleteTasks(), "shuffle_rows": x.shuffleWriteRecords(), "shuffle_bytes": x.shuffleWriteBytes(), "spilled_bytes": x.diskBytesSpilled(), "cpu_s": x.executorCpuTime() / 1e9, "peak_heap_bytes": heap, "peak_execution_bytes": execution})
    return result, out


def volume_total(stages: list[dict[str, Any]]) -> dict[str, Any]:
    """Sums over the stages of run_volume; memory is the largest."""
    add = ("tasks", "shuffle_rows", "shuffle_bytes", "spilled_bytes", "cpu_s")
    return {"stages": len(stages)} | {k: round(sum(x[k] for x in stages), 3) for k in add} | {k: max((x[k] for x in stages), default=0) for k in ("peak_heap_bytes", "peak_execution_bytes")}


def graph_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of a table's size."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
