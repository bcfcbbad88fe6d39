"""Reading physical plans: what was pushed down, pruned, shuffled or broadcast."""

from __future__ import annotations

import re
from contextlib import redirect_stdout
from io import StringIO

from pyspark.sql import DataFrame, SparkSession


def explained(df: DataFrame, mode: str = "formatted") -> str:
    out = StringIO()
    with redirect_stdout(out):
        df.explain(mode)
    return out.getvalue()


def read_columns(df: DataFrame) -> list[set[str]]:
    """Columns of each scan's read schema."""
    return [set(re.findall(r"(\w+):", x)) for x in re.findall(r"ReadSchema: struct<([^>]*)>", explained(df))]


def partition_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PartitionFilters: \[(.*)\]", explained(df))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[(.*)\]", explained(df))


def count_nodes(df: DataFrame, name: str) -> int:
    return len(re.findall(rf"^\(\d+\) {name}", explained(df), re.M))


_UNITS = {"ms": 1, "s": 1000, "m": 60_000, "min": 60_000, "h": 3_600_000}


def _milliseconds(shown: str) -> float:
    """The total of a time metric as Spark shows it."""
    number, unit = shown.splitlines()[-1].split(" (")[0].replace(",", "").split()
    return float(number) * _UNITS[unit]


def scans_by_label(spark: SparkSession, labels: set[str], column: str) -> dict[str, dict[str, float]]:
    """What the file scans of finished executions did, by job description: rows returned and files read by scans of tables with the given column, milliseconds of all scans.

    Taken from Spark's own metrics of the scan nodes.  Spark keeps those of its last executions only
    (spark.sql.ui.retainedExecutions), so ask soon after the run.
    """
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store = spark._jsparkSession.sharedState().statusStore()
    found: dict[str, dict[str, float]] = {}
    executions = store.executionsList()
    for k in range(executions.size()):
        label = executions.apply(k).description()
        if label not in labels:
            continue
        at = executions.apply(k).executionId()
        total = found.setdefault(label, {"rows": 0, "files": 0, "scan_ms": 0.0})
        values, nodes, seen = store.executionMetrics(at), store.planGraph(at).allNodes(), set()
        for i in range(nodes.size()):
            node = nodes.apply(i)
            if not node.name().startswith("Scan parquet"):
                continue
            metrics = {}
            for j in range(node.metrics().size()):
                metric = node.metrics().apply(j)
                value = values.get(metric.accumulatorId())
                if value.isDefined() and metric.accumulatorId() not in seen:  # a held plan stands in the graph once for each use
                    seen.add(metric.accumulatorId())
                    metrics[metric.name()] = value.get()
            if "scan time" in metrics:
                total["scan_ms"] += _milliseconds(metrics["scan time"])
            if re.search(rf"[\[,]{column}#", node.desc().split("]", 1)[0]):
                total["rows"] += int(metrics.get("number of output rows", "0").replace(",", ""))
                total["files"] += int(metrics.get("number of files read", "0").replace(",", ""))
    return found


def task_times(spark: SparkSession, labels: set[str]) -> dict[str, int]:
    """Milliseconds that the tasks of finished jobs ran, by job description."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store = spark.sparkContext._jsc.sc().statusStore()
    jobs, found, seen = store.jobsList(None), {}, set()
    for k in range(jobs.size()):
        job = jobs.apply(k)
        label = job.description().get() if job.description().isDefined() else None
        if label not in labels:
            continue
        stages = job.stageIds()
        for i in range(stages.size()):
            stage = stages.apply(i)
            if stage not in seen:  # a stage whose output is used again belongs to several jobs
                seen.add(stage)
                try:
                    found[label] = found.get(label, 0) + store.lastStageAttempt(stage).executorRunTime()
                except Exception as gone:  # never run, or no longer kept
                    if "NoSuchElement" not in str(gone):
                        raise
    return found
