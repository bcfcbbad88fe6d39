"""Cost and accuracy measures over runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrounds.engine import RunResult, modelled_saving_us
from gridrounds.prep import StoredGrid


def speedup(ours: dict[str, float], other: dict[str, float]) -> dict[str, float]:
    """Mean and largest ratio of the other's seconds to ours over common cells."""
    ratios = [other[k] / max(ours[k], 1e-9) for k in ours if k in other]
    return {"mean": sum(ratios) / len(ratios), "max": max(ratios)} if ratios else {"mean": 0.0, "max": 0.0}


def io_bytes(run: RunResult) -> int:
    return run.total("read_bytes") + run.total("write_bytes")


def io_ratio(ours: RunResult, other: RunResult) -> float:
    return io_bytes(other) / max(1, io_bytes(ours))


def breakdown(run: RunResult) -> dict[str, float]:
    """Shares of the tasks' measured time: in scans of stored tables, and in the rest; and of the choice in wall time."""
    tasks, scans = run.total("task_ms"), run.total("scan_ms")
    wall = sum(r["seconds"] for r in run.rows)
    share = min(1.0, scans / max(1, tasks))
    return {"io_share": share, "update_share": 1 - share, "choice_share": min(1.0, run.total("decision_us") / 1e6 / max(wall, 1e-9)), "task_s": tasks / 1000, "scan_s": scans / 1000}


def scanned_bytes(run: RunResult, per_edge: int) -> int:
    """Bytes of the edges that scans really returned."""
    return run.total("scan_rows") * per_edge


def choice_accuracy(adaptive: RunResult, dense: RunResult, sparse: RunResult, cost: str = "scan_rows") -> dict[str, float]:
    """How often the way chosen was the cheaper one, round by round, against runs forced either way; a tie counts as right.

    `cost` is a measured column of the ledger (scan_rows, seconds, scan_ms).  None of the three may push ahead, so that
    equal rounds do equal work.  `regret` is what the choice cost beyond the better way in every round, as a share.
    """
    found = {name: {r["round"]: r[cost] for r in run.measure()} for name, run in (("dense", dense), ("sparse", sparse))}
    common = [r for r in adaptive.rows if r["round"] in found["dense"] and r["round"] in found["sparse"]]
    taken = [found[r["choice"]][r["round"]] for r in common]
    best = [min(found["dense"][r["round"]], found["sparse"][r["round"]]) for r in common]
    return {"accuracy": sum(t <= b for t, b in zip(taken, best)) / max(1, len(common)), "regret": sum(taken) / max(1e-9, sum(best)) - 1 if sum(best) else 0.0}


def overhead(run: RunResult) -> dict[str, float]:
    return {"decision_s": run.total("decision_us") / 1e6, "saved_io_s": modelled_saving_us(run) / 1e6}


def buffer_gain(with_buffer: RunResult, without: RunResult) -> dict[str, float]:
    a, b = io_bytes(with_buffer), io_bytes(without)
    return {"bytes_with": a, "bytes_without": b, "saved_share": 1 - a / max(1, b), "hits": with_buffer.total("buffer_hits")}


def advance_share(run: RunResult) -> float:
    """Edges served ahead per edge needed."""
    needed = run.total("edges_read") + run.total("edges_advanced")
    return run.total("edges_advanced") / max(1, needed)


def block_mix(grid: StoredGrid) -> DataFrame:
    """Edges by kind of block; a dense pair reads all edges once and the trailing ones once more."""
    rows = [(k, sum(b.edges for b in grid.blocks if b.kind == k)) for k in ("leading", "diagonal", "trailing")]
    return grid.spark.createDataFrame(rows, "kind string, edges long")


def mismatches(a: DataFrame, b: DataFrame, column: str) -> int:
    """Vertices whose values differ, one side missing included."""
    other = b.select("vid", F.col(column).alias("__other"), F.lit(True).alias("__there"))
    return a.select("vid", F.col(column).alias("__own"), F.lit(True).alias("__here")).join(other, "vid", "full").filter(F.col("__here").isNull() | F.col("__there").isNull() | ~F.col("__own").eqNullSafe(F.col("__other"))).count()


def equals_bsp(run: RunResult, reference: list[DataFrame], column: str) -> list[int]:
    """Mismatches of every round against plain rounds; after convergence the last reference stands."""
    return [mismatches(values, reference[min(k, len(reference) - 1)], column) for k, values in enumerate(run.history)]


def rank_error(a: DataFrame, b: DataFrame, k: int = 100) -> dict[str, float]:
    """Mean and largest absolute difference of ranks, and common share of the k best."""
    both = a.select("vid", F.col("rank").alias("x")).join(b.select("vid", F.col("rank").alias("y")), "vid")
    r = both.agg(F.avg(F.abs(F.col("x") - F.col("y"))).alias("l1"), F.max(F.abs(F.col("x") - F.col("y"))).alias("linf")).first()
    best = [{x[0] for x in both.orderBy(F.desc(c), "vid").limit(k).select("vid").collect()} for c in ("x", "y")]
    return {"l1": float(r["l1"] or 0), "linf": float(r["linf"] or 0), "top_overlap": len(best[0] & best[1]) / max(1, len(best[0]))}


def component_sizes(labels: DataFrame) -> DataFrame:
    """Histogram: how many components have how many vertices."""
    return labels.groupBy("label").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("components"))


def degree_hist(degrees: DataFrame) -> DataFrame:
    return degrees.groupBy("out_deg").agg(F.count("*").alias("vertices"))
