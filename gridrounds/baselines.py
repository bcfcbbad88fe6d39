"""Baselines and contrasts: what the engine is compared with, each able to run alone."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrounds import engine
from gridrounds import rounds as R
from gridrounds.prep import StoredGrid, build_two_copies, build_unsorted
from gridrounds.programs import VertexProgram
from gridrounds.session import pinned


@dataclass
class PlainResult:
    values: DataFrame
    rounds: int
    edges_read: int
    seconds: float
    history: list[DataFrame] = field(default_factory=list)


def plain_bsp(program: VertexProgram, grid: StoredGrid, max_rounds: int | None = None, edges: DataFrame | None = None, keep_rounds: bool = False) -> PlainResult:
    """Every edge in every round, nothing skipped, nothing ahead: the engine's own oracle."""
    began = time.perf_counter()
    edges = grid.edges(program.weighted) if edges is None else edges
    state = pinned(R.start_state(program, grid))
    cap = min((x for x in (max_rounds, program.rounds) if x is not None), default=1 << 62)
    done, history = 0, []
    while done < cap and not state.filter("changed").isEmpty():
        acc = R.combined(program, [R.messages(program, edges, state.filter("changed"))])
        state = pinned(R.applied(program, state, acc, F.col("changed")))
        done += 1
        if keep_rounds:
            history.append(state.select("vid", *program.values))
    return PlainResult(state.select("vid", *program.values), done, done * grid.m, time.perf_counter() - began, history)


def cached_bsp(program: VertexProgram, grid: StoredGrid, max_rounds: int | None = None) -> PlainResult:
    """All edges in the executors' memory from the first round on."""
    edges = grid.edges(program.weighted).persist(StorageLevel.MEMORY_ONLY)
    try:
        return plain_bsp(program, grid, max_rounds, edges)
    finally:
        edges.unpersist()


def state_only(program: VertexProgram, edges: DataFrame, n: int, p: int = 4, **options) -> engine.RunResult:
    """Skips inactive edges, never computes ahead: active rows from a copy by source, else columns from a copy by destination."""
    return engine.run(program, build_two_copies(edges, n, p), policy="adaptive", advance=False, **options)


def dependency_only(program: VertexProgram, edges: DataFrame, n: int, p: int = 4, secondary: str = "copy", **options) -> engine.RunResult:
    """Streams everything and computes ahead, whatever is active; trailing edges come from a stored second copy."""
    return engine.run(program, build_unsorted(edges, n, p, secondary), policy="dense", advance=True, buffer=None, **options)


def frontier_only(program: VertexProgram, grid: StoredGrid, **options) -> engine.RunResult:
    return engine.run(program, grid, policy="sparse", advance=False, **options)


#: Ablations by what they leave out; the first three of the four measures read the same engine settings.
ABLATIONS = {
    "no_advance": {"policy": "adaptive", "advance": False},
    "no_selection": {"policy": "dense", "advance": True},
    "always_dense": {"policy": "dense"},
    "always_sparse": {"policy": "sparse"},
}


def async_min(program: VertexProgram, grid: StoredGrid) -> PlainResult:
    """Interval by interval on the freshest values, no barrier, until nothing moves; for min and max programs, whose fixpoint does not depend on the order."""
    began = time.perf_counter()
    edges = grid.edges(program.weighted)
    parts = {i: pinned(R.start_state(program, grid).filter(F.col("iv") == i)) for i in range(grid.p)}
    done, reads, moved = 0, 0, True
    while moved:
        moved = False
        for j in range(grid.p):
            every = parts[0]
            for i in range(1, grid.p):
                every = every.unionByName(parts[i])
            acc = R.combined(program, [R.messages(program, edges.filter(F.col("dst_iv") == j), every)])
            parts[j] = pinned(R.applied(program, parts[j], acc, F.lit(False)))
            moved = moved or not parts[j].filter("changed").isEmpty()
        done, reads = done + 1, reads + grid.m
    every = parts[0]
    for i in range(1, grid.p):
        every = every.unionByName(parts[i])
    return PlainResult(every.select("vid", *program.values), done, reads, time.perf_counter() - began)


def block_centric_components(grid: StoredGrid) -> PlainResult:
    """Least labels: every interval first settles its own square by itself, then intervals exchange along cut edges.

    The square of an interval is what one task holds; the interval count bounds it.
    """
    began = time.perf_counter()
    inner = grid.edges(False).filter("src_iv = dst_iv").select(F.col("src_iv").alias("iv"), "src", "dst")
    cut = grid.edges(False).filter("src_iv <> dst_iv").select("src", "dst")
    state = pinned(grid.degrees().select("vid", "iv", F.col("vid").alias("label")))

    def settle(key, vertices: pd.DataFrame, edges: pd.DataFrame) -> pd.DataFrame:
        label = dict(zip(vertices["vid"], vertices["label"]))
        links: dict[int, list[int]] = {}
        for a, b in zip(edges["src"], edges["dst"]):
            links.setdefault(a, []).append(b)
        todo = sorted(label, key=label.get)
        while todo:
            again = []
            for v in todo:
                for u in links.get(v, ()):
                    if label[v] < label[u]:
                        label[u] = label[v]
                        again.append(u)
            todo = again
        return pd.DataFrame({"vid": list(label), "iv": key[0], "label": list(label.values())}).astype({"vid": "int64", "iv": "int32", "label": "int64"})

    done = 0
    while True:
        local = pinned(state.groupBy("iv").cogroup(inner.groupBy("iv")).applyInPandas(settle, "vid long, iv int, label long").filter("vid is not null"))
        sent = cut.join(local.select(F.col("vid").alias("src"), "label"), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("label").alias("acc"))
        state = pinned(local.join(sent, "vid", "left").select("vid", "iv", F.least("label", "acc").alias("label"), (F.col("acc") < F.col("label")).alias("moved")))
        done += 1
        if state.filter("moved").isEmpty():
            break
        state = state.drop("moved")
    return PlainResult(state.select("vid", "label"), done, done * grid.m, time.perf_counter() - began)


def sql_recursive_bfs(grid: StoredGrid, root: int, depth: int | None = None) -> DataFrame:
    """Levels by one recursive SQL statement; for small graphs only, as Spark bounds its levels (100 by default) and rows, and ends with an error beyond.

    A walk follows an edge once for each level that it reaches its source at, so on graphs with cycles give a depth, at
    least that of the graph; without one, the walk ends where the graph does.
    """
    grid.edges(False).createOrReplaceTempView("__recursive_edges")
    bound = f"WHERE w.level < {int(depth)}" if depth is not None else ""
    return grid.spark.sql(
        f"""
        WITH RECURSIVE walk(vid, level) AS (
          SELECT CAST({int(root)} AS BIGINT), 0
          UNION ALL
          SELECT e.dst, w.level + 1 FROM walk w JOIN __recursive_edges e ON e.src = w.vid {bound}
        )
        SELECT vid, CAST(min(level) AS BIGINT) AS dist FROM walk GROUP BY vid
        """
    )
