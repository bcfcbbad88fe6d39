"""The experiments on the given tables: every function returns one report table."""

from __future__ import annotations

import functools
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrounds import baselines, engine, graphs, measures, prep, programs
from gridrounds.buffer import BlockBuffer
from gridrounds.cost import PRESETS, BandwidthProfile, Sizes, choose_access, frontier_stats

P = 4
#: Random and sequential bandwidths of the experiments; runs of one row group's share count as sequential.
OPTIONS = engine.Options(profile=PRESETS["hdd"], run_bytes=4096)
PROGRAMS: dict[str, tuple[Callable[[], programs.VertexProgram], bool]] = {
    "PR": (lambda: programs.page_rank(5), False),
    "PR-D": (lambda: programs.page_rank_delta(100_000_000, 20), False),
    "CC": (programs.components, True),
    "SSSP": (lambda: programs.shortest_paths(0), False),
}
FIVE = ("copurchase", "handoff", "web", "web_union", "kron")


def prepared(spark: SparkSession, sf_dir: str, graph: str, symmetric: bool) -> tuple[DataFrame, int]:
    edges = prep.canonical(graphs.GRAPHS[graph](spark, sf_dir), symmetric).persist()
    return edges, graphs.vertex_count(edges)


def buffer_for(grid: prep.StoredGrid, program: programs.VertexProgram, fraction: float = 0.05, evict: str = "if_lower") -> BlockBuffer | None:
    """A buffer of a share of the graph's bytes."""
    per_edge = 16 + (8 if program.weighted else 0)
    return BlockBuffer(int(grid.m * per_edge * fraction), evict) if fraction else None


class Layouts:
    """The three systems' stored layouts of one graph, each built when first needed and used by all programs.

    The first copy of the two is the grid itself, and is stored once.  Once all three are stored, the executors let go of
    the edges, so that the runs have that memory.
    """

    def __init__(self, edges: DataFrame, n: int, p: int = P):
        self.edges, self.n, self.p = edges, n, p
        self._built: dict[str, prep.StoredGrid] = {}

    def of(self, system: str) -> prep.StoredGrid:
        if system not in self._built:
            if system == "state_only":
                self._built[system] = prep.build_two_copies(self.edges, self.n, p=self.p, grid=self.of("ours"))
            else:
                self._built[system] = {"ours": prep.build_grid, "dependency_only": prep.build_unsorted}[system](self.edges, self.n, p=self.p)
            if len(self._built) == 3:
                self.edges.unpersist()
        return self._built[system]


def systems(layouts: Layouts, program: programs.VertexProgram, together: bool = False) -> dict[str, engine.RunResult]:
    """One run of each compared system, once all layouts are stored; one after the other, or together where nobody asks for their seconds."""
    stored = {name: layouts.of(name) for name in ("ours", "state_only", "dependency_only")}
    options = {
        "ours": replace(OPTIONS, buffer=buffer_for(stored["ours"], program)),
        "state_only": replace(OPTIONS, policy="adaptive", advance=False),
        "dependency_only": replace(OPTIONS, policy="dense"),
    }
    if not together:
        return {name: engine.run(program, grid, options[name]) for name, grid in stored.items()}
    spark = stored["ours"].spark
    half = engine.hold_bytes(spark) // 2  # two of the systems hold blocks, and share the memory for them

    def one(name: str) -> engine.RunResult:
        return engine.run(program, stored[name], replace(options[name], hold_bytes=half))

    with ThreadPoolExecutor(len(stored)) as pool:
        waiting = {name: pool.submit(inheritable_thread_target(spark)(functools.partial(one, name))) for name in stored}
        return {name: run.result() for name, run in waiting.items()}


def runs_by_program(spark: SparkSession, sf_dir: str, graph: str, algos: tuple[str, ...] = tuple(PROGRAMS), together: bool = False):
    """(algo, {system: run}) for each program on a graph; layouts are shared between programs."""
    kept: dict[bool, Layouts] = {}
    for algo in algos:
        make, symmetric = PROGRAMS[algo]
        symmetric = symmetric or graph in ("web", "web_union")
        if symmetric not in kept:
            kept[symmetric] = Layouts(*prepared(spark, sf_dir, graph, symmetric))
        yield algo, systems(kept[symmetric], make(), together)


def _table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def _seconds(run: engine.RunResult) -> float:
    return float(sum(r["seconds"] for r in run.rows))


def _io_seconds(run: engine.RunResult, bw: BandwidthProfile) -> float:
    ran = sum(r["ran_bytes"] for r in run.rows if r["choice"] == "sparse")
    return ran / bw.random_read + (run.total("read_bytes") - ran) / bw.seq_read + run.total("write_bytes") / bw.seq_write


def overall_time(spark: SparkSession, sf_dir: str, graph: str = "copurchase", algos: tuple[str, ...] = tuple(PROGRAMS)) -> DataFrame:
    """Measured seconds, modelled I/O seconds and scanned edges of every program and system on one graph; speedups of ours, and their mean and maximum over programs."""
    rows, cells = [], {}
    for algo, runs in runs_by_program(spark, sf_dir, graph, algos):
        ours = runs["ours"]
        for name, run in runs.items():
            cells.setdefault(name, {})[algo] = (_seconds(run), _io_seconds(run, OPTIONS.profile))
            rows.append((graph, algo, name, run.rounds, _seconds(run), _io_seconds(run, OPTIONS.profile), run.total("scan_rows"), _seconds(run) / max(_seconds(ours), 1e-9), _io_seconds(run, OPTIONS.profile) / max(_io_seconds(ours, OPTIONS.profile), 1e-12)))
    for name in ("state_only", "dependency_only"):
        wall, io = (measures.speedup({a: c[k] for a, c in cells["ours"].items()}, {a: c[k] for a, c in cells[name].items()}) for k in (0, 1))
        rows += [(graph, which, name, 0, 0.0, 0.0, 0, wall[which], io[which]) for which in ("mean", "max")]
    return _table(spark, rows, "graph string, algo string, system string, rounds int, seconds double, io_seconds double, edges_scanned long, speedup double, io_speedup double")


def runtime_breakdown(spark: SparkSession, sf_dir: str, graph: str = "copurchase") -> DataFrame:
    """Shares of measured task time in scans and outside of them."""
    rows = []
    for algo, runs in runs_by_program(spark, sf_dir, graph):
        for name, run in runs.items():
            b = measures.breakdown(run)
            rows.append((algo, name, b["io_share"], b["update_share"], b["choice_share"], b["task_s"], b["scan_s"]))
    return _table(spark, rows, "algo string, system string, io_share double, update_share double, choice_share double, task_s double, scan_s double")


def io_volume(spark: SparkSession, sf_dir: str, graph: str = "copurchase") -> DataFrame:
    """Bytes by the cost model's count, and edges that scans really returned; the systems run together, as none of these is a time."""
    rows = []
    for algo, runs in runs_by_program(spark, sf_dir, graph, together=True):
        scanned = max(1, runs["ours"].total("scan_rows"))
        rows += [(graph, algo, name, run.total("read_bytes"), run.total("write_bytes"), run.total("edges_read"), run.total("scan_rows"), measures.io_ratio(runs["ours"], run), run.total("scan_rows") / scanned) for name, run in runs.items()]
    return _table(spark, rows, "graph string, algo string, system string, bytes_read long, bytes_written long, edges_read long, edges_scanned long, ratio double, scan_ratio double")


def preprocessing_time(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = FIVE) -> DataFrame:
    rows = []
    for graph in names:
        raw = graphs.GRAPHS[graph](spark, sf_dir)
        n = graphs.vertex_count(raw)
        for system, layout in (("ours", "grid"), ("state_only", "two_copies"), ("dependency_only", "unsorted")):
            _, t = prep.preprocess(raw, n, P, layout)
            rows.append((graph, system, t.load_s, t.sort_s, t.write_s, t.copies, t.bytes_on_disk))
    return _table(spark, rows, "graph string, system string, load_s double, sort_s double, write_s double, copies int, bytes_on_disk long")


def update_ablation(spark: SparkSession, sf_dir: str, graph: str = "copurchase") -> DataFrame:
    rows = []
    for algo, (make, symmetric) in PROGRAMS.items():
        edges, n = prepared(spark, sf_dir, graph, symmetric)
        grid = prep.build_grid(edges, n, p=P)
        full = engine.run(make(), grid, replace(OPTIONS, buffer=buffer_for(grid, make())))
        for name, options in (("ours", None), ("no_advance", baselines.ABLATIONS["no_advance"]), ("no_selection", baselines.ABLATIONS["no_selection"])):
            run = full if options is None else engine.run(make(), grid, replace(OPTIONS, **options))
            rows.append((algo, name, _seconds(run), _io_seconds(run, OPTIONS.profile), measures.io_bytes(run), measures.io_ratio(full, run)))
        edges.unpersist()
    return _table(spark, rows, "algo string, system string, seconds double, io_seconds double, bytes long, ratio double")


def choice_per_round(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("web_union", "trade_sparse")) -> DataFrame:
    rows = []
    for graph in names:
        edges, n = prepared(spark, sf_dir, graph, True)
        grid = prep.build_grid(edges, n, p=P)
        for name, options in (("adaptive", {}), ("always_dense", baselines.ABLATIONS["always_dense"]), ("always_sparse", baselines.ABLATIONS["always_sparse"])):
            run = engine.run(programs.components(), grid, replace(OPTIONS, **options))
            rows += [(graph, name, r["round"], r["choice"], r["active"], r["dense_us"], r["sparse_us"], r["read_bytes"], r["seconds"]) for r in run.rows]
        edges.unpersist()
    return _table(spark, rows, "graph string, system string, round int, choice string, active long, dense_us long, sparse_us long, read_bytes long, seconds double")


def choice_overhead(spark: SparkSession, sf_dir: str, graph: str = "copurchase") -> DataFrame:
    rows = []
    for algo, (make, symmetric) in PROGRAMS.items():
        edges, n = prepared(spark, sf_dir, graph, symmetric)
        o = measures.overhead(engine.run(make(), prep.build_grid(edges, n, p=P), OPTIONS))
        rows.append((algo, o["decision_s"], o["saved_io_s"]))
        edges.unpersist()
    return _table(spark, rows, "algo string, eval_seconds double, saved_io_seconds double")


def buffering(spark: SparkSession, sf_dir: str, graph: str = "web_union", fraction: float = 0.05, policies: tuple[str, ...] = ("none", "if_lower", "fifo", "all"), algos: tuple[str, ...] = tuple(PROGRAMS), p: int = 8) -> DataFrame:
    """Every program with a buffer of a share of the graph, by policy; more intervals than elsewhere, so that a block fits the share."""
    rows = []
    edges, n = prepared(spark, sf_dir, graph, True)
    grid = prep.build_grid(edges, n, p=p)
    edges.unpersist()  # the runs read the grid, and hold its blocks
    for algo in algos:
        make = PROGRAMS[algo][0]
        for name in policies:
            buffer = None if name == "none" else buffer_for(grid, make(), fraction, name)
            run = engine.run(make(), grid, replace(OPTIONS, policy="dense", buffer=buffer))
            rows.append((graph, algo, name, _seconds(run), measures.io_bytes(run), run.total("edges_read"), run.total("scan_rows"), run.total("buffer_hits"), buffer.evictions if buffer else 0))
    return _table(spark, rows, "graph string, algo string, buffer string, seconds double, bytes long, edges_read long, edges_scanned long, hits int, evictions int")


def budget_sweep(spark: SparkSession, sf_dir: str, graph: str = "copurchase", percents: tuple[int, ...] = (0, 1, 5, 10, 25, 100)) -> DataFrame:
    edges, n = prepared(spark, sf_dir, graph, True)
    grid = prep.build_grid(edges, n, p=8)
    rows = []
    for percent in percents:
        run = engine.run(programs.components(), grid, replace(OPTIONS, policy="dense", buffer=buffer_for(grid, programs.components(), percent / 100)))
        rows.append((percent, measures.io_bytes(run), run.total("edges_read"), run.total("buffer_hits")))
    edges.unpersist()
    return _table(spark, rows, "budget_percent int, bytes long, edges_read long, hits int")


def interval_sweep(spark: SparkSession, sf_dir: str, graph: str = "copurchase", ps: tuple[int, ...] = (1, 2, 4, 8, 16)) -> DataFrame:
    edges, n = prepared(spark, sf_dir, graph, True)
    rows = []
    for p in ps:
        grid = prep.build_grid(edges, n, p=p, index=False)
        run = engine.run(programs.components(), grid, replace(OPTIONS, policy="dense"))
        rows.append((p, grid.trailing / max(1, grid.m), (p - 1) / (2 * p), measures.io_bytes(run), run.total("edges_read")))
    edges.unpersist()
    return _table(spark, rows, "p int, trailing_share double, even_share double, bytes long, edges_read long")


def bandwidth_sweep(spark: SparkSession, sf_dir: str, graph: str = "copurchase", ratios: tuple[int, ...] = (1, 5, 10, 50, 100)) -> DataFrame:
    """First active share (of every k-th vertex) at which sparse access is chosen, by ratio of sequential to random bandwidth."""
    edges, n = prepared(spark, sf_dir, graph, False)
    deg = prep.degrees(edges, prep.vertices_of(spark, n)).withColumn("iv", prep.interval_of(F.col("vid"), n, P))
    m = edges.count()
    found = {k: frontier_stats(deg.filter(F.col("vid") % k == 0), 24, 4096) for k in (1, 2, 4, 8, 16, 32, 64, 128)}
    rows = []
    for ratio in ratios:
        bw = BandwidthProfile(150e6 / ratio, 150e6 / ratio, 150e6, 150e6)
        chosen = [k for k, f in found.items() if choose_access(f.seq, f.ran, Sizes(n, m), bw).choice == "sparse"]
        rows.append((ratio, min(chosen) if chosen else None))
    edges.unpersist()
    return _table(spark, rows, "seq_to_random int, first_sparse_step int")


def scale_sweep(spark: SparkSession, sf_dir: str, graph: str = "copurchase") -> DataFrame:
    """Seconds and bytes at the scales that lie beside the one given."""
    root, rows = sf_dir.rstrip("/").rpartition("/")[0], []
    for sf in ("sf0.001", "sf0.01", sf_dir.rstrip("/").rpartition("/")[2]):
        if any(r[0] == sf for r in rows):
            continue
        edges, n = prepared(spark, f"{root}/{sf}", graph, True)
        began = time.perf_counter()
        run = engine.run(programs.components(), prep.build_grid(edges, n, p=P), OPTIONS)
        rows.append((sf, n, edges.count(), run.rounds, time.perf_counter() - began, measures.io_bytes(run)))
        edges.unpersist()
    return _table(spark, rows, "scale string, n long, m long, rounds int, seconds double, bytes long")


def order_sensitivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shares of leading blocks, and reads, for the session graph forwards, backwards, and under scattered ids."""
    rows = []
    for name in ("session", "session_rev", "scattered"):
        edges = graphs.GRAPHS["session" if name == "scattered" else name](spark, sf_dir)
        n = graphs.vertex_count(edges)
        if name == "scattered":
            order = prep.densify_labels(prep.vertices_of(spark, n).select(F.concat(F.md5(F.encode(F.col("vid").cast("string"), "utf-8")), F.lit(":"), F.col("vid")).alias("label")), "label")
            edges = prep.relabelled(edges, order.select(F.split("label", ":")[1].cast("long").alias("vid"), F.col("vid").alias("new_vid")))
        grid = prep.build_grid(prep.canonical(edges), n, p=P)
        run = engine.run(programs.page_rank(4), grid, replace(OPTIONS, policy="dense"))
        lead = sum(b.edges for b in grid.blocks if b.kind == "leading")
        rows.append((name, lead / max(1, grid.m), grid.trailing / max(1, grid.m), measures.io_bytes(run), measures.advance_share(run)))
    return _table(spark, rows, "ids string, leading_share double, trailing_share double, bytes long, advance_share double")


def choice_accuracy(spark: SparkSession, sf_dir: str, graph: str = "trade_sparse") -> DataFrame:
    """The rounds' choices against runs forced either way: by rows that scans returned, by their time, by seconds."""
    edges, n = prepared(spark, sf_dir, graph, True)
    grid = prep.build_grid(edges, n, p=P)
    adaptive, dense, sparse = (engine.run(programs.components(), grid, replace(OPTIONS, policy=policy, advance=False)) for policy in ("adaptive", "dense", "sparse"))
    edges.unpersist()
    found = [(cost, measures.choice_accuracy(adaptive, dense, sparse, cost)) for cost in ("scan_rows", "scan_ms", "seconds")]
    return _table(spark, [(graph, adaptive.rounds, cost, x["accuracy"], x["regret"]) for cost, x in found], "graph string, rounds int, by string, accuracy double, regret double")


def rank_error(spark: SparkSession, sf_dir: str, graph: str = "copurchase") -> DataFrame:
    """Distance of accumulated ranks from plain ones by threshold."""
    edges, n = prepared(spark, sf_dir, graph, False)
    grid = prep.build_grid(edges, n, p=P)
    exact = engine.run(programs.page_rank(20), grid, OPTIONS).values
    rows = []
    for theta in (10_000, 10_000_000, 100_000_000):
        e = measures.rank_error(engine.run(programs.page_rank_delta(theta), grid, OPTIONS).values, exact)
        rows.append((theta, e["l1"], e["linf"], e["top_overlap"]))
    edges.unpersist()
    return _table(spark, rows, "theta long, l1 double, linf double, top_overlap double")


def _on(report: Callable[..., DataFrame], graph: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: report(spark, sf_dir, graph)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {f"exp_overall_{g}": _on(overall_time, g) for g in FIVE}
    found |= {f"exp_io_volume_{g}": _on(io_volume, g) for g in ("copurchase", "web")}
    found |= {f"exp_buffering_{g}": _on(buffering, g) for g in ("web_union", "copurchase")}
    others = (runtime_breakdown, preprocessing_time, update_ablation, choice_per_round, choice_overhead, budget_sweep, interval_sweep, bandwidth_sweep, scale_sweep, order_sensitivity, choice_accuracy, rank_error)
    return found | {f"exp_{f.__name__}": f for f in others}
