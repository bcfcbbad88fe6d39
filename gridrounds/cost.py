"""Pricing the two ways of reading edges, and choosing between them."""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrounds.prep import StoredGrid
from gridrounds.programs import VertexProgram

#: Most spans of ids in which a frontier is reported to the driver, beside one for each interval.
SPANS = 4096
WIDTHS = {"bigint": 8, "long": 8, "double": 8, "int": 4, "decimal(38,0)": 16}


@dataclass(frozen=True)
class BandwidthProfile:
    """Bytes per second: random and sequential, read and write.  Random writing enters neither cost."""

    random_read: float
    random_write: float
    seq_read: float
    seq_write: float


PRESETS = {
    "hdd": BandwidthProfile(15e6, 15e6, 150e6, 150e6),
    "ssd": BandwidthProfile(400e6, 300e6, 2e9, 1.5e9),
    "object_store": BandwidthProfile(50e6, 50e6, 500e6, 300e6),
}


@dataclass(frozen=True)
class Sizes:
    """What a round moves: vertices, edges, bytes of an edge, a vertex value and a weight."""

    n: int
    m: int
    edge: int = 16
    value: int = 8
    weight: int = 8

    @property
    def per_edge(self) -> int:
        return self.edge + self.weight


@dataclass(frozen=True)
class Decision:
    choice: str
    dense_s: float
    sparse_s: float
    seq_bytes: int
    ran_bytes: int


@dataclass(frozen=True)
class Frontier:
    """What is known of the active vertices: per interval (interval, vertices, edges, least id, largest id), bytes by access, and the spans of ids that hold them all."""

    intervals: tuple[tuple[int, int, int, int, int], ...]
    seq: int
    ran: int
    spans: tuple[tuple[int, int], ...] = ()

    def ranges(self, most: int) -> list[tuple[int, int]]:
        """The spans, merged over their smallest gaps until `most` are left."""
        spans = sorted(self.spans or ((lo, hi) for _, _, _, lo, hi in self.intervals))
        gaps = sorted(range(1, len(spans)), key=lambda i: spans[i - 1][1] - spans[i][0])[: most - 1]
        cuts = [0, *sorted(gaps), len(spans)]
        return [(spans[a][0], spans[b - 1][1]) for a, b in zip(cuts, cuts[1:]) if b > a]

    @property
    def vertices(self) -> int:
        return sum(i[1] for i in self.intervals)

    @property
    def edges(self) -> int:
        return sum(i[2] for i in self.intervals)


def record_sizes(program: VertexProgram, grid: StoredGrid) -> Sizes:
    """Logical sizes, from the schema; a program without weights reads none."""
    return Sizes(grid.n, grid.m, 16, sum(WIDTHS.get(t, 8) for t in program.values.values()), 8 if program.weighted else 0)


def measured_sizes(program: VertexProgram, grid: StoredGrid, edge_bytes: int) -> Sizes:
    """Stored bytes per edge instead of logical ones, weight included."""
    return Sizes(grid.n, grid.m, max(1, edge_bytes // max(1, grid.m)), sum(WIDTHS.get(t, 8) for t in program.values.values()), 0)


def dense_cost(sizes: Sizes, bw: BandwidthProfile) -> float:
    """Seconds to stream all values and edges and to write the values."""
    values = sizes.n * sizes.value
    return (values + sizes.m * sizes.per_edge) / bw.seq_read + values / bw.seq_write


def pair_cost(sizes: Sizes, trailing: int, bw: BandwidthProfile, overflow: int = 0) -> float:
    """Seconds of one round of a dense pair: the mean of its full and its partial pass.

    `overflow` are bytes held between the passes beyond what memory takes: they are written and read once more.
    """
    values = sizes.n * sizes.value
    return (2 * values + (sizes.m + trailing) * sizes.per_edge + overflow) / 2 / bw.seq_read + (2 * values + overflow) / 2 / bw.seq_write


def sparse_cost(seq: int, ran: int, sizes: Sizes, bw: BandwidthProfile) -> float:
    """Seconds to read active edges by access kind, values and vertex index, and to write the values."""
    values = sizes.n * sizes.value
    return ran / bw.random_read + seq / bw.seq_read + 2 * values / bw.seq_read + values / bw.seq_write


def choose_access(seq: int, ran: int, sizes: Sizes, bw: BandwidthProfile, trailing: int | None = None, overflow: int = 0) -> Decision:
    """Sparse if it costs no more; with `trailing`, dense is priced as half a pair."""
    dense = dense_cost(sizes, bw) if trailing is None else pair_cost(sizes, trailing, bw, overflow)
    sparse = sparse_cost(seq, ran, sizes, bw)
    return Decision("sparse" if sparse <= dense else "dense", dense, sparse, seq, ran)


def runs_of(active: DataFrame, contiguity: str = "id", stripe: int = 1 << 20) -> DataFrame:
    """Runs of active vertices (vid, iv, deg, and offset for contiguity by offset): iv, first, last, vertices, edges.

    Runs end at interval and stripe borders, so no window sees more than a stripe.
    """
    keyed = active.withColumn("stripe", F.floor(F.col("vid") / stripe))
    if contiguity == "id":
        by = Window.partitionBy("iv", "stripe").orderBy("vid")
        run = F.col("vid") - F.row_number().over(by)
        found = keyed.withColumn("run", run)
    else:
        by = Window.partitionBy("iv", "stripe").orderBy("offset", "vid")
        starts = F.when(F.col("offset") == F.lag(F.col("offset") + F.col("deg")).over(by), 0).otherwise(1)
        found = keyed.withColumn("starts", starts).withColumn("run", F.sum("starts").over(by))
    return found.groupBy("iv", "stripe", "run").agg(F.min("vid").alias("first"), F.max("vid").alias("last"), F.count("*").alias("vertices"), F.sum("deg").alias("edges"))


def split_access(runs: DataFrame, per_edge: int, run_bytes: int) -> DataFrame:
    """Per interval: vertices, edges, id bounds, and bytes read in sequence (runs of at least run_bytes) or at random."""
    size = F.col("edges") * per_edge
    return runs.groupBy("iv").agg(
        F.sum("vertices").alias("vertices"), F.sum("edges").alias("edges"), F.min("first").alias("first"), F.max("last").alias("last"),
        F.sum(F.when(size >= run_bytes, size).otherwise(0)).alias("seq"), F.sum(F.when(size < run_bytes, size).otherwise(0)).alias("ran"),
    )


def block_split(frontier: DataFrame, index: DataFrame, per_edge: int, run_bytes: int) -> tuple[int, int]:
    """(seq, ran) when every piece of a vertex's edges in a block is a read of its own."""
    pieces = index.join(frontier.select(F.col("vid").alias("src")), "src").select((F.col("src_iv") * 65536 + F.col("dst_iv")).alias("iv"), F.col("src").alias("vid"), "offset", F.col("cnt").alias("deg"))
    r = split_access(runs_of(pieces, "offset"), per_edge, run_bytes).agg(F.sum("seq").alias("seq"), F.sum("ran").alias("ran")).first()
    return int(r["seq"] or 0), int(r["ran"] or 0)


def few_stats(rows: list[tuple[int, int, int]], per_edge: int, run_bytes: int) -> Frontier:
    """frontier_stats of at most SPANS vertices (vid, interval, degree), which one job without a shuffle has brought to the driver."""
    intervals: dict[int, list[int]] = {}
    spans: list[list[int]] = []
    sizes: list[int] = []
    last: tuple[int, int] | None = None
    for vid, iv, deg in sorted(rows):
        if last == (vid - 1, iv):
            spans[-1][1], sizes[-1] = vid, sizes[-1] + deg * per_edge
        else:
            spans.append([vid, vid])
            sizes.append(deg * per_edge)
        last = (vid, iv)
        x = intervals.setdefault(iv, [iv, 0, 0, vid, vid])
        x[1], x[2], x[4] = x[1] + 1, x[2] + deg, vid
    return Frontier(tuple(tuple(x) for x in intervals.values()), sum(s for s in sizes if s >= run_bytes), sum(s for s in sizes if s < run_bytes), tuple((a, b) for a, b in spans))


def frontier_stats(frontier: DataFrame, per_edge: int, run_bytes: int, contiguity: str = "id", n: int | None = None) -> Frontier:
    """At most SPANS rows, and one for each interval, reach the driver; without n, one for each interval."""
    cols = ["vid", "iv", F.col("out_deg").alias("deg")] + (["offset"] if contiguity != "id" else [])
    width = max(1, -(-n // SPANS)) if n else 1 << 62
    size = F.col("edges") * per_edge
    rows = (
        runs_of(frontier.select(*cols), contiguity).groupBy("iv", F.floor(F.col("first") / width).alias("span"))
        .agg(
            F.sum("vertices").alias("vertices"), F.sum("edges").alias("edges"), F.min("first").alias("first"), F.max("last").alias("last"),
            F.sum(F.when(size >= run_bytes, size).otherwise(0)).alias("seq"), F.sum(F.when(size < run_bytes, size).otherwise(0)).alias("ran"),
        )
        .collect()
    )
    by_iv: dict[int, list] = {}
    for r in rows:
        by_iv.setdefault(r["iv"], []).append(r)
    intervals = tuple((iv, sum(r["vertices"] for r in x), sum(r["edges"] for r in x), min(r["first"] for r in x), max(r["last"] for r in x)) for iv, x in sorted(by_iv.items()))
    return Frontier(intervals, int(sum(r["seq"] for r in rows)), int(sum(r["ran"] for r in rows)), tuple((r["first"], r["last"]) for r in rows))


def measure_profile(spark: SparkSession, grid: StoredGrid) -> BandwidthProfile:
    """Bandwidths of this cluster's storage, from one full and one selective read of a grid, and one write."""
    from gridrounds.session import scratch_path

    def timed(df: DataFrame) -> float:
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        return max(time.perf_counter() - began, 1e-3)

    full = timed(grid.edges())
    few = [b for b in grid.blocks if b.edges][:1]
    picked = grid.edges().filter(f"src_iv = {few[0].src_iv} and dst_iv = {few[0].dst_iv} and src % 8 = 0") if few else grid.edges()
    some = timed(picked)
    share = (few[0].edges / 8 if few else grid.m) or 1
    began = time.perf_counter()
    grid.degrees().write.parquet(scratch_path(spark, "probe"))
    wrote = max(time.perf_counter() - began, 1e-3)
    seq = max(1.0, grid.m * 24 / full)
    ran = min(seq, max(1.0, share * 24 / some))
    write = max(1.0, grid.n * 16 / wrote)
    return BandwidthProfile(ran, write, seq, write)
