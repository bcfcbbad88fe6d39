"""Preprocessing: canonical edges, intervals, the grid of source-sorted blocks, its index, degrees and statistics."""

from __future__ import annotations

import json
import math
import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict, dataclass, field, replace

from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrounds.session import scratch_path

#: Rows of a page and edges of a task (and file) in stored blocks: small pages, so that reads by source skip what they do not ask for.
PAGE_ROWS, TASK_EDGES = 512, 4_000_000
#: Edges that are worth a task of their own as long as cores are idle.
LEAST_EDGES = 500_000
#: Ids of a stripe; no window over sources sees more than one.
STRIPE = 1 << 16
EDGE_SCHEMA = "src long, dst long, w long, dst_iv int, src_iv int"


@dataclass(frozen=True)
class Block:
    src_iv: int
    dst_iv: int
    edges: int
    min_src: int
    max_src: int

    @property
    def kind(self) -> str:
        return "leading" if self.src_iv < self.dst_iv else "diagonal" if self.src_iv == self.dst_iv else "trailing"


@dataclass(frozen=True)
class PrepTimes:
    load_s: float
    sort_s: float
    write_s: float
    copies: int
    bytes_on_disk: int


@dataclass
class StoredGrid:
    """Handle of a prepared graph: paths and sizes only."""

    spark: SparkSession
    path: str
    n: int
    m: int
    p: int
    weighted: bool = True
    cuts: tuple[int, ...] = ()
    blocks: tuple[Block, ...] = field(default=(), repr=False)
    source_copy: str | None = None  # a second copy, by source, for reads of active edges
    secondary: str | None = None  # a stored copy of the trailing edges
    _read: dict[str, DataFrame] = field(default_factory=dict, repr=False, compare=False)

    def _stored(self, path: str, schema: str) -> DataFrame:
        """A stored part; its files are listed once, as they never change."""
        if path not in self._read:
            self._read[path] = self.spark.read.schema(schema).parquet(path)
        return self._read[path]

    def edges(self, weight: bool = True) -> DataFrame:
        read = self._stored(f"{self.path}/edges", EDGE_SCHEMA)
        return read if weight else read.drop("w")

    def active_edges(self, weight: bool = True) -> DataFrame:
        """Edges for reads by source: the copy by source, if there is one."""
        if self.source_copy is None:
            return self.edges(weight)
        read = self._stored(self.source_copy, "src long, dst long, w long, src_iv int, dst_iv int")
        return read.select("src", "dst", "w", "dst_iv", "src_iv") if weight else read.select("src", "dst", "dst_iv", "src_iv")

    def trailing_edges(self, weight: bool = True) -> DataFrame:
        """Edges whose source interval comes after the destination's: the stored copy, or the grid's own blocks."""
        if self.secondary is None:
            return self.edges(weight).filter("src_iv > dst_iv")
        read = self._stored(self.secondary, EDGE_SCHEMA)
        return read if weight else read.drop("w")

    def degrees(self) -> DataFrame:
        return self._stored(f"{self.path}/degrees", "vid long, iv int, out_deg long, in_deg long")

    def index(self) -> DataFrame:
        return self._stored(f"{self.path}/index", "src_iv int, dst_iv int, src long, offset long, cnt long")

    def interval(self, vid: Column) -> Column:
        return interval_of(vid, self.n, self.p, self.cuts)

    @property
    def trailing(self) -> int:
        return sum(b.edges for b in self.blocks if b.kind == "trailing")


def interval_of(vid: Column, n: int, p: int, cuts: tuple[int, ...] | list[int] = ()) -> Column:
    """Interval of a vertex: equal widths, or the cut points given (the first ids of intervals 1, 2, ...)."""
    if cuts:
        return sum((vid >= c).cast("int") for c in cuts)
    n = max(n, 1)
    if n * p < 1 << 62:
        return F.call_function("div", vid * p, F.lit(n).cast("long")).cast("int")
    return F.least(F.call_function("div", vid, F.lit(-(-n // p)).cast("long")), F.lit(p - 1)).cast("int")


def balanced_cuts(degrees: DataFrame, n: int, p: int, stripes: int = 4096) -> list[int]:
    """Cut points that give intervals about equal in-edges, from a histogram over id stripes."""
    width = max(1, math.ceil(n / stripes))
    rows = degrees.groupBy(F.floor(F.col("vid") / width).alias("stripe")).agg(F.sum("in_deg").alias("edges")).orderBy("stripe").collect()
    total, seen, cuts = sum(r["edges"] for r in rows), 0, []
    for r in rows:
        seen += r["edges"]
        while len(cuts) < p - 1 and total and seen >= total * (len(cuts) + 1) / p:
            cuts.append(int((r["stripe"] + 1) * width))
    while len(cuts) < p - 1:
        cuts.append(n)
    return cuts


def choose_p(n: int, m: int, value_bytes: int, edge_bytes: int, budget_bytes: int) -> int:
    """Fewest intervals with which a block of evenly spread edges, and its two intervals' values, fit the budget."""
    p = 1
    while p < 4096 and math.ceil(m / (p * p)) * edge_bytes + 2 * math.ceil(n / p) * value_bytes > budget_bytes:
        p += 1
    return p


def canonical(edges: DataFrame, symmetric: bool = False, agg: str = "min", loops: bool = False) -> DataFrame:
    """One edge per (src, dst), self loops left out unless asked for, both directions if symmetric; parallel weights by agg."""
    found = edges.select(*(F.col(c).cast("long").alias(c) for c in ("src", "dst", "w")))
    if symmetric:
        found = found.unionByName(found.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    if not loops:
        found = found.filter("src <> dst")
    return found.groupBy("src", "dst").agg({"min": F.min, "max": F.max, "sum": F.sum}[agg]("w").alias("w"))


def densify_labels(labels: DataFrame, column: str, start: int = 0) -> DataFrame:
    """(column, vid): dense numbers from start in label order, range by range; only the ranges' counts meet in one place."""
    parts = int(labels.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = labels.select(column).repartitionByRange(parts, column).withColumn("__part", F.spark_partition_id())
    counts = ranged.groupBy("__part").agg(F.count("*").alias("__n"))
    before = counts.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    place = F.row_number().over(Window.partitionBy("__part").orderBy(column))
    return ranged.withColumn("__place", place).join(F.broadcast(before), "__part").select(column, (F.col("__before") + F.col("__place") - 1 + start).cast("long").alias("vid"))


def densify(edges: DataFrame, src: str, dst: str) -> tuple[DataFrame, DataFrame]:
    """Edges over dense ids, and the (key, vid) table, for endpoints of any ordered type."""
    keys = edges.select(F.col(src).alias("key")).union(edges.select(F.col(dst).alias("key"))).distinct()
    ids = densify_labels(keys, "key")
    others = [c for c in edges.columns if c not in (src, dst)]
    half = edges.join(ids.select(F.col("key").alias(src), F.col("vid").alias("__s")), src)
    return half.join(ids.select(F.col("key").alias(dst), F.col("vid").alias("__d")), dst).select(F.col("__s").alias("src"), F.col("__d").alias("dst"), *others), ids


def vertices_of(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("vid"))


def degrees(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """vid, out_deg, in_deg of every vertex, those without edges too."""
    each = edges.select(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(edges.select("dst", F.lit(0), F.lit(1)))
    counted = each.groupBy("vid").agg(F.sum("o").alias("out_deg"), F.sum("i").alias("in_deg"))
    return vertices.join(counted, "vid", "left").select("vid", F.coalesce("out_deg", F.lit(0)).cast("long").alias("out_deg"), F.coalesce("in_deg", F.lit(0)).cast("long").alias("in_deg"))


def blocked(edges: DataFrame, n: int, p: int, cuts: tuple[int, ...] = ()) -> DataFrame:
    return edges.withColumns({"src_iv": interval_of(F.col("src"), n, p, cuts), "dst_iv": interval_of(F.col("dst"), n, p, cuts)})


def index_of(blocks: DataFrame, n: int | None = None) -> DataFrame:
    """Per block and source: offset of its first edge in the block, and its number of edges.

    Offsets are summed within stripes of ids, and stripes within blocks, so that no task sees a whole block.
    """
    counts = blocks.groupBy("src_iv", "dst_iv", "src").agg(F.count("*").alias("cnt"))
    block = ["src_iv", "dst_iv"]

    def upto(frame: DataFrame, by: list[str], order: str, value: str) -> Column:
        return F.coalesce(F.sum(value).over(Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))

    if n is not None and n <= STRIPE:
        return counts.select(*block, "src", upto(counts, block, "src", "cnt").alias("offset"), "cnt")
    striped = counts.withColumn("stripe", F.floor(F.col("src") / STRIPE))
    sums = striped.groupBy(*block, "stripe").agg(F.sum("cnt").alias("in_stripe"))
    starts = sums.select(*block, "stripe", upto(sums, block, "stripe", "in_stripe").alias("start"))
    within = striped.withColumn("within", upto(striped, [*block, "stripe"], "src", "cnt"))
    return within.join(starts, [*block, "stripe"]).select(*block, "src", (F.col("start") + F.col("within")).alias("offset"), "cnt")


def block_stats(blocks: DataFrame) -> DataFrame:
    return blocks.groupBy("src_iv", "dst_iv").agg(F.count("*").alias("edges"), F.min("src").alias("min_src"), F.max("src").alias("max_src"))


def write_blocks(blocks: DataFrame, path: str, *, sort: tuple[str, ...] = ("src", "dst"), by: tuple[str, str] = ("dst_iv", "src_iv"), edges: int | None = None, task_edges: int = TASK_EDGES) -> None:
    """One directory per block, rows in the order given.

    Of more edges than a task should have, or than keep one core busy, ranges of the order are dealt to tasks, so that a
    block, and a hub's edges, become several files, each of one range of sources.
    """
    cores = blocks.sparkSession.sparkContext.defaultParallelism
    tasks = 0 if edges is None else max(-(-edges // task_edges), min(cores, edges // LEAST_EDGES))
    if sort and tasks > 1:
        dealt = blocks.repartitionByRange(tasks, *by, *sort)
    elif tasks > 1:
        dealt = blocks.repartition(*by, F.pmod(F.xxhash64("src", "dst"), F.lit(tasks)))
    else:
        dealt = blocks.repartition(*by)
    if sort:
        dealt = dealt.sortWithinPartitions(*by, *sort)
    dealt.select("src", "dst", "w", *by).write.option("parquet.page.row.count.limit", PAGE_ROWS).partitionBy(*by).parquet(path)


def build_grid(edges: DataFrame, n: int, path: str | None = None, p: int | None = 4, cuts: tuple[int, ...] = (), index: bool = True, budget_bytes: int | None = None, task_edges: int = TASK_EDGES) -> StoredGrid:
    """Writes the grid, its index, the degrees and the metadata; edges must be canonical, ids 0..n-1.

    Without p, it is the fewest intervals with which a block and its values fit budget_bytes.
    """
    spark = edges.sparkSession
    path = path or scratch_path(spark, "grid")
    m = edges.count()
    if p is None:
        p = choose_p(n, m, 8, 24, budget_bytes or max(1, m * 24 // 20))
    write_blocks(blocked(edges, n, p, cuts), f"{path}/edges", edges=m, task_edges=task_edges)
    stored = spark.read.schema(EDGE_SCHEMA).parquet(f"{path}/edges")
    jobs = [lambda: degrees(stored, vertices_of(spark, n)).select("vid", interval_of(F.col("vid"), n, p, cuts).alias("iv"), "out_deg", "in_deg").write.parquet(f"{path}/degrees")]
    if index:
        jobs.append(lambda: index_of(stored, n).write.parquet(f"{path}/index"))
    with ThreadPoolExecutor(3) as pool:  # independent passes over the stored blocks
        waiting = [pool.submit(inheritable_thread_target(spark)(job)) for job in jobs]
        stats = [Block(**r.asDict()) for r in block_stats(stored).orderBy("dst_iv", "src_iv").collect()]
        for w in waiting:
            w.result()
    grid = StoredGrid(spark, path, n, sum(b.edges for b in stats), p, True, tuple(cuts), tuple(stats))
    meta = {"n": n, "m": grid.m, "p": p, "cuts": list(cuts), "blocks": [asdict(b) for b in stats]}
    spark.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.text(f"{path}/meta")
    return grid


def build_two_copies(edges: DataFrame, n: int, p: int = 4, grid: StoredGrid | None = None) -> StoredGrid:
    """The grid (a stored one of the same edges, if given) and a second copy of the edges by source, both sorted."""
    grid = build_grid(edges, n, p=p) if grid is None else replace(grid)
    write_blocks(blocked(edges, n, p), f"{grid.path}/by_source", sort=("src", "dst"), by=("src_iv", "dst_iv"), edges=grid.m)
    grid.source_copy = f"{grid.path}/by_source"
    return grid


def build_unsorted(edges: DataFrame, n: int, p: int = 4, secondary: str = "copy") -> StoredGrid:
    """One unsorted copy; trailing edges stored once more, or as a view of it."""
    spark = edges.sparkSession
    path = scratch_path(spark, "unsorted")
    blocks, m = blocked(edges, n, p), edges.count()
    write_blocks(blocks, f"{path}/edges", sort=(), edges=m)
    if secondary == "copy":
        write_blocks(blocks.filter("src_iv > dst_iv"), f"{path}/secondary", sort=(), edges=m)
    stored = spark.read.schema(EDGE_SCHEMA).parquet(f"{path}/edges")
    degrees(stored, vertices_of(spark, n)).withColumn("iv", interval_of(F.col("vid"), n, p)).select("vid", "iv", "out_deg", "in_deg").write.parquet(f"{path}/degrees")
    stats = tuple(Block(**r.asDict()) for r in block_stats(stored).collect())
    return StoredGrid(spark, path, n, sum(b.edges for b in stats), p, True, (), stats, secondary=f"{path}/secondary" if secondary == "copy" else None)


def open_grid(spark: SparkSession, path: str) -> StoredGrid:
    """An existing grid; nothing is computed again."""
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    return StoredGrid(spark, path, meta["n"], meta["m"], meta["p"], True, tuple(meta["cuts"]), tuple(Block(**b) for b in meta["blocks"]))


def _bytes_under(spark: SparkSession, path: str) -> int:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


def preprocess(raw: DataFrame, n: int, p: int = 4, layout: str = "grid", path: str | None = None) -> tuple[str, PrepTimes]:
    """Raw edges to a stored layout, timed in three parts: loading, ordering, and writing with all that the runs need beside the edges.

    grid: sorted blocks, index and degrees; two_copies: sorted by source and by destination, and degrees; unsorted:
    blocks, the trailing ones once more, and degrees.
    """
    spark = raw.sparkSession
    path = path or scratch_path(spark, f"prep-{layout}")
    began = time.perf_counter()
    loaded = canonical(raw).persist()
    loaded.count()
    at_load = time.perf_counter()
    blocks = blocked(loaded, n, p)
    trailing = blocks.filter("src_iv > dst_iv")
    orders = {
        "grid": [(blocks, ("dst_iv", "src_iv"), ("src", "dst"))],
        "unsorted": [(blocks, ("dst_iv", "src_iv"), ()), (trailing, ("dst_iv", "src_iv"), ())],
        "two_copies": [(blocks, ("src_iv", "dst_iv"), ("src", "dst")), (blocks, ("dst_iv", "src_iv"), ("dst", "src"))],
    }[layout]
    ordered = []
    for rows, by, sort in orders:
        dealt = rows.repartition(*by)
        ordered.append((dealt.sortWithinPartitions(*by, *sort) if sort else dealt).persist())
        ordered[-1].count()
    at_sort = time.perf_counter()
    for k, (rows, (_, by, _)) in enumerate(zip(ordered, orders)):
        rows.select("src", "dst", "w", *by).write.option("parquet.page.row.count.limit", PAGE_ROWS).partitionBy(*by).parquet(f"{path}/copy{k}")
    degrees(loaded, vertices_of(spark, n)).write.parquet(f"{path}/degrees")
    if layout == "grid":
        index_of(ordered[0], n).write.parquet(f"{path}/index")
    at_write = time.perf_counter()
    for frame in (loaded, *ordered):
        frame.unpersist()
    return path, PrepTimes(at_load - began, at_sort - at_load, at_write - at_sort, sum(rows is blocks for rows, _, _ in orders), _bytes_under(spark, path))


def build_bucketed(edges: DataFrame, state: DataFrame, name: str, buckets: int = 8) -> tuple[str, str]:
    """Edges and state as tables (in the shared folder) bucketed by source, so that their join needs no exchange."""
    path = scratch_path(edges.sparkSession, "bucketed")
    edges.write.mode("overwrite").option("path", f"{path}/edges").bucketBy(buckets, "src").sortBy("src").saveAsTable(f"{name}_edges")
    state.write.mode("overwrite").option("path", f"{path}/state").bucketBy(buckets, "vid").sortBy("vid").saveAsTable(f"{name}_state")
    return f"{name}_edges", f"{name}_state"


def relabelled(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Edges over new ids; order is (vid, new_vid)."""
    a, b = order.select(F.col("vid").alias("src"), F.col("new_vid").alias("__s")), order.select(F.col("vid").alias("dst"), F.col("new_vid").alias("__d"))
    return edges.join(a, "src").join(b, "dst").select(F.col("__s").alias("src"), F.col("__d").alias("dst"), "w")
