"""The main loop: per round (or pair of rounds) price, choose, read, update, push ahead.

State is one row per vertex: values, `sent` (its edges were read this round) and
`changed` (it has a new value).  A changed vertex is either served (its new
value has been pushed ahead from edges already read) or in the next frontier.
Messages pushed ahead live in a table of their own, so that values of the round
under way never mix with those of the next.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from gridrounds import rounds as R
from gridrounds.buffer import BlockBuffer, KeptBlocks, is_one_of, priorities
from gridrounds.cost import PRESETS, SPANS, BandwidthProfile, Frontier, block_split, choose_access, dense_cost, few_stats, frontier_stats, pair_cost, record_sizes, sparse_cost
from gridrounds.plans.inspect import scans_by_label, task_times
from gridrounds.prep import StoredGrid
from gridrounds.programs import VertexProgram
from gridrounds.session import pinned, scratch_path

LEDGER = (
    "round int, choice string, half int, active bigint, active_edges bigint, seq_bytes bigint, ran_bytes bigint, dense_us bigint, sparse_us bigint, "
    "read_bytes bigint, write_bytes bigint, edges_read bigint, edges_advanced bigint, held_bytes bigint, buffer_hits int, decision_us bigint, seconds double, "
    "task_ms bigint, scan_rows bigint, scan_files bigint, scan_ms double"
)
FIELDS = [c.split()[0] for c in LEDGER.split(", ")]
SCANNED = {"scan_rows": "rows", "scan_files": "files", "scan_ms": "scan_ms"}
MEASURED = {*SCANNED, "task_ms"}


@dataclass(frozen=True)
class Options:
    """policy: adaptive, dense or sparse.  advance: push ahead.  schedule of a dense pair's first half: wave, group, column, or auto.

    A wave is one job, which holds all leading and diagonal blocks for the second half; a column schedule holds the
    diagonal ones alone and scans every leading block once, for both rounds.  auto takes a wave if what it holds fits
    hold_bytes (by default half of the executors' memory for data), else columns.  direction: push sends along the
    edges of the frontier; pull has destinations that can still change ask for theirs.
    """

    policy: str = "adaptive"
    advance: bool = True
    schedule: str = "auto"
    hold_bytes: int | None = None
    direction: str = "push"
    groups: int = 4
    profile: BandwidthProfile = PRESETS["hdd"]
    run_bytes: int = 4096
    contiguity: str = "id"
    granularity: str = "vertex"  # block: every piece of a vertex's edges in a block is a read of its own
    amortise_pair: bool = False
    skip_idle_blocks: bool = False
    buffer: BlockBuffer | None = None
    buffer_first: bool = True  # a kept block also saves its read in the next pair's first half
    pairs: bool = True  # False: a dense choice is a single round
    max_rounds: int | None = None
    keep_rounds: bool = False


@dataclass
class RunResult:
    values: DataFrame
    rows: list[dict]
    rounds: int
    history: list[DataFrame] = field(default_factory=list)
    labels: list[str] = field(default_factory=list)
    unmeasured: bool = True

    def measure(self) -> list[dict]:
        """The rows, with what Spark's scans of edges really returned; asked for once, and only if needed."""
        if self.unmeasured and self.labels:
            spark, labels = self.values.sparkSession, set(self.labels)
            found, times = scans_by_label(spark, labels, "dst"), task_times(spark, labels)
            for row, label in zip(self.rows, self.labels):
                row.update({name: found.get(label, {}).get(key, 0) for name, key in SCANNED.items()} | {"task_ms": times.get(label, 0)})
        self.unmeasured = False
        return self.rows

    def ledger(self) -> DataFrame:
        return self.values.sparkSession.createDataFrame([tuple(r[f] for f in FIELDS) for r in self.measure()], LEDGER)

    def total(self, name: str) -> int:
        return sum(r[name] for r in (self.measure() if name in MEASURED else self.rows))


def hold_bytes(spark: SparkSession) -> int:
    """Half of the executors' memory for data."""
    memory = spark.sparkContext._jsc.sc().statusStore().executorList(True)
    return sum(memory.apply(i).maxMemory() for i in range(memory.size())) // 2


class Run:
    """One execution of a program over a grid."""

    def __init__(self, program: VertexProgram, grid: StoredGrid, options: Options):
        self.program, self.grid, self.o = program, grid, options
        self.spark = grid.spark
        self.path = scratch_path(self.spark, f"run-{program.name}")
        self.sizes = record_sizes(program, grid)
        self.rows: list[dict] = []
        self.history: list[DataFrame] = []
        self.kept = KeptBlocks()
        self.ahead: DataFrame | None = None
        self.holding: DataFrame | None = None  # edges that `ahead` is computed from, when the next state is written
        self.round = 0
        self.cap = min((x for x in (options.max_rounds, program.rounds) if x is not None), default=1 << 62)
        self._versions: list[str] = []
        self.labels: list[str] = []
        self.label()

    # state ------------------------------------------------------------------
    def store(self, state: DataFrame) -> tuple[DataFrame, dict]:
        """Writes a version of the state and reads it back; also the counts that the next step needs, taken on the way."""
        seen = Observation()
        again = F.col("changed") & F.col("sent")
        observed = state.observe(
            seen, F.count_if("changed").alias("changed"), F.coalesce(F.sum(F.when(F.col("changed"), F.col("out_deg"))), F.lit(0)).alias("edges"),
            F.count_if(again).alias("again"), F.coalesce(F.sum(F.when(again, F.col("out_deg"))), F.lit(0)).alias("again_edges"),
        )
        path = f"{self.path}/state/v={len(self._versions)}"
        observed.write.parquet(path)
        self._versions.append(path)
        self.release()
        if not self.o.keep_rounds and len(self._versions) > 2:  # this version and the one before stay
            old = self.spark._jvm.org.apache.hadoop.fs.Path(self._versions[-3])
            old.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(old, True)
        return self.spark.read.schema(R.state_schema(self.program)).parquet(path), seen.get

    def label(self) -> None:
        """Names the coming jobs after the coming ledger row, so that their scans can be found again."""
        self.labels.append(f"{self.path.rpartition('/')[2]}:{len(self.rows)}")
        self.spark.sparkContext.setJobDescription(self.labels[-1])

    def note(self, **values) -> None:
        self.rows.append({f: 0 for f in FIELDS} | {"round": self.round, "choice": "", "seconds": 0.0, "scan_ms": 0.0} | values)
        self.label()

    def hold_bytes(self) -> int:
        """What the executors may hold between the halves of a pair."""
        if self.o.hold_bytes is not None:
            return self.o.hold_bytes
        return hold_bytes(self.spark)

    def schedule(self) -> str:
        if self.o.schedule != "auto":
            return self.o.schedule
        return "wave" if self.edge_bytes(self.grid.m - self.grid.trailing) <= self.hold_bytes() else "column"

    def overflow(self) -> int:
        """Bytes that a wave holds beyond the executors' memory."""
        held = self.edge_bytes(self.grid.m - self.grid.trailing) if self.schedule() == "wave" else 0
        return max(0, held - self.hold_bytes())

    # rounds -----------------------------------------------------------------
    def release(self) -> None:
        if self.holding is not None:
            self.holding.unpersist()
            self.holding = None

    def applied(self, state: DataFrame, acc: DataFrame, sent) -> DataFrame:
        return R.applied(self.program, state, acc, sent, self.grid.n)

    def asked(self, edges: DataFrame, state: DataFrame) -> DataFrame:
        """The edges of destinations that can still change, if those ask for them; else all."""
        if self.o.direction == "push" or self.program.open is None:
            return edges
        return edges.join(state.filter(self.program.open(R.values_of(self.program))).select(F.col("vid").alias("dst")), "dst", "left_semi")

    def parts(self, edges: DataFrame, senders: DataFrame, rows: int, state: DataFrame) -> list[DataFrame]:
        own = [R.messages(self.program, self.asked(edges, state), senders, rows=rows)]
        return own + ([self.ahead] if self.ahead is not None else [])

    def edge_bytes(self, edges: int) -> int:
        return edges * self.sizes.per_edge

    def run(self) -> RunResult:
        try:
            return self._run()
        finally:
            self.kept.drop()
            self.release()
            self.spark.sparkContext.setJobDescription(None)

    def _run(self) -> RunResult:
        state, counts = self.store(R.start_state(self.program, self.grid))
        frontier_is, served = F.col("changed"), False
        active, active_edges = counts["changed"], counts["edges"]
        while self.round < self.cap and (active or served):
            began = time.perf_counter()
            senders = state.filter(frontier_is)
            decided, price = self.decide(senders, active, active_edges)
            spent = int(1e6 * (time.perf_counter() - began))
            pair = price["choice"] == "dense" and self.o.advance and self.o.pairs
            last = self.round + 1 >= self.cap
            if price["choice"] == "sparse":
                state, counts, advanced = self.sparse_round(state, senders, frontier_is, decided, last, active)
            else:
                advanced, hits, saved = 0, 0, 0
                if pair and not last:
                    state, frontier_is, counts = self.dense_pair(state, senders, frontier_is, price, spent, began, (active, active_edges), decided)
                    active, active_edges, served = counts["changed"], counts["edges"], False
                    continue
                state, counts, hits, saved = self.dense_round(state, senders, frontier_is, decided, active)
            self.round += 1
            self.keep(state)
            sparse = price["choice"] == "sparse"
            reads = active_edges if sparse else self.grid.m - saved
            values = self.sizes.n * self.sizes.value
            self.note(**price, half=0, active=active, active_edges=active_edges, read_bytes=self.edge_bytes(reads) + values * (2 if sparse else 1), write_bytes=values, edges_read=reads, edges_advanced=advanced, buffer_hits=0 if sparse else hits, decision_us=spent, seconds=time.perf_counter() - began)
            served = sparse and advanced > 0
            frontier_is = F.col("changed") & ~F.col("sent") if served else F.col("changed")
            active, active_edges = (counts["changed"] - counts["again"], counts["edges"] - counts["again_edges"]) if served else (counts["changed"], counts["edges"])
            if sparse and not served and self.o.advance and not last and counts["again"]:
                # changed senders without any edge: nothing to push, nothing to read again
                frontier_is = F.col("changed") & ~F.col("sent")
                active, active_edges = counts["changed"] - counts["again"], counts["edges"] - counts["again_edges"]
        return RunResult(state.select("vid", *self.program.values), self.rows, self.round, self.history, self.labels)

    def decide(self, senders: DataFrame, active: int, active_edges: int) -> tuple[Frontier | None, dict]:
        """The access of the coming round; statistics of the active set are taken where they are needed."""
        o = self.o
        trailing = self.grid.trailing if o.amortise_pair else None
        if o.policy != "sparse" and not o.skip_idle_blocks:
            dense = dense_cost(self.sizes, o.profile) if trailing is None else pair_cost(self.sizes, trailing, o.profile, self.overflow())
            least = sparse_cost(self.edge_bytes(active_edges), 0, self.sizes, o.profile)  # as if every active edge were read in sequence
            if o.policy == "dense":
                return None, {"choice": "dense", "dense_us": int(1e6 * dense)}
            if least > dense:  # no need to look at runs
                return None, {"choice": "dense", "dense_us": int(1e6 * dense), "sparse_us": int(1e6 * least), "seq_bytes": self.edge_bytes(active_edges)}
        if active and active <= SPANS and o.contiguity == "id":
            found = few_stats([tuple(r) for r in senders.select("vid", "iv", "out_deg").collect()], self.sizes.per_edge, o.run_bytes)
        elif active:
            frame = senders if o.contiguity == "id" else senders.join(self.source_offsets(), "vid")
            found = frontier_stats(frame, self.sizes.per_edge, o.run_bytes, o.contiguity, self.grid.n)
        else:
            found = Frontier((), 0, 0)
        if active and o.granularity == "block":
            found = replace(found, **dict(zip(("seq", "ran"), block_split(senders, self.grid.index(), self.sizes.per_edge, o.run_bytes))))
        d = choose_access(found.seq, found.ran, self.sizes, o.profile, trailing, self.overflow())
        choice = d.choice if o.policy == "adaptive" else o.policy
        return found, {"choice": choice, "dense_us": int(1e6 * d.dense_s), "sparse_us": int(1e6 * d.sparse_s), "seq_bytes": found.seq, "ran_bytes": found.ran}

    def source_offsets(self) -> DataFrame:
        """Place of every source's first edge in its row of blocks."""
        from pyspark.sql import Window

        before = Window.partitionBy("iv").orderBy("vid").rowsBetween(Window.unboundedPreceding, -1)
        return self.grid.degrees().select("vid", F.coalesce(F.sum("out_deg").over(before), F.lit(0)).alias("offset"))

    def sparse_round(self, state: DataFrame, senders: DataFrame, frontier_is, found: Frontier, last: bool, active: int) -> tuple[DataFrame, dict, int]:
        """Reads the active edges only; then pushes ahead from them for senders that changed again."""
        push = self.o.advance and not last
        loaded = R.with_sources(self.program, R.load_active(self.grid, found, self.program.weighted), senders, active)
        if push:
            loaded = loaded.persist(StorageLevel.MEMORY_AND_DISK)
        acc = R.combined(self.program, [R.sent(self.program, loaded), *([self.ahead] if self.ahead is not None else [])])
        state, counts = self.store(self.applied(state, acc, frontier_is))
        self.ahead, advanced = None, 0
        if push and counts["again_edges"]:  # sent as part of the next round's job; needs no edge of the grid
            edges = loaded.select("src", "dst", *(["w"] if self.program.weighted else []))
            self.ahead = R.messages(self.program, edges, state.filter("changed and sent"), ahead=True, rows=counts["again"])
            self.holding, advanced = loaded, counts["again_edges"]
        elif push:
            loaded.unpersist()
        return state, counts, advanced

    def full_edges(self, entering: set = frozenset()) -> tuple[DataFrame, list[tuple[set, DataFrame]], int, int]:
        """Edges to read, and beside them kept blocks from the buffer; hits and edges saved.  Blocks that are entering are read, and held on the way.

        A frame of kept blocks must stand in one place of a job's plan: executors that meet a frame that is still empty
        in two places would each read its blocks.
        """
        edges = self.grid.edges(self.program.weighted)
        if self.o.buffer is None or not (self.kept.keys or entering):
            return edges, [], 0, 0
        before = self.kept.keys
        self.kept.hold(edges, before | entering, self.in_square)
        use = (before if self.o.buffer_first else set()) | entering
        hits = sorted(use - entering)
        for k in hits:
            self.o.buffer.use(k)
        saved = sum(b.edges for b in self.grid.blocks if (b.src_iv, b.dst_iv) in set(hits))
        return edges.filter(~is_one_of(sorted(use))), self.kept.parts(use), len(hits), saved

    def idle_filter(self, edges: DataFrame, found: Frontier | None) -> tuple[DataFrame, list[int] | None]:
        """Edges without the rows of blocks that hold no active source; and the rows that are left."""
        if not self.o.skip_idle_blocks or found is None:
            return edges, None
        rows = [i[0] for i in found.intervals]
        return (edges.filter(F.col("src_iv").isin(rows)) if rows else edges.filter(F.lit(False))), rows

    def edges_in(self, rows: list[int] | None, kind: str = "") -> int:
        return sum(b.edges for b in self.grid.blocks if (rows is None or b.src_iv in rows) and (not kind or b.kind == kind))

    def dense_round(self, state: DataFrame, senders: DataFrame, frontier_is, found: Frontier | None, active: int) -> tuple[DataFrame, dict, int, int]:
        """One full pass without pushing ahead."""
        edges, kept, hits, saved = self.full_edges()
        edges, rows = self.idle_filter(joined(edges, kept), found)
        saved = max(saved, self.grid.m - self.edges_in(rows))
        acc = R.combined(self.program, self.parts(edges, senders, active, state))
        state, counts = self.store(self.applied(state, acc, frontier_is))
        self.ahead = None
        return state, counts, hits, saved

    def priorities(self, active: DataFrame, count: int) -> dict:
        """Active edges of trailing blocks, for a buffer that goes by them; the blocks' sizes, without a job, where all vertices are active."""
        if not self.o.buffer.ranked:
            return {}
        if count == self.grid.n:
            return {(b.src_iv, b.dst_iv): b.edges for b in self.grid.blocks if b.kind == "trailing" and b.edges}
        return priorities(self.grid.index(), active)

    def entering(self, senders: DataFrame, active: int) -> set:
        """Trailing blocks that the buffer takes in with the coming pass; those it gives up are let go."""
        buffer = self.o.buffer
        if buffer is None:
            return set()
        before, found = set(buffer.kept), self.priorities(senders, active)
        for b in self.grid.blocks:
            if b.kind == "trailing" and b.edges:
                buffer.offer((b.src_iv, b.dst_iv), self.edge_bytes(b.edges), found.get((b.src_iv, b.dst_iv), 0))
        self.kept.hold(self.grid.edges(self.program.weighted), before & set(buffer.kept))
        return set(buffer.kept) - before

    def dense_pair(self, state: DataFrame, senders: DataFrame, frontier_is, price: dict, spent: int, began: float, active: tuple[int, int], found: Frontier | None) -> tuple[DataFrame, object, dict]:
        """Two rounds: a full pass that also serves the next round from leading and diagonal blocks, then the trailing blocks alone."""
        grid, sizes, values = self.grid, self.sizes, self.sizes.n * self.sizes.value
        edges, kept, hits, saved = self.full_edges(self.entering(senders, active[0]))
        edges, rows = self.idle_filter(edges, found)
        kept = [(keys, self.idle_filter(part, found)[0]) for keys, part in kept]
        saved = max(saved, grid.m - self.edges_in(rows))
        first = self.first_wave if self.schedule() == "wave" else self.first_groups
        state, counts, ahead, held, held_edges = first(state, senders, frontier_is, edges, kept, active[0])
        self.round += 1
        self.keep(state)
        if self.o.buffer is not None:
            self.o.buffer.update(self.priorities(state.filter("changed"), counts["changed"]))
        held_bytes = self.edge_bytes(held_edges) + sum(b for b, _ in self.o.buffer.kept.values()) if self.o.buffer is not None else self.edge_bytes(held_edges)
        spill = self.overflow()
        self.note(**price, half=1, active=active[0], active_edges=active[1], read_bytes=values + self.edge_bytes(grid.m - saved), write_bytes=values + spill, edges_read=grid.m - saved, edges_advanced=self.edges_in(rows, "leading") + self.edges_in(rows, "diagonal") if counts["changed"] else 0, held_bytes=held_bytes, buffer_hits=hits, decision_us=spent, seconds=time.perf_counter() - began)
        self.ahead = None
        if not counts["changed"]:
            for frame in held:
                frame.unpersist()
            return state, F.lit(False), counts
        began = time.perf_counter()
        changed = state.filter("changed")
        trailing = grid.trailing_edges(self.program.weighted)
        keys = [(b.src_iv, b.dst_iv) for b in grid.blocks if b.kind == "trailing" and b.edges]
        hit = [k for k in keys if self.o.buffer is not None and self.o.buffer.use(k)]
        if hit:
            trailing = joined(trailing.filter(~is_one_of(hit)), self.kept.parts(set(hit)))
        idle = 0
        if rows is not None:  # rows of blocks that the first half passed over have served nothing yet
            late = grid.edges(self.program.weighted).filter("src_iv <= dst_iv").filter(~F.col("src_iv").isin(rows) if rows else F.lit(True))
            trailing, idle = trailing.select(late.columns).unionByName(late), grid.m - grid.trailing - self.edges_in(rows, "leading") - self.edges_in(rows, "diagonal")
        acc = R.combined(self.program, [R.messages(self.program, self.asked(trailing, state), changed, rows=counts["changed"]), *ahead])
        active = (counts["changed"], counts["edges"])
        state, counts = self.store(self.applied(state, acc, F.col("changed")))
        for frame in held:
            frame.unpersist()
        reads = grid.trailing + idle - sum(b.edges for b in grid.blocks if (b.src_iv, b.dst_iv) in hit)
        self.round += 1
        self.keep(state)
        self.note(choice="dense", half=2, active=active[0], active_edges=active[1], read_bytes=values + self.edge_bytes(reads) + spill, write_bytes=values, edges_read=reads, buffer_hits=len(hit), seconds=time.perf_counter() - began)
        return state, F.col("changed"), counts

    def first_wave(self, state: DataFrame, senders: DataFrame, frontier_is, edges: DataFrame, kept: list[tuple[set, DataFrame]], active: int) -> tuple[DataFrame, dict, list[DataFrame], list[DataFrame], int]:
        """One job for the pass; blocks with source interval up to the destination's are held for the push ahead.  Kept blocks, all of them trailing, are none of those."""
        needed = ["src", "dst", *(["w"] if self.program.weighted else [])]
        held = edges.filter("src_iv <= dst_iv").select(*needed).persist(StorageLevel.MEMORY_AND_DISK)
        both = held.unionByName(joined(edges.filter("src_iv > dst_iv"), kept).select(*needed))
        acc = R.combined(self.program, self.parts(both, senders, active, state))
        state, counts = self.store(self.applied(state, acc, frontier_is))
        return state, counts, [R.messages(self.program, self.asked(held, state), state.filter("changed"), ahead=True, rows=counts["changed"])], [held], self.grid.m - self.grid.trailing

    def group(self, iv: int) -> int:
        """Group of an interval's column."""
        g = self.grid.p if self.schedule() == "column" else max(1, min(self.o.groups, self.grid.p))
        return iv * g // self.grid.p

    def in_square(self, key: tuple[int, int]) -> bool:
        """Whether a block is held with the square of its group."""
        return self.schedule() != "wave" and self.group(key[0]) == self.group(key[1])

    def first_groups(self, state: DataFrame, senders: DataFrame, frontier_is, edges: DataFrame, kept: list[tuple[set, DataFrame]], active: int) -> tuple[DataFrame, dict, list[DataFrame], list[DataFrame], int]:
        """Groups of columns in order.  One scan of a group's blocks makes two kinds of messages: this round's, and the next round's from sources of groups that are final.

        The group's own square is held, since its sources are final only after the scan.  Its blocks whose source
        comes later than the destination are left to the second half, as everywhere else.
        """
        p, program, group = self.grid.p, self.program, self.group
        final: DataFrame | None = None
        if self.ahead is not None:
            self.ahead = pinned(self.ahead)
        ahead: list[DataFrame] = []
        held: list[DataFrame] = []
        for k in range(group(p - 1) + 1):
            ivs = [i for i in range(p) if group(i) == k]
            column = edges.filter(F.col("dst_iv").isin(ivs))
            inside, outside = ([({b for b in keys if b[1] in ivs}, part) for keys, part in kept if self.in_square(min(keys)) == own] for own in (True, False))
            square = joined(column.filter(F.col("src_iv").isin(ivs)), inside).persist(StorageLevel.MEMORY_AND_DISK)
            others = joined(column.filter(~F.col("src_iv").isin(ivs)), outside)
            following = None if final is None else final.filter("changed")
            sent = [R.two_messages(program, others, senders, following, self.grid.n), R.two_messages(program, square, senders, None, active)]
            if self.ahead is not None:
                sent.append(self.ahead.select("dst", "msg", F.lit(None).cast(program.acc).alias("next")))
            every = sent[0]
            for part in sent[1:]:
                every = every.unionByName(part)
            acc = pinned(every.groupBy(F.col("dst").alias("vid")).agg(program.merge("msg").alias("acc"), program.merge("next").alias("next")))
            done = pinned(self.applied(state.filter(F.col("iv").isin(ivs)), acc.filter("acc is not null").select("vid", "acc"), frontier_is))
            ahead.append(acc.filter("next is not null").select(F.col("vid").alias("dst"), F.col("next").alias("msg")))
            ahead.append(R.messages(program, square.filter("src_iv <= dst_iv"), done.filter("changed"), ahead=True, rows=self.grid.n))
            held.append(square)
            final = done if final is None else final.unionByName(done)
        stored, counts = self.store(final)
        squares = sum(b.edges for b in self.grid.blocks if group(b.src_iv) == group(b.dst_iv))
        return stored, counts, ahead, held, squares

    def keep(self, state: DataFrame) -> None:
        if self.o.keep_rounds:
            self.history.append(state.select("vid", *self.program.values))


def joined(edges: DataFrame, kept: list[tuple[set, DataFrame]]) -> DataFrame:
    """Edges and, beside them, these of the kept blocks."""
    for keys, part in kept:
        if keys:
            edges = edges.unionByName(part.filter(is_one_of(sorted(keys))))
    return edges


def run(program: VertexProgram, grid: StoredGrid, options: Options | None = None, **changes) -> RunResult:
    """Runs a program; options may be given as keywords."""
    return Run(program, grid, replace(options or Options(), **changes)).run()


def modelled_saving_us(result: RunResult) -> int:
    """Modelled seconds saved by choosing, against the dearer way, over the rounds that were priced."""
    return sum(abs(r["dense_us"] - r["sparse_us"]) for r in result.rows if r["dense_us"] and r["sparse_us"])
