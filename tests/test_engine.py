"""The worked example, exactness per round of every variant, and invariants."""

import random

import pytest

from gridrounds import baselines, engine, graphs, measures, prep, programs
from gridrounds.buffer import BlockBuffer

START = {0: 9, 2: 8, 3: 1}
ROUNDS = [[3, None, 4, 1, 10, 9], [3, 11, 4, 1, 4, 5], [3, 5, 4, 1, 4, 5], [3, 5, 4, 1, 4, 5]]


@pytest.fixture(scope="module")
def tiny(spark):
    return prep.build_grid(graphs.tiny6(spark), 6, p=2)


def run_tiny(tiny, **options):
    return engine.run(programs.from_state(START, {0, 2, 3}), tiny, keep_rounds=True, **options)


def rounds_of(result):
    return [[r["dist"] for r in h.orderBy("vid").collect()] for h in result.history]


@pytest.mark.parametrize(
    "options, reads",
    [
        ({"policy": "sparse"}, 7),
        ({"policy": "sparse", "advance": False}, 12),
        ({"policy": "dense"}, 22),
        ({"policy": "dense", "schedule": "column"}, 22),
        ({"policy": "dense", "advance": False}, 28),
        ({"policy": "dense", "buffer": 1000, "buffer_first": False}, 14),
        ({"policy": "dense", "buffer": 1000}, 10),
        ({"policy": "dense", "buffer": 10}, 22),
    ],
)
def test_worked_example(tiny, options, reads):
    options = dict(options)
    if "buffer" in options:
        options["buffer"] = BlockBuffer(options["buffer"])
    result = run_tiny(tiny, **options)
    assert rounds_of(result) == ROUNDS
    assert result.total("edges_read") == reads


def test_served_edges_of_sparse_rounds(tiny):
    result = run_tiny(tiny, policy="sparse")
    assert [(r["active"], r["edges_read"], r["edges_advanced"]) for r in result.rows] == [(3, 4, 2), (2, 2, 2), (1, 1, 1), (0, 0, 0)]


def test_ledger_bytes(tiny):
    row = run_tiny(tiny, policy="dense").rows[0]
    assert row["read_bytes"] == 6 * 8 + 7 * 24 and row["write_bytes"] == 48
    row = run_tiny(tiny, policy="sparse").rows[0]
    assert row["read_bytes"] == 4 * 24 + 2 * 48 and row["seq_bytes"] + row["ran_bytes"] == 4 * 24


def edge_cases():
    rng = random.Random(5)
    chain = [(i, i + 1, 1) for i in range(9)]
    return {
        "none": ([], 3),
        "one": ([], 1),
        "star_out": ([(0, i, i) for i in range(1, 8)], 8),
        "star_in": ([(i, 0, i) for i in range(1, 8)], 8),
        "chain": (chain, 10),
        "chain_back": ([(b, a, w) for a, b, w in chain], 10),
        "cycle": ([(0, 1, 1), (1, 2, 1), (2, 3, 1), (3, 0, 1)], 4),
        "complete": ([(a, b, a + b) for a in range(5) for b in range(5) if a != b], 5),
        "zero_weights": ([(0, 1, 0), (1, 2, 0), (2, 0, 0)], 5),
        "random": (list({(a, b): (a, b, rng.randint(0, 9)) for a, b in ((rng.randrange(20), rng.randrange(20)) for _ in range(60)) if a != b}.values()), 20),
    }


def brute_paths(edges, n, root):
    dist = {root: 0}
    for _ in range(n):
        for a, b, w in edges:
            if a in dist and dist[a] + w < dist.get(b, 1 << 60):
                dist[b] = dist[a] + w
    return dist


@pytest.mark.parametrize("name", list(edge_cases()))
def test_small_graphs(spark, name):
    edges, n = edge_cases()[name]
    frame = spark.createDataFrame(edges, "src long, dst long, w long")
    grid = prep.build_grid(frame, n, p=3)
    assert sum(b.edges for b in grid.blocks) == len(edges)
    found = engine.run(programs.shortest_paths(0), grid).values
    assert {r["vid"]: r["dist"] for r in found.collect() if r["dist"] is not None} == brute_paths(edges, n, 0)


VARIANTS = [
    {}, {"policy": "sparse"}, {"policy": "dense"}, {"policy": "dense", "schedule": "column"}, {"policy": "dense", "schedule": "group", "groups": 2},
    {"policy": "dense", "skip_idle_blocks": True}, {"advance": False}, {"policy": "dense", "buffer": 600}, {"amortise_pair": True}, {"contiguity": "offset"},
    {"direction": "pull"}, {"policy": "dense", "hold_bytes": 0}, {"policy": "dense", "schedule": "column", "buffer": 600},
]


@pytest.mark.parametrize("options", VARIANTS, ids=[str(sorted(o.items())) for o in VARIANTS])
def test_additive_programs_equal_plain_rounds(spark, options):
    edges, n = edge_cases()["random"]
    grid = prep.build_grid(spark.createDataFrame(edges, "src long, dst long, w long"), n, p=4)
    options = dict(options)
    if "buffer" in options:
        options["buffer"] = BlockBuffer(options["buffer"])
    program = programs.page_rank_delta(50_000_000, 9)
    reference = baselines.plain_bsp(program, grid, keep_rounds=True).history
    result = engine.run(program, grid, keep_rounds=True, **options)
    assert sum(measures.equals_bsp(result, reference, "rank")) == 0


def test_five_rounds_of_ranks_are_two_pairs_and_one(spark, sf):
    edges = prep.canonical(graphs.handoff(spark, sf))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=4)
    result = engine.run(programs.page_rank(), grid, policy="dense")
    assert [r["half"] for r in result.rows] == [1, 2, 1, 2, 0]
    assert result.rows[-1]["edges_advanced"] == 0
    plain = baselines.plain_bsp(programs.page_rank(), grid)
    assert measures.mismatches(result.values, plain.values, "rank") == 0


def scans(result):
    return [(r["half"], r["edges_read"], r["scan_rows"]) for r in result.measure()]


@pytest.mark.parametrize("schedule", ["wave", "column", "group"])
def test_scans_return_what_the_ledger_books(spark, sf, schedule):
    """Dense pairs: each leading block is scanned once for two rounds, only trailing blocks twice."""
    edges = prep.canonical(graphs.copurchase(spark, sf))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=4)
    result = engine.run(programs.page_rank(4), grid, policy="dense", schedule=schedule)
    assert scans(result) == [(1, grid.m, grid.m), (2, grid.trailing, grid.trailing)] * 2
    held = {"wave": grid.m - grid.trailing, "column": sum(b.edges for b in grid.blocks if b.kind == "diagonal")}
    if schedule in held:
        assert result.rows[0]["held_bytes"] == held[schedule] * 16
    assert result.total("task_ms") > 0 and result.total("scan_files") > 0


def test_kept_blocks_are_read_once(spark, sf):
    edges = prep.canonical(graphs.copurchase(spark, sf))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=4)
    result = engine.run(programs.page_rank(4), grid, policy="dense", buffer=BlockBuffer(grid.m * 16))
    lead = grid.m - grid.trailing
    assert scans(result) == [(1, grid.m, grid.m), (2, 0, 0), (1, lead, lead), (2, 0, 0)]


@pytest.mark.parametrize("schedule", ["wave", "column"])
def test_a_kept_frame_stands_in_one_place_of_a_job(spark, sf, schedule, monkeypatch):
    """Else executors of a cluster, each with its own memory, read the blocks of a frame that is filling twice."""
    from gridrounds import rounds as R
    from gridrounds.plans import inspect

    held, messages, two = [], R.messages, R.two_messages
    count = lambda edges: held.append(inspect.explained(edges, "simple").count("InMemoryTableScan"))
    monkeypatch.setattr(R, "messages", lambda program, edges, *rest, **more: count(edges) or messages(program, edges, *rest, **more))
    monkeypatch.setattr(R, "two_messages", lambda program, edges, *rest: count(edges) or two(program, edges, *rest))
    edges = prep.canonical(graphs.handoff(spark, sf))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=3)
    engine.run(programs.page_rank(2), grid, policy="dense", schedule=schedule, buffer=BlockBuffer(grid.m * 16))
    # a pass over what is held and the frame, what is held once more, the frame alone; by column, the frame belongs to others than the square
    assert held == [2, 1, 1] if schedule == "wave" else max(held) == 1


def test_kept_blocks_of_a_square_have_a_frame_of_their_own(tiny):
    from gridrounds.buffer import KeptBlocks

    kept = KeptBlocks()
    kept.hold(tiny.edges(), {(1, 0), (3, 2), (2, 0)}, lambda key: key[0] // 2 == key[1] // 2)
    assert sorted(sorted(keys) for keys, _ in kept.frames) == [[(1, 0), (3, 2)], [(2, 0)]]
    kept.drop()


def test_a_wave_holds_what_messages_need(tiny, monkeypatch):
    held, wave = [], engine.Run.first_wave
    monkeypatch.setattr(engine.Run, "first_wave", lambda self, *args: (found := wave(self, *args), held.extend(found[3]))[0])
    run_tiny(tiny, policy="dense", schedule="wave")
    engine.run(programs.page_rank(2), tiny, policy="dense", schedule="wave")
    assert [frame.columns for frame in held] == [["src", "dst", "w"]] * 2 + [["src", "dst"]]


def test_layouts_share_the_grid_and_let_the_edges_go(spark, sf, monkeypatch):
    from gridrounds import workloads

    edges, n = workloads.prepared(spark, sf, "handoff", False)
    layouts = workloads.Layouts(edges, n, 2)
    built = {name: layouts.of(name) for name in ("ours", "state_only")}
    assert edges.is_cached and edges.storageLevel.useMemory
    assert built["ours"].path == built["state_only"].path and built["ours"].source_copy is None
    unlike = built["state_only"].active_edges().exceptAll(built["ours"].edges())
    assert unlike.isEmpty() and built["state_only"].active_edges().count() == built["ours"].m
    assert layouts.of("dependency_only").m == built["ours"].m and not edges.storageLevel.useMemory


def test_a_schedule_is_chosen_by_what_it_holds(tiny):
    run = lambda **o: engine.Run(programs.page_rank(4), tiny, engine.Options(**o))
    assert run(hold_bytes=1 << 30).schedule() == "wave" and run(hold_bytes=0).schedule() == "column" and run(schedule="group", hold_bytes=0).schedule() == "group"
    assert run(schedule="wave", hold_bytes=8).overflow() == 3 * 16 - 8
    spilling = run_tiny(tiny, policy="dense", schedule="wave", hold_bytes=0)
    assert spilling.rows[0]["write_bytes"] == 48 + 3 * 24 and spilling.rows[1]["read_bytes"] == 48 + 4 * 24 + 3 * 24


def test_sparse_rounds_read_few_rows_beside_the_active_edges(spark, sf):
    edges = prep.canonical(graphs.copurchase(spark, f"{sf}/../sf0.1"))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=4)
    for r in engine.run(programs.shortest_paths(0), grid, policy="sparse", advance=False, max_rounds=2).measure():
        assert 0 < r["active"] <= 32 and r["scan_rows"] <= 2 * r["active_edges"] + 2 * prep.PAGE_ROWS * r["active"] * grid.p < grid.m // 2


def test_choice_accuracy_is_measured(spark, sf):
    edges = prep.canonical(graphs.trade_sparse(spark, sf), symmetric=True)
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=4)
    runs = [engine.run(programs.components(), grid, policy=policy, advance=False) for policy in ("adaptive", "dense", "sparse")]
    found = measures.choice_accuracy(*runs)
    assert 0 <= found["accuracy"] <= 1 and found["regret"] >= 0
    worst = measures.choice_accuracy(runs[1], runs[1], runs[2])
    assert worst["regret"] > found["regret"] or worst["accuracy"] <= found["accuracy"]
    shares = measures.breakdown(runs[0])
    assert 0 < shares["io_share"] <= 1 and shares["io_share"] + shares["update_share"] == 1


def test_destinations_that_cannot_change_do_not_pull(spark, sf):
    edges = prep.canonical(graphs.geo(spark, sf))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=3)
    push, pull = (engine.run(programs.bfs(0), grid, policy="dense", direction=d).values for d in ("push", "pull"))
    assert measures.mismatches(push, pull, "dist") == 0


def test_buffer_policies():
    b = BlockBuffer(100)
    assert b.offer((1, 0), 60, 5) and not b.offer((2, 0), 60, 5) and b.offer((2, 0), 60, 6)
    assert list(b.kept) == [(2, 0)] and b.evictions == 1
    b.update({})
    assert b.kept[(2, 0)][1] == 0 and b.use((2, 0)) and not b.use((1, 0)) and b.hits == 1
    always = BlockBuffer(100, "always")
    assert always.offer((1, 0), 60, 5) and always.offer((2, 0), 60, 1) and list(always.kept) == [(2, 0)]
    assert not BlockBuffer(10).offer((1, 0), 60, 5)
    lru = BlockBuffer(120, "lru")
    lru.offer((1, 0), 60, 1), lru.offer((2, 0), 60, 1), lru.use((1, 0)), lru.offer((2, 1), 60, 1)
    assert set(lru.kept) == {(1, 0), (2, 1)}


def test_pushing_served_vertices_again_would_break_ranks(tiny):
    """Every edge carries one message a round: twice the messages give other ranks."""
    program = programs.page_rank(2)
    right = engine.run(program, tiny, policy="dense").values
    doubled = baselines.plain_bsp(program, tiny, edges=tiny.edges(False).unionByName(tiny.edges(False)))
    assert measures.mismatches(right, doubled.values, "rank") > 0


def test_contrasts_agree(spark, sf):
    edges = prep.canonical(graphs.docline(spark, sf), symmetric=True)
    n = graphs.vertex_count(edges)
    grid = prep.build_grid(edges, n, p=4)
    ours = engine.run(programs.components(), grid).values
    for other in (baselines.async_min(programs.components(), grid), baselines.block_centric_components(grid), baselines.cached_bsp(programs.components(), grid)):
        assert measures.mismatches(ours, other.values, "label") == 0
    assert measures.mismatches(ours, baselines.dependency_only(programs.components(), edges, n, secondary="view").values, "label") == 0


@pytest.mark.parametrize("evict", ["if_lower", "fifo"])
def test_priorities_are_counted_only_where_they_decide(spark, sf, monkeypatch, evict):
    """Ranks keep every vertex active, so block sizes say it all; a buffer by order of entry asks for none. The values and what is kept do not change."""
    edges = prep.canonical(graphs.copurchase(spark, sf))
    grid = prep.build_grid(edges, graphs.vertex_count(edges), p=4)
    capacity = grid.m * 16 // 5

    def traced(program, count):
        asked, buffer = [], BlockBuffer(capacity, evict)
        monkeypatch.setattr(engine, "priorities", lambda index, active: asked.append(1) or counted(index, active))
        monkeypatch.setattr(engine.Run, "priorities", count)
        result = engine.run(program, grid, policy="dense", buffer=buffer)
        return [list(buffer.kept), buffer.hits, buffer.evictions, [(r["edges_read"], r["buffer_hits"]) for r in result.rows], sorted(tuple(r) for r in result.values.collect())], len(asked)

    counted, ours = engine.priorities, engine.Run.priorities
    every = lambda self, active, count: engine.priorities(self.grid.index(), active)
    for program, least in ((programs.page_rank(4), 0), (programs.components(), 1 if evict == "if_lower" else 0)):
        (found, asked), (want, before) = traced(program, ours), traced(program, every)
        assert found == want and before > asked >= least


def test_idle_cores_take_part_in_writing_blocks(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(prep, "LEAST_EDGES", 100)
    edges = spark.range(400).selectExpr("id % 20 as src", "id div 20 as dst", "id as w")
    prep.write_blocks(prep.blocked(edges, 20, 1), f"{tmp_path}/edges", edges=400)
    assert len(spark.read.parquet(f"{tmp_path}/edges").inputFiles()) == 4 and spark.read.parquet(f"{tmp_path}/edges").count() == 400


def test_systems_run_together_where_no_seconds_are_asked_for(spark, monkeypatch):
    """The three runs wait for each other, which runs in turn never could; experiments that report seconds run in turn."""
    import threading

    from gridrounds import workloads

    class Stored:
        def of(self, name):
            return prep.StoredGrid(spark, name, 4, 4, 1)

    seen, meeting, asked = [], threading.Barrier(3), []
    monkeypatch.setattr(engine, "run", lambda program, grid, options: seen.append(options.hold_bytes) or (meeting.wait(20), grid.path)[1])
    assert workloads.systems(Stored(), programs.page_rank(2), True) == {x: x for x in ("ours", "state_only", "dependency_only")}
    assert seen == [engine.hold_bytes(spark) // 2] * 3
    monkeypatch.setattr(workloads, "runs_by_program", lambda *args, together=False: asked.append(together) or iter(()))
    monkeypatch.setattr(workloads, "_table", lambda *args: None)
    monkeypatch.setattr(workloads.measures, "speedup", lambda *args: {"mean": 0.0, "max": 0.0})
    for report in (workloads.io_volume, workloads.runtime_breakdown):
        report(spark, "")
    assert asked == [True, False]
