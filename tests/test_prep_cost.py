"""Preprocessing, costs and plans."""

import pytest
from pyspark.sql import functions as F

from gridrounds import cost, graphs, prep, rounds
from gridrounds.cost import BandwidthProfile, Frontier, Sizes
from gridrounds.plans import inspect


def test_index_of_the_example(spark):
    grid = prep.build_grid(graphs.tiny6(spark), 6, p=2)
    rows = [tuple(r) for r in grid.index().orderBy("src_iv", "dst_iv", "src").collect()]
    assert rows == [(0, 1, 0, 0, 1), (0, 1, 1, 1, 1), (0, 1, 2, 2, 1), (1, 0, 3, 0, 2), (1, 0, 4, 2, 1), (1, 0, 5, 3, 1)]
    again = prep.open_grid(spark, grid.path)
    assert (again.n, again.m, again.p, again.blocks) == (grid.n, grid.m, grid.p, grid.blocks)


GOLDEN = {"copurchase": (200, 4276, 75215), "trade": (160, 1444, 17549), "trade_sparse": (350, 124, 6200), "handoff": (15, 207, 934), "session": (1000, 985, 985), "web": (305, 279, 279), "docline": (200, 138, 356)}


@pytest.mark.parametrize("name", list(GOLDEN))
def test_golden_graphs(spark, sf, name):
    edges = graphs.GRAPHS[name](spark, sf)
    assert (graphs.vertex_count(edges), *edges.agg(F.count("*"), F.sum("w")).first()) == GOLDEN[name]


@pytest.mark.parametrize("active, seq, ran", [([0, 2, 3], 48, 48), ([3, 4, 5], 96, 0)])
def test_runs_end_at_interval_borders(spark, active, seq, ran):
    grid = prep.build_grid(graphs.tiny6(spark), 6, p=2)
    found = cost.frontier_stats(grid.degrees().filter(F.col("vid").isin(active)), 24, 48)
    assert (found.seq, found.ran) == (seq, ran)


@pytest.mark.parametrize("random_read, choice, sparse_s", [(2, "sparse", 88), (1, "dense", 112), (3, "sparse", 80)])
def test_costs_by_hand(random_read, choice, sparse_s):
    d = cost.choose_access(48, 48, Sizes(6, 7), BandwidthProfile(random_read, 3, 3, 3))
    assert (d.choice, d.dense_s, d.sparse_s) == (choice, 88, sparse_s)


def test_all_active_is_dense():
    sizes, bw = Sizes(1000, 50_000), cost.PRESETS["hdd"]
    assert cost.choose_access(50_000 * 24, 0, sizes, bw).choice == "dense"


def test_balanced_cuts_and_densify(spark, sf):
    edges = graphs.copurchase(spark, sf)
    n = graphs.vertex_count(edges)
    cuts = prep.balanced_cuts(prep.degrees(edges, prep.vertices_of(spark, n)), n, 4)
    sizes = [r["count"] for r in edges.groupBy(prep.interval_of(F.col("dst"), n, 4, cuts).alias("iv")).count().collect()]
    assert len(cuts) == 3 and max(sizes) < 1.2 * sum(sizes) / 4
    keyed, ids = prep.densify(spark.createDataFrame([("b", "a", 1), ("c", "a", 2)], "s string, d string, w long"), "s", "d")
    assert {tuple(r) for r in ids.collect()} == {("a", 0), ("b", 1), ("c", 2)}
    assert {tuple(r) for r in keyed.collect()} == {(1, 0, 1), (2, 0, 2)}


def test_choose_p():
    assert prep.choose_p(1000, 100_000, 8, 24, 10**9) == 1
    p = prep.choose_p(1000, 100_000, 8, 24, 200_000)
    assert p > 1 and -(-100_000 // p**2) * 24 <= 200_000


def test_layouts(spark, sf):
    raw = graphs.handoff(spark, sf)
    for layout, copies in (("grid", 1), ("two_copies", 2), ("unsorted", 1)):
        _, t = prep.preprocess(raw, 15, 2, layout)
        assert t.copies == copies and t.bytes_on_disk > 0


def test_sparse_access_prunes(spark, sf):
    edges = prep.canonical(graphs.copurchase(spark, sf))
    grid = prep.build_grid(edges, 200, p=4)
    read = rounds.load_active(grid, Frontier(((1, 2, 10, 55, 60),), 0, 0), weight=False)
    assert any("src_iv" in f for f in inspect.partition_filters(read))
    assert any("src" in f for f in inspect.pushed_filters(read))
    assert all("w" not in columns for columns in inspect.read_columns(read))
    trailing = grid.trailing_edges(False)
    assert any("src_iv" in f and "dst_iv" in f for f in inspect.partition_filters(trailing))


def test_few_vertices_are_counted_on_the_driver_alike(spark):
    import random

    rng = random.Random(3)
    rows = [(v, v * 4 // 300, rng.randrange(5)) for v in rng.sample(range(300), 120)]
    frame = spark.createDataFrame(rows, "vid long, iv int, out_deg long")
    here, there = cost.few_stats(rows, 24, 150), cost.frontier_stats(frame, 24, 150)
    assert (here.intervals, here.seq, here.ran) == (there.intervals, there.seq, there.ran)
    assert sum(b - a + 1 for a, b in here.spans) == 120 and cost.few_stats([], 24, 1) == cost.Frontier((), 0, 0)


def test_ranges_merge_over_the_smallest_gaps():
    f = Frontier(((0, 4, 4, 1, 40),), 0, 0, ((1, 1), (3, 3), (20, 22), (40, 40)))
    assert f.ranges(9) == [(1, 1), (3, 3), (20, 22), (40, 40)] and f.ranges(2) == [(1, 22), (40, 40)] or f.ranges(2) == [(1, 3), (20, 40)]
    assert f.ranges(3) == [(1, 3), (20, 22), (40, 40)] and f.ranges(1) == [(1, 40)]
    assert Frontier(((0, 1, 1, 5, 6),), 0, 0).ranges(4) == [(5, 6)]


def test_blocks_of_many_edges_become_several_files(spark, sf):
    edges = prep.canonical(graphs.copurchase(spark, sf))
    grid = prep.build_grid(edges, 200, p=2, task_edges=300)
    files = grid.edges().select("src_iv", "dst_iv", "src", F.input_file_name().alias("file")).groupBy("src_iv", "dst_iv", "file").agg(F.min("src").alias("lo"), F.max("src").alias("hi")).orderBy("src_iv", "dst_iv", "lo").collect()
    assert len(files) >= grid.m // 300 > 8
    assert all(a.hi <= b.lo for a, b in zip(files, files[1:]) if (a.src_iv, a.dst_iv) == (b.src_iv, b.dst_iv))
    plain = prep.build_grid(edges, 200, p=2)
    assert grid.index().exceptAll(plain.index()).count() == 0 and grid.blocks == plain.blocks


def test_index_by_stripes_equals_the_plain_one(spark, sf, monkeypatch):
    blocks = prep.blocked(prep.canonical(graphs.copurchase(spark, sf)), 200, 2).cache()
    plain = prep.index_of(blocks, 200)
    monkeypatch.setattr(prep, "STRIPE", 16)
    assert prep.index_of(blocks, 200).exceptAll(plain).count() == 0 == plain.exceptAll(prep.index_of(blocks)).count()


def test_intervals_from_a_budget(spark, sf):
    edges = prep.canonical(graphs.copurchase(spark, sf))
    assert prep.build_grid(edges, 200, p=None).p == prep.choose_p(200, edges.count(), 8, 24, edges.count() * 24 // 20)


def test_bucketed_join_has_no_exchange_of_edges(spark, sf):
    e, s = prep.build_bucketed(graphs.handoff(spark, sf), spark.range(15).withColumnRenamed("id", "vid"), "t_bucketed", 4)
    plan = inspect.explained(spark.table(e).join(spark.table(s).hint("merge"), F.col("src") == F.col("vid")))
    assert "Exchange hashpartitioning" not in plan
    spark.sql(f"drop table {e}"), spark.sql(f"drop table {s}")


def test_measured_profile(spark, sf):
    edges = prep.canonical(graphs.handoff(spark, sf))
    bw = cost.measure_profile(spark, prep.build_grid(edges, 15, p=2))
    assert 0 < bw.random_read <= bw.seq_read
