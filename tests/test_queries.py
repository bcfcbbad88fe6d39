"""Registered queries against their SQL on the smallest tables, and what must work without the optional subpackage."""

import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry_module
from gridrounds.streaming import streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = [
    "cc_copurchase", "cc_web", "pr_copurchase", "pr_trade_dangling", "prd_web", "sssp_handoff", "sssp_parent", "bfs_geo", "frontier_trace_sssp", "choice_table", "active_runs", "block_priority", "grid_index", "tiny6_trace",
    "edges_kron", "edges_web_union", "op_asof", "op_interval_join", "op_adjacency", "op_salted_join", "op_recursive_reach", "sparse_scan_rows", "reads_by_policy", "interval_choice", "balanced_intervals", "sql_recursive_bfs", "op_text_roundtrip", "udf_pandas", "udtf_runs", "stream_late", "stream_session_edges", "datasource_kron",
]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def comparable(rows, order):
    clean = lambda v: round(v, 6) if isinstance(v, float) else v
    return sorted((tuple(clean(r[i]) for i in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", CHECKED)
def test_against_sql(spark, sf, duck, name):
    df = entry_module.queries()[name](spark, sf)
    found = duck.sql(entry_module.oracle_sql()[name])
    assert sorted(df.columns) == sorted(found.columns)
    names = sorted(df.columns)
    assert comparable([tuple(r) for r in df.collect()], [df.columns.index(n) for n in names]) == comparable(found.fetchall(), [found.columns.index(n) for n in names])


def test_every_oracle_has_a_query():
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_entry(spark):
    assert entry_module.entry(spark).count() == 200


def test_library_does_not_import_the_optional_subpackage():
    code = "import sys; sys.modules['gridrounds.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; q = e.queries(); assert 'cc_copurchase' in q and 'pipeline' not in q; print('fine')"
    root = entry_module.__file__.rpartition("/")[0]
    assert "fine" in subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, text=True).stdout


def test_late_rows_are_dropped(spark, tmp_path):
    import datetime as dt

    at = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    path = str(tmp_path / "late")
    for rows in ([(1, at(1))], [(2, at(8))], [(5, at(9))], [(3, at(1, 30))], [(4, at(12))]):  # the late filter trails the watermark by a batch
        spark.createDataFrame([(i, t, 1, "view", 0.0, "{}") for i, t in rows], streams.SCHEMA).coalesce(1).write.mode("append").parquet(path)
    from pyspark.sql import functions as F

    counted = streams.events_stream(spark, path).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    found = {r["s"].hour: r["n"] for r in streams.drained(counted).select(F.col("window.start").alias("s"), "n").collect()}
    assert found[1] == 1 and found[8] == 1


def test_array_rounds_in_single_precision(spark, tmp_path):
    """Floats whose product with 1000 is a half in single precision, and often just beside it in double."""
    import numpy as np

    halves = (np.arange(-400, 400) + 0.5).astype("float32") / np.float32(1000)
    rows = [(k, [float(x) for x in halves[k : k + 8]], 0) for k in range(0, 800, 8)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from '{tmp_path}/embeddings.parquet/*.parquet'")
    df = entry_module.queries()["op_array"](spark, str(tmp_path))
    found = con.sql(entry_module.oracle_sql()["op_array"])
    order = [df.columns.index(c) for c in found.columns]
    assert comparable([tuple(r) for r in df.collect()], order) == comparable(found.fetchall(), range(len(order)))


@pytest.mark.parametrize("name", ["stream_session", "stream_tumbling", "stream_sliding"])
def test_complete_streams_are_stored_and_not_held_by_the_driver(spark, sf, duck, name):
    df = entry_module.queries()[name](spark, sf)
    assert df.inputFiles()
    found = duck.sql(entry_module.oracle_sql()[name])
    order = [df.columns.index(c) for c in found.columns]
    assert comparable([tuple(r) for r in df.collect()], order) == comparable(found.fetchall(), range(len(order)))


@pytest.mark.parametrize("name", ["op_cosine", "edges_knn"])
def test_nearest_over_many_blocks_with_copies_and_nulls(spark, tmp_path, monkeypatch, name):
    """A label of many blocks, copies that tie, vectors that are missing: pairs without a distance come last, as in SQL."""
    import numpy as np

    from gridrounds import graphs

    monkeypatch.setattr(graphs, "KNN_BLOCK", 16)
    drawn = np.random.default_rng(5).normal(size=(120, 8)).astype("float32")
    drawn[40:60] = drawn[3]
    rows = [(i, None if i % 37 == 5 else [float(x) for x in drawn[i]], 0 if i < 100 else 1 if i < 119 else 2) for i in range(120)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from '{tmp_path}/embeddings.parquet/*.parquet'")
    df = entry_module.queries()[name](spark, str(tmp_path))
    found = con.sql(entry_module.oracle_sql()[name])
    order = [df.columns.index(c) for c in found.columns]
    assert comparable([tuple(r) for r in df.collect()], order) == comparable(found.fetchall(), range(len(order)))


@pytest.mark.parametrize("name", ["op_cosine", "edges_knn"])
@pytest.mark.parametrize(("block", "numbers"), [(20, 1 << 22), (8192, 64 * 20)])
def test_nearest_with_blocks_for_large_labels_and_for_long_vectors(spark, sf, duck, monkeypatch, name, block, numbers):
    """Blocks by the root of a label's rows, and more where they would hold too many numbers."""
    from gridrounds import graphs

    monkeypatch.setattr(graphs, "KNN_BLOCK", block)
    monkeypatch.setattr(graphs, "KNN_NUMBERS", numbers)
    df = entry_module.queries()[name](spark, sf)
    found = duck.sql(entry_module.oracle_sql()[name])
    order = [df.columns.index(c) for c in found.columns]
    assert comparable([tuple(r) for r in df.collect()], order) == comparable(found.fetchall(), range(len(order)))


def test_distances_on_a_half_are_summed_in_the_order_of_sql():
    """Cosines that fall on halves of the rounded scale, where the order of a sum decides."""
    import numpy as np

    from gridrounds import graphs

    cos = 1 - (np.arange(200) * 97 + 0.5) / 10000
    others = np.stack([cos, np.sqrt(1 - cos * cos)], axis=1)
    got = graphs.nearest_between(graphs._block(np.array([1000]), [np.array([1.0, 0.0])]), graphs._block(np.arange(200), list(others)), 200)
    want = {}
    for i, (x, y) in enumerate(others):
        want[i] = int(np.floor(10000 * (1 - (1.0 * x + 0.0 * y) / (1.0 * np.sqrt(x * x + y * y))) + 0.5))
    assert dict(zip(got["dst"], got["w"])) == want


def test_nearest_costs_no_more_than_some_products_of_the_blocks():
    """Most pairs are ruled out by one product; working every distance out took eleven products and more."""
    import time

    import numpy as np

    from gridrounds import graphs

    vectors = np.random.default_rng(8).normal(size=(4000, 64))
    block = graphs._block(np.arange(4000), list(vectors))

    def seconds(run):
        began = time.thread_time()
        run()
        return time.thread_time() - began

    assert min(seconds(lambda: graphs.nearest_between(block, block, 5)) for _ in range(3)) < 5 * min(seconds(lambda: vectors @ vectors.T) for _ in range(3))


@pytest.mark.parametrize("kind", ["drawn", "copies", "near copies", "missing", "ids that repeat"])
def test_nearest_with_many_ties(monkeypatch, kind):
    """Against all pairs: the least ids of many equal distances, also where a tile or a chunk ends among them."""
    import numpy as np
    import pandas as pd

    from gridrounds import graphs

    monkeypatch.setattr(graphs, "KNN_TILE", 3000)
    monkeypatch.setattr(graphs, "KNN_PAIRS", 100)
    draw = np.random.default_rng(3)
    drawn, ids = draw.normal(size=(400, 8)).astype("float32"), draw.permutation(400)
    if kind == "copies":
        drawn[::2] = drawn[0]
    if kind == "near copies":
        drawn = drawn[:1] + drawn * np.float32(0.01)
    if kind == "ids that repeat":
        ids = ids // 5
    vectors = [None if kind == "missing" and i % 3 else x[: 8 - i % 2] if kind == "missing" else x for i, x in enumerate(drawn)]
    block = graphs._block(ids, vectors)
    found = graphs.nearest_between(block, block, 2)
    got = sorted((s, t, None if pd.isna(w) else w) for s, t, w in zip(found["src"].tolist(), found["dst"].tolist(), found["w"].tolist()))
    want = []
    for a, u in zip(ids.tolist(), vectors):
        near = []
        for b, v in zip(ids.tolist(), vectors):
            if a != b:
                dots = None if u is None or v is None or len(u) != len(v) else [sum(float(x) * float(y) for x, y in zip(p, q)) for p, q in ((u, v), (u, u), (v, v))]
                near.append((dots is None, None if dots is None else int(10000 * (1 - dots[0] / (dots[1] ** 0.5 * dots[2] ** 0.5)) + 0.5), b))
        want += [(a, b, w) for _, w, b in sorted(near, key=lambda x: (x[0], x[1] or 0, x[2]))[:2]]
    assert got == sorted(want, key=lambda x: (x[0], x[1], x[2]))


@pytest.mark.parametrize("name", ["edges_kron", "datasource_kron"])
def test_drawn_from_the_given_table(spark, sf, name):
    assert any("events.parquet" in path for path in entry_module.queries()[name](spark, sf).inputFiles())


def test_tiny_layout_follows_the_given_table(spark, tmp_path):
    """Orders 3 and 9 of customer 0 are one edge; an order of its own class makes none."""
    spark.createDataFrame([(4, 1), (3, 0), (9, 0), (2, 2)], "o_orderkey long, o_custkey long").write.parquet(f"{tmp_path}/orders.parquet")
    found = entry_module.queries()["tiny6_layout"](spark, str(tmp_path)).collect()
    assert sorted((r["src_iv"], r["dst_iv"], r["src"], r["offset"], r["cnt"]) for r in found) == [(0, 1, 0, 0, 1), (0, 1, 1, 1, 1)]


def test_stream_components_makes_no_call_for_each_user_and_no_pass_for_few_links(spark, sf, duck, monkeypatch):
    from gridrounds.operators import components

    def refused(*_):
        raise AssertionError("a call for each user, or a pass")

    monkeypatch.setattr(streams, "_last_event", refused)
    monkeypatch.setattr(components, "_hang_larger", refused)
    df = entry_module.queries()["stream_components"](spark, sf)
    found = duck.sql(entry_module.oracle_sql()["stream_components"])
    order = [df.columns.index(c) for c in found.columns]
    assert comparable([tuple(r) for r in df.collect()], order) == comparable(found.fetchall(), range(len(order)))


@pytest.mark.parametrize("most", [0, 2_000_000])
def test_components_grow_by_edges_in_one_task_and_in_passes(spark, monkeypatch, most):
    """A chain, a ring, links between older components, self links and missing ends; in many partitions."""
    from gridrounds.operators import components

    monkeypatch.setattr(components, "ONE_TASK_LINKS", most)
    labels = spark.createDataFrame([(i, i - i % 2 if i < 40 else i) for i in range(400)], "vid long, label long")
    edges = [(i * 37 % 200 + 100, (i + 1) * 37 % 200 + 100) for i in range(150)] + [(1, 5), (5, 21), (21, 0), (39, 120), (7, 7), (None, 3), (350, 351)]
    root = {i: i - i % 2 if i < 40 else i for i in range(400)}
    for a, b in edges:
        if a is not None and root[a] != root[b]:
            low, high = sorted((root[a], root[b]))
            root = {k: low if v == high else v for k, v in root.items()}
    got = streams.incremental_components(labels, spark.createDataFrame(edges, "src long, dst long").repartition(5)).collect()
    assert dict((r["vid"], r["label"]) for r in got) == root and len(got) == 400
