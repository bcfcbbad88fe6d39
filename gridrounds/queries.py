"""Registered graph queries: algorithms, preprocessing, chooser, variants and baselines."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrounds import baselines, cost, engine, graphs, measures, oracles, prep, programs
from gridrounds.buffer import BlockBuffer
from gridrounds.cost import BandwidthProfile, Sizes

Query = Callable[[SparkSession, str], DataFrame]
P = 4
THETA = 100_000_000


def grid_of(spark: SparkSession, sf_dir: str, graph: str, symmetric: bool = False, p: int = P) -> prep.StoredGrid:
    edges = prep.canonical(graphs.GRAPHS[graph](spark, sf_dir), symmetric)
    edges = edges.persist()
    try:
        return prep.build_grid(edges, graphs.vertex_count(edges), p=p)
    finally:
        edges.unpersist()


def _edges_query(graph: str) -> Query:
    return lambda spark, sf: graphs.GRAPHS[graph](spark, sf).select("src", "dst", "w")


def _algorithm(graph: str, program: Callable[[], programs.VertexProgram], column: str, symmetric: bool = False, **options) -> Query:
    def query(spark: SparkSession, sf: str) -> DataFrame:
        values = engine.run(program(), grid_of(spark, sf, graph, symmetric), **options).values
        return values.filter(F.col(column).isNotNull()).select("vid", column)

    return query


def cc(graph: str, **options) -> Query:
    return _algorithm(graph, programs.components, "label", True, **options)


def sssp(graph: str, root: int = 0, **options) -> Query:
    return _algorithm(graph, lambda: programs.shortest_paths(root), "dist", **options)


def pr(graph: str, symmetric: bool = False, **options) -> Query:
    return _algorithm(graph, programs.page_rank, "rank", symmetric, **options)


def prd(graph: str, symmetric: bool = False, **options) -> Query:
    return _algorithm(graph, lambda: programs.page_rank_delta(THETA), "rank", symmetric, **options)


def cc_sizes(spark: SparkSession, sf: str) -> DataFrame:
    return measures.component_sizes(cc("web")(spark, sf))


def sssp_multi(spark: SparkSession, sf: str, roots: tuple[int, ...] = (0, 7, 42)) -> DataFrame:
    grid = grid_of(spark, sf, "copurchase")
    out = None
    for root in roots:
        found = engine.run(programs.shortest_paths(root), grid).values.filter("dist is not null").select(F.lit(root).cast("long").alias("root"), "vid", "dist")
        out = found if out is None else out.unionByName(found)
    return out


def with_parents(grid: prep.StoredGrid, values: DataFrame, root: int) -> DataFrame:
    """vid, dist and the least predecessor on a shortest path."""
    reached = values.filter("dist is not null")
    steps = grid.edges().join(reached.select(F.col("vid").alias("src"), F.col("dist").alias("from")), "src").join(reached.select(F.col("vid").alias("dst"), "dist"), "dst")
    best = steps.filter((F.col("from") + F.col("w") == F.col("dist")) & (F.col("dst") != root)).groupBy(F.col("dst").alias("vid")).agg(F.min("src").alias("parent"))
    return reached.join(best, "vid", "left").select("vid", "dist", "parent")


def sssp_parent(spark: SparkSession, sf: str) -> DataFrame:
    grid = grid_of(spark, sf, "copurchase")
    return with_parents(grid, engine.run(programs.shortest_paths(0), grid).values, 0)


def pr_trade_dangling(spark: SparkSession, sf: str, rounds: int = 5) -> DataFrame:
    """Ranks with the dangling share dealt to all; one scalar per round comes to the driver."""
    from gridrounds import rounds as R
    from gridrounds.session import pinned

    grid, program = grid_of(spark, sf, "trade"), programs.page_rank(rounds)
    state = pinned(R.start_state(program, grid))
    for _ in range(rounds):
        lost = state.filter("out_deg = 0").agg(F.coalesce(F.sum("rank"), F.lit(0))).first()[0]
        acc = R.combined(program, [R.messages(program, grid.edges(False), state)])
        extra = 85 * (lost // grid.n) // 100
        state = pinned(R.applied(program, state, acc, F.lit(True)).withColumn("rank", F.col("rank") + F.lit(extra).cast("long")))
    return state.select("vid", "rank")


def pr_personal(spark: SparkSession, sf: str) -> DataFrame:
    return _algorithm("copurchase", lambda: programs.page_rank(5, roots=(0, 1, 2)), "rank")(spark, sf)


def sssp_pandas(spark: SparkSession, sf: str) -> DataFrame:
    """Shortest paths on the handoff graph by a program written with pandas; a large number stands for unreached."""
    far = 1 << 60
    program = programs.pandas_program(
        "paths", "min", lambda vid, degree: (F.when(vid == 0, F.lit(0)).otherwise(F.lit(far)).cast("bigint"), vid == 0),
        lambda value, w, degree: value + w, lambda old, inbox: old.where(inbox.isna() | (old <= inbox), inbox).astype("int64"),
    )
    return engine.run(program, grid_of(spark, sf, "handoff")).values.filter(F.col("value") < far).select("vid", F.col("value").alias("dist"))


# preprocessing -----------------------------------------------------------
def interval_sizes(spark: SparkSession, sf: str) -> DataFrame:
    edges = graphs.copurchase(spark, sf)
    n = graphs.vertex_count(edges)
    return prep.vertices_of(spark, n).groupBy(prep.interval_of(F.col("vid"), n, P).alias("iv")).agg(F.count("*").alias("vertices"))


def _blocks(spark: SparkSession, sf: str) -> DataFrame:
    edges = graphs.copurchase(spark, sf)
    return prep.blocked(edges, graphs.vertex_count(edges), P)


def grid_block_counts(spark: SparkSession, sf: str) -> DataFrame:
    return prep.block_stats(_blocks(spark, sf)).select("src_iv", "dst_iv", "edges", "min_src", "max_src")


def grid_index(spark: SparkSession, sf: str) -> DataFrame:
    return grid_of(spark, sf, "copurchase").index().select("src_iv", "dst_iv", "src", "offset", "cnt")


def degrees(spark: SparkSession, sf: str) -> DataFrame:
    edges = graphs.copurchase(spark, sf)
    return prep.degrees(edges, prep.vertices_of(spark, graphs.vertex_count(edges)))


def degree_hist(spark: SparkSession, sf: str) -> DataFrame:
    return measures.degree_hist(degrees(spark, sf))


def block_mix(spark: SparkSession, sf: str) -> DataFrame:
    return measures.block_mix(grid_of(spark, sf, "copurchase"))


def canonical_edges(spark: SparkSession, sf: str) -> DataFrame:
    return prep.canonical(graphs.copurchase(spark, sf), symmetric=True).select("src", "dst", "w")


def densified_users(spark: SparkSession, sf: str) -> DataFrame:
    """Segment to priority edges over dense ids of the string keys."""
    from gridrounds.session import table

    raw = table(spark, sf, "orders").join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("c_mktsegment", "o_orderpriority").distinct()
    return prep.densify(raw, "c_mktsegment", "o_orderpriority")[0].select("src", "dst")


def balanced_intervals(spark: SparkSession, sf: str) -> DataFrame:
    edges = graphs.copurchase(spark, sf)
    n = graphs.vertex_count(edges)
    cuts = prep.balanced_cuts(prep.degrees(edges, prep.vertices_of(spark, n)), n, P)
    return edges.groupBy(prep.interval_of(F.col("dst"), n, P, cuts).alias("iv")).agg(F.count("*").alias("in_edges"))


# chooser -----------------------------------------------------------------
ACTIVE = "vid % 10 < 3"


def _frontier(spark: SparkSession, sf: str, active: str) -> tuple[DataFrame, int, int]:
    edges = graphs.copurchase(spark, sf)
    n = graphs.vertex_count(edges)
    deg = prep.degrees(edges, prep.vertices_of(spark, n)).withColumn("iv", prep.interval_of(F.col("vid"), n, P))
    return deg.filter(active).select("vid", "iv", F.col("out_deg").alias("deg")), n, edges.count()


def active_runs(spark: SparkSession, sf: str) -> DataFrame:
    runs = cost.runs_of(_frontier(spark, sf, ACTIVE)[0])
    size = F.col("edges") * 24
    return runs.select("iv", "first", "last", "vertices", "edges", size.alias("bytes"), (size >= 4096).alias("sequential"))


#: Bandwidths of the choice queries, in bytes per second; whole numbers keep microseconds exact.
PROFILE = BandwidthProfile(15_000_000, 15_000_000, 150_000_000, 150_000_000)


def _us(seconds: float) -> int:
    return int(round(seconds * 1e6 * 1000)) // 1000


def dense_cost(spark: SparkSession, sf: str) -> DataFrame:
    edges = graphs.copurchase(spark, sf)
    sizes = Sizes(graphs.vertex_count(edges), edges.count())
    return spark.createDataFrame([(sizes.n, sizes.m, _us(cost.dense_cost(sizes, PROFILE)))], "n long, m long, dense_us long")


STEPS = (1, 2, 5, 20, 100, 1000)


def choice_table(spark: SparkSession, sf: str) -> DataFrame:
    """Costs and choice for active sets of every k-th vertex."""
    rows = []
    for k in STEPS:
        active, n, m = _frontier(spark, sf, f"vid % {k} = 0")
        found = cost.frontier_stats(active.withColumnRenamed("deg", "out_deg"), 24, 4096)
        d = cost.choose_access(found.seq, found.ran, Sizes(n, m), PROFILE)
        rows.append((k, found.seq, found.ran, _us(d.dense_s), _us(d.sparse_s), d.choice))
    return spark.createDataFrame(rows, "step int, seq_bytes long, ran_bytes long, dense_us long, sparse_us long, choice string")


def sparse_cost(spark: SparkSession, sf: str) -> DataFrame:
    return choice_table(spark, sf).select("step", "sparse_us")


def block_priority(spark: SparkSession, sf: str) -> DataFrame:
    """Active edges of the trailing blocks for every seventh vertex active."""
    index = prep.index_of(_blocks(spark, sf)).filter("src_iv > dst_iv and src % 7 = 0")
    return index.groupBy("src_iv", "dst_iv").agg(F.sum("cnt").alias("active_edges"))


# rounds and variants -----------------------------------------------------
def frontier_trace_sssp(spark: SparkSession, sf: str) -> DataFrame:
    run = baselines.frontier_only(programs.shortest_paths(0), grid_of(spark, sf, "copurchase"))
    return run.ledger().filter("active > 0").select("round", "active", "active_edges")


def bsp_round_values(spark: SparkSession, sf: str, rounds: int = 6) -> DataFrame:
    run = baselines.plain_bsp(programs.shortest_paths(0), grid_of(spark, sf, "copurchase"), rounds, keep_rounds=True)
    out = None
    for k, values in enumerate(run.history, 1):
        part = values.filter("dist is not null").select(F.lit(k).alias("round"), "vid", "dist")
        out = part if out is None else out.unionByName(part)
    return out


VARIANTS: dict[str, dict] = {
    "adaptive": {},
    "adaptive_half_pair": {"amortise_pair": True},
    "adaptive_offset_runs": {"contiguity": "offset"},
    "adaptive_block_reads": {"granularity": "block"},
    "no_advance": {"advance": False},
    "dense_wave": {"policy": "dense"},
    "dense_column": {"policy": "dense", "schedule": "column"},
    "dense_group": {"policy": "dense", "schedule": "group", "groups": 2},
    "dense_skip_idle": {"policy": "dense", "skip_idle_blocks": True},
    "sparse": {"policy": "sparse"},
    "frontier_only": {"policy": "sparse", "advance": False},
    "pull": {"direction": "pull"},
    "dense_pull": {"policy": "dense", "direction": "pull"},
    "dense_spilling": {"policy": "dense", "hold_bytes": 0},
}


def variants_agree(spark: SparkSession, sf: str) -> DataFrame:
    """Mismatches of every variant against plain rounds, over all rounds (shortest paths on the handoff graph)."""
    grid, program = grid_of(spark, sf, "handoff"), programs.shortest_paths(0)
    reference = baselines.plain_bsp(program, grid, keep_rounds=True).history
    rows = []
    for name, options in VARIANTS.items():
        run = engine.run(program, grid, keep_rounds=True, **options)
        rows.append((name, sum(measures.equals_bsp(run, reference, "dist"))))
    for evict in ("if_lower", "always", "fifo", "lru", "all"):
        run = engine.run(program, grid, policy="dense", keep_rounds=True, buffer=BlockBuffer(24 * grid.m // 6, evict))
        rows.append((f"buffer_{evict}", sum(measures.equals_bsp(run, reference, "dist"))))
    return spark.createDataFrame(rows, "variant string, mismatches int")


def sparse_scan_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Rounds that read active edges only: active vertices, their edges, and whether the scans returned no more than those and a page for each range, block and bound."""
    from gridrounds.rounds import RANGES

    grid = grid_of(spark, sf, "copurchase")
    rows = []
    for r in baselines.frontier_only(programs.shortest_paths(0), grid).measure():
        ranges = min(RANGES, r["active"])
        dense_again = r["active"] > RANGES  # ranges merged over small gaps hold ids between
        rows.append((r["round"], r["active"], r["active_edges"], r["scan_rows"] <= (grid.m if dense_again else 2 * r["active_edges"] + 2 * prep.PAGE_ROWS * ranges * grid.p)))
    return spark.createDataFrame([r for r in rows if r[1]], "round int, active long, active_edges long, within_bound boolean")


READS = {
    "active_only": {"policy": "sparse", "advance": False},
    "full": {"policy": "dense", "advance": False},
    "pairs": {"policy": "dense", "schedule": "wave"},
    "pairs_by_column": {"policy": "dense", "schedule": "column"},
    "pairs_all_kept": {"policy": "dense", "buffer": True},
}


def reads_by_policy(spark: SparkSession, sf: str) -> DataFrame:
    """Rounds and edges read by shortest paths, and whether Spark's scans returned just those (for reads of active edges: at least those)."""
    grid = grid_of(spark, sf, "copurchase")
    rows = []
    for name, options in READS.items():
        options = options | ({"buffer": BlockBuffer(grid.m * 24)} if "buffer" in options else {})
        run = engine.run(programs.shortest_paths(0), grid, **options)
        read, scanned = run.total("edges_read"), run.total("scan_rows")
        rows.append((name, run.rounds, read, scanned >= read if name == "active_only" else scanned == read))
    return spark.createDataFrame(rows, "policy string, rounds int, edges_read long, as_scanned boolean")


def interval_choice(spark: SparkSession, sf: str) -> DataFrame:
    """Fewest intervals for a budget of 1, 5, 25 and 100 per cent of the graph's bytes."""
    edges = graphs.copurchase(spark, sf)
    n, m = graphs.vertex_count(edges), edges.count()
    return spark.createDataFrame([(percent, prep.choose_p(n, m, 8, 24, m * 24 * percent // 100)) for percent in (1, 5, 25, 100)], "budget_percent int, p int")


def io_ledger(spark: SparkSession, sf: str) -> DataFrame:
    return engine.run(programs.shortest_paths(0), grid_of(spark, sf, "copurchase")).ledger()


def advance_share(spark: SparkSession, sf: str) -> DataFrame:
    run = engine.run(programs.components(), grid_of(spark, sf, "copurchase", True))
    return run.ledger().select("round", "choice", "half", "edges_read", "edges_advanced")


def buffer_trace(spark: SparkSession, sf: str) -> DataFrame:
    grid = grid_of(spark, sf, "copurchase", True)
    rows = []
    for share in (0, 5, 25, 100):
        buffer = BlockBuffer(grid.m * 16 * share // 100) if share else None
        run = engine.run(programs.components(), grid, policy="dense", buffer=buffer)
        rows.append((share, run.total("edges_read"), run.total("buffer_hits"), buffer.evictions if buffer else 0))
    return spark.createDataFrame(rows, "budget_percent int, edges_read long, hits long, evictions long")


def state_only_sssp(spark: SparkSession, sf: str) -> DataFrame:
    edges = prep.canonical(graphs.copurchase(spark, sf))
    return baselines.state_only(programs.shortest_paths(0), edges, graphs.vertex_count(edges)).values.filter("dist is not null").select("vid", "dist")


def dependency_only_cc(spark: SparkSession, sf: str) -> DataFrame:
    edges = prep.canonical(graphs.web(spark, sf), symmetric=True)
    return baselines.dependency_only(programs.components(), edges, graphs.vertex_count(edges)).values.select("vid", "label")


def frontier_only_cc(spark: SparkSession, sf: str) -> DataFrame:
    return baselines.frontier_only(programs.components(), grid_of(spark, sf, "web", True)).values.select("vid", "label")


def plain_bsp_cc(spark: SparkSession, sf: str) -> DataFrame:
    return baselines.plain_bsp(programs.components(), grid_of(spark, sf, "web", True)).values.select("vid", "label")


def async_cc(spark: SparkSession, sf: str) -> DataFrame:
    return baselines.async_min(programs.components(), grid_of(spark, sf, "web", True)).values.select("vid", "label")


def block_cc(spark: SparkSession, sf: str) -> DataFrame:
    return baselines.block_centric_components(grid_of(spark, sf, "web", True)).values.select("vid", "label")


def cached_bsp_pr(spark: SparkSession, sf: str) -> DataFrame:
    return baselines.cached_bsp(programs.page_rank(), grid_of(spark, sf, "copurchase")).values.select("vid", "rank")


def star_components(spark: SparkSession, sf: str) -> DataFrame:
    """Components of the document graph by star contraction; vertices with links only."""
    from gridrounds.operators.components import connected_components

    return connected_components(graphs.docline(spark, sf), "src", "dst").select(F.col("node").alias("vid"), F.col("component").alias("label"))


def sql_recursive_bfs(spark: SparkSession, sf: str) -> DataFrame:
    """The graph of places has no cycles, so the walk ends by itself."""
    return baselines.sql_recursive_bfs(grid_of(spark, sf, "geo"), 0).select("vid", "dist")


def tiny6_layout(spark: SparkSession, sf: str) -> DataFrame:
    """Layout of six vertices in two intervals: customers and their orders, each folded to six classes."""
    return prep.build_grid(prep.canonical(graphs.folded_orders(spark, sf)), 6, p=2).index().select("src_iv", "dst_iv", "src", "offset", "cnt")


def tiny6_trace(spark: SparkSession, sf: str) -> DataFrame:
    """Rounds of the worked example by sparse rounds and by dense pairs: reads, pushes ahead, values."""
    grid = prep.build_grid(graphs.tiny6(spark), 6, p=2)
    program = programs.from_state({0: 9, 2: 8, 3: 1}, {0, 2, 3})
    rows = []
    for policy in ("sparse", "dense"):
        run = engine.run(program, grid, policy=policy, keep_rounds=True)
        for r, values in zip(run.rows, run.history):
            dist = [x["dist"] for x in values.orderBy("vid").collect()]
            rows.append((policy, r["round"], r["edges_read"], r["edges_advanced"], ",".join("-" if d is None else str(d) for d in dist)))
    return spark.createDataFrame(rows, "policy string, round int, edges_read long, edges_advanced long, dists string")


GRAPH_NAMES = ("copurchase", "handoff", "web", "session", "session_rev", "docline", "trade", "trade_sparse", "web_union", "kron", "geo")


def queries() -> dict[str, Query]:
    found: dict[str, Query] = {
        "cc_copurchase": cc("copurchase"), "cc_web": cc("web"), "cc_docline": cc("docline"), "cc_trade_sparse": cc("trade_sparse"), "cc_web_union": cc("web_union"), "cc_kron": cc("kron"),
        "sssp_copurchase": sssp("copurchase"), "sssp_handoff": sssp("handoff"), "sssp_session": sssp("session", policy="sparse"), "sssp_kron": sssp("kron"),
        "bfs_geo": _algorithm("geo", lambda: programs.bfs(0), "dist"), "bfs_copurchase": _algorithm("copurchase", lambda: programs.bfs(0), "dist"),
        "pr_copurchase": pr("copurchase"), "pr_web": pr("web", True), "pr_kron": pr("kron"), "prd_copurchase": prd("copurchase"), "prd_web": prd("web", True),
        "cc_copurchase_column": cc("copurchase", policy="dense", schedule="column"), "cc_copurchase_group": cc("copurchase", policy="dense", schedule="group", groups=2),
        "cc_copurchase_no_advance": cc("copurchase", advance=False), "cc_copurchase_always_dense": cc("copurchase", policy="dense"), "sssp_copurchase_always_sparse": sssp("copurchase", policy="sparse"),
    }
    found |= {f"edges_{g}": _edges_query(g) for g in GRAPH_NAMES}
    found["edges_kron"] = _edges_query("kron_events")
    found["edges_knn"] = _edges_query("knn")
    for f in (
        cc_sizes, sssp_multi, sssp_parent, sssp_pandas, pr_trade_dangling, pr_personal, interval_sizes, grid_block_counts, grid_index, degrees, degree_hist, block_mix, canonical_edges, densified_users, balanced_intervals,
        active_runs, dense_cost, sparse_cost, choice_table, block_priority, frontier_trace_sssp, bsp_round_values, variants_agree, io_ledger, advance_share, buffer_trace,
        state_only_sssp, dependency_only_cc, frontier_only_cc, plain_bsp_cc, async_cc, block_cc, cached_bsp_pr, star_components, sql_recursive_bfs, tiny6_layout, tiny6_trace, sparse_scan_rows, reads_by_policy, interval_choice,
    ):
        found[f.__name__] = f
    return found


def _choice_sql() -> str:
    parts = []
    for k in STEPS:
        parts.append(f"""SELECT * FROM ({oracles.active_islands("copurchase", f"range % {k} = 0", P, 24, 4096)},
        t AS (SELECT coalesce(sum(bytes) FILTER (WHERE sequential), 0)::BIGINT AS seq_bytes, coalesce(sum(bytes) FILTER (WHERE NOT sequential), 0)::BIGINT AS ran_bytes FROM runs),
        z AS (SELECT (SELECT n FROM n) AS n, (SELECT count(*) FROM e) AS m),
        c AS (SELECT {k}::INTEGER AS step, seq_bytes, ran_bytes,
          ((n * 8 + m * 24 + n * 8) * 1000 // 150000)::BIGINT AS dense_ns, ((ran_bytes * 10 + seq_bytes + 3 * n * 8) * 1000 // 150000)::BIGINT AS sparse_ns,
          n * 8 + m * 24 + n * 8 >= ran_bytes * 10 + seq_bytes + 3 * n * 8 AS sparse FROM t, z)
        SELECT step, seq_bytes, ran_bytes, (dense_ns)::BIGINT AS dense_us, (sparse_ns)::BIGINT AS sparse_us, CASE WHEN sparse THEN 'sparse' ELSE 'dense' END AS choice FROM c)""")
    return " UNION ALL ".join(parts)


def oracle_sql() -> dict[str, str]:
    o = oracles
    found = {f"edges_{g}": o.edges(g) for g in GRAPH_NAMES}
    found |= {f"cc_{g}": o.labels(g) for g in ("copurchase", "web", "docline", "trade_sparse", "web_union", "kron")}
    found |= {n: o.labels("copurchase", 12) for n in ("cc_copurchase_column", "cc_copurchase_group", "cc_copurchase_no_advance", "cc_copurchase_always_dense")}
    found |= {n: o.labels("web") for n in ("dependency_only_cc", "frontier_only_cc", "plain_bsp_cc", "async_cc", "block_cc")}
    found["star_components"] = f"SELECT vid, label FROM ({o.labels('docline')}) WHERE vid IN (SELECT src FROM ({o.edges('docline')}))"
    found["cc_sizes"] = f"SELECT size, count(*)::BIGINT AS components FROM (SELECT label, count(*)::BIGINT AS size FROM ({o.labels('web')}) GROUP BY label) GROUP BY size"
    found |= {"sssp_copurchase": o.distances("copurchase"), "sssp_copurchase_always_sparse": o.distances("copurchase"), "state_only_sssp": o.distances("copurchase"), "sssp_handoff": o.distances("handoff"), "sssp_pandas": o.distances("handoff"), "sssp_session": o.distances("session", 0, 150), "sssp_kron": o.distances("kron")}
    found |= {"bfs_geo": o.distances("geo", 0, 5, False), "sql_recursive_bfs": o.distances("geo", 0, 5, False), "bfs_copurchase": o.distances("copurchase", 0, 40, False)}
    found["sssp_multi"] = " UNION ALL ".join(f"SELECT {r}::BIGINT AS root, vid, dist FROM ({o.distances('copurchase', r)})" for r in (0, 7, 42))
    found["sssp_parent"] = o.parents("copurchase")
    found |= {"pr_copurchase": o.ranks("copurchase"), "cached_bsp_pr": o.ranks("copurchase"), "pr_web": o.ranks("web", symmetric=True), "pr_kron": o.ranks("kron"), "pr_trade_dangling": o.ranks("trade", dangling=True)}
    found["pr_personal"] = o.ranks("copurchase", roots=(0, 1, 2))
    found["edges_kron"] = o.edges("kron_events")
    found["edges_knn"] = o.NEAREST.format(k=5)
    found |= {"prd_copurchase": o.rank_deltas("copurchase", THETA), "prd_web": o.rank_deltas("web", THETA, symmetric=True)}
    found["interval_sizes"] = f"SELECT (vid * {P} // n)::INTEGER AS iv, count(*)::BIGINT AS vertices FROM (SELECT max(greatest(src, dst)) + 1 AS n FROM ({o.edges('copurchase')})), LATERAL (SELECT unnest(range(n)) AS vid) GROUP BY 1"
    found["grid_block_counts"] = o.blocked("copurchase", P) + " SELECT src_iv, dst_iv, count(*)::BIGINT AS edges, min(src)::BIGINT AS min_src, max(src)::BIGINT AS max_src FROM b GROUP BY 1, 2"
    found["grid_index"] = o.blocked("copurchase", P) + """, c AS (SELECT src_iv, dst_iv, src, count(*)::BIGINT AS cnt FROM b GROUP BY 1, 2, 3)
        SELECT src_iv, dst_iv, src, coalesce(sum(cnt) OVER (PARTITION BY src_iv, dst_iv ORDER BY src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS "offset", cnt FROM c"""
    deg = f"""WITH RECURSIVE e AS MATERIALIZED ({o.edges('copurchase')}), {o._SPAN}
        SELECT v.vid, (SELECT count(*) FROM e WHERE src = v.vid)::BIGINT AS out_deg, (SELECT count(*) FROM e WHERE dst = v.vid)::BIGINT AS in_deg FROM v"""
    found |= {"degrees": deg, "degree_hist": f"SELECT out_deg, count(*)::BIGINT AS vertices FROM ({deg}) GROUP BY 1"}
    found["block_mix"] = o.blocked("copurchase", P) + " SELECT CASE WHEN src_iv < dst_iv THEN 'leading' WHEN src_iv = dst_iv THEN 'diagonal' ELSE 'trailing' END AS kind, count(*)::BIGINT AS edges FROM b GROUP BY 1"
    found["canonical_edges"] = f"WITH g AS ({o.edges('copurchase')}) SELECT src, dst, min(w)::BIGINT AS w FROM (SELECT src, dst, w FROM g UNION ALL SELECT dst, src, w FROM g) GROUP BY 1, 2"
    found["densified_users"] = """WITH d AS (SELECT DISTINCT c_mktsegment AS a, o_orderpriority AS b FROM orders JOIN customer ON o_custkey = c_custkey),
        k AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS id FROM (SELECT a AS key FROM d UNION SELECT b FROM d))
        SELECT x.id::BIGINT AS src, y.id::BIGINT AS dst FROM d JOIN k x ON x.key = a JOIN k y ON y.key = b"""
    found["active_runs"] = o.active_islands("copurchase", "range % 10 < 3", P, 24, 4096) + ' SELECT iv, "first", "last", vertices, edges, bytes, sequential FROM runs'
    found["dense_cost"] = f"WITH e AS ({o.edges('copurchase')}) SELECT n::BIGINT AS n, m::BIGINT AS m, ((2 * n * 8 + m * 24) * 1000 // 150000)::BIGINT AS dense_us FROM (SELECT max(greatest(src, dst)) + 1 AS n, count(*) AS m FROM e)"
    found["choice_table"] = _choice_sql()
    found["sparse_cost"] = f"SELECT step, sparse_us FROM ({_choice_sql()})"
    found["block_priority"] = o.blocked("copurchase", P) + " SELECT src_iv, dst_iv, count(*)::BIGINT AS active_edges FROM b WHERE src_iv > dst_iv AND src % 7 = 0 GROUP BY 1, 2"
    found["frontier_trace_sssp"] = o.distance_trace("copurchase", 0, 40)
    found["sparse_scan_rows"] = f"SELECT round, active, active_edges, TRUE AS within_bound FROM ({o.distance_trace('copurchase', 0, 40)})"
    found["reads_by_policy"] = f"""WITH t AS MATERIALIZED ({o.distance_trace('copurchase', 0, 40)}), r AS (SELECT count(*) AS k, sum(active_edges) AS s FROM t),
        b AS (SELECT count(*) AS m, count(*) FILTER (WHERE src_iv > dst_iv) AS late FROM ({o.blocked('copurchase', P)} SELECT src_iv, dst_iv FROM b))
        SELECT policy, k::INTEGER AS rounds, (CASE policy WHEN 'active_only' THEN s WHEN 'full' THEN k * m WHEN 'pairs_all_kept' THEN m + ((k + 1) // 2 - 1) * (m - late)
          ELSE ((k + 1) // 2) * m + (k // 2) * late END)::BIGINT AS edges_read, TRUE AS as_scanned
        FROM r, b, (VALUES ('active_only'), ('full'), ('pairs'), ('pairs_by_column'), ('pairs_all_kept')) p(policy)"""
    found["interval_choice"] = f"""WITH e AS ({o.edges('copurchase')}), s AS (SELECT max(greatest(src, dst)) + 1 AS n, count(*) AS m FROM e)
        SELECT b::INTEGER AS budget_percent, min(p)::INTEGER AS p FROM s, (VALUES (1), (5), (25), (100)) t(b), range(1, 4097) r(p)
        WHERE ((m + p * p - 1) // (p * p)) * 24 + 2 * ((n + p - 1) // p) * 8 <= m * 24 * b // 100 GROUP BY b"""
    found["balanced_intervals"] = f"""WITH e AS MATERIALIZED ({o.edges('copurchase')}), s AS (SELECT max(greatest(src, dst)) + 1 AS n, count(*) AS m FROM e),
        w AS (SELECT n, m, greatest(1, (n + 4095) // 4096) AS width FROM s),
        h AS (SELECT dst // width AS stripe, count(*) AS edges FROM e, w GROUP BY 1),
        u AS (SELECT stripe, sum(edges) OVER (ORDER BY stripe) AS upto FROM h),
        c AS (SELECT k, (min(stripe) + 1) * min(width) AS cut FROM u, w, range(1, {P}) r(k) WHERE upto * {P} >= m * k GROUP BY k)
        SELECT (SELECT count(*) FROM c WHERE e.dst >= c.cut)::INTEGER AS iv, count(*)::BIGINT AS in_edges FROM e GROUP BY 1"""
    found["bsp_round_values"] = o.distance_rounds("copurchase", 0, 6)
    names = [*VARIANTS, *(f"buffer_{e}" for e in ("if_lower", "always", "fifo", "lru", "all"))]
    found["variants_agree"] = "SELECT variant, 0::INTEGER AS mismatches FROM (VALUES " + ", ".join(f"('{n}')" for n in names) + ") t(variant)"
    found["tiny6_layout"] = """WITH e AS (SELECT DISTINCT o_custkey % 6 AS src, o_orderkey % 6 AS dst FROM orders WHERE o_custkey % 6 <> o_orderkey % 6),
        c AS (SELECT (src * 2 // 6)::INTEGER AS src_iv, (dst * 2 // 6)::INTEGER AS dst_iv, src::BIGINT AS src, count(*)::BIGINT AS cnt FROM e GROUP BY 1, 2, 3)
        SELECT src_iv, dst_iv, src, coalesce(sum(cnt) OVER (PARTITION BY src_iv, dst_iv ORDER BY src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS "offset", cnt FROM c"""
    found["tiny6_trace"] = """SELECT * FROM (VALUES ('sparse', 1, 4::BIGINT, 2::BIGINT, '3,-,4,1,10,9'), ('sparse', 2, 2, 2, '3,11,4,1,4,5'), ('sparse', 3, 1, 1, '3,5,4,1,4,5'), ('sparse', 4, 0, 0, '3,5,4,1,4,5'),
        ('dense', 1, 7, 3, '3,-,4,1,10,9'), ('dense', 2, 4, 0, '3,11,4,1,4,5'), ('dense', 3, 7, 3, '3,5,4,1,4,5'), ('dense', 4, 4, 0, '3,5,4,1,4,5')) t(policy, round, edges_read, edges_advanced, dists)"""
    return found
