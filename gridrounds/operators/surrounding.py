"""Operators around the graph methods, each on a given table or graph, with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrounds import graphs, oracles, prep
from gridrounds.session import scratch_path, table

G1 = oracles.edges("copurchase")
_FRONT = "SELECT range::BIGINT AS vid FROM range((SELECT max(greatest(src, dst)) + 1 FROM g)) WHERE range % 11 = 0"


def _g1(spark: SparkSession, sf: str) -> DataFrame:
    return graphs.copurchase(spark, sf)


def _front(spark: SparkSession, sf: str, step: int = 11) -> DataFrame:
    n = graphs.vertex_count(_g1(spark, sf))
    return prep.vertices_of(spark, n).filter(F.col("vid") % step == 0)


def _degrees(spark: SparkSession, sf: str) -> DataFrame:
    e = _g1(spark, sf)
    return prep.degrees(e, prep.vertices_of(spark, graphs.vertex_count(e)))


_DEG = f"""(SELECT v.vid, coalesce(o.c, 0)::BIGINT AS out_deg, coalesce(i.c, 0)::BIGINT AS in_deg FROM
 (SELECT range::BIGINT AS vid FROM range((SELECT max(greatest(src, dst)) + 1 FROM ({G1})))) v
 LEFT JOIN (SELECT src, count(*) AS c FROM ({G1}) GROUP BY src) o ON o.src = v.vid LEFT JOIN (SELECT dst, count(*) AS c FROM ({G1}) GROUP BY dst) i ON i.dst = v.vid)"""


# scans and sinks ---------------------------------------------------------
def op_scan_prune(spark, sf):
    """Two columns and a pushed filter out of eleven."""
    return table(spark, sf, "lineitem").filter("l_quantity >= 45").select("l_orderkey", "l_quantity")


def _roundtrip(spark, sf, kind):
    path = scratch_path(spark, f"edges-{kind}")
    writer = _g1(spark, sf).write
    schema = "src long, dst long, w long"
    if kind == "csv":
        writer.option("header", True).csv(path)
        return spark.read.schema(schema).option("header", True).csv(path)
    if kind == "text":
        _g1(spark, sf).select(F.concat_ws("\t", "src", "dst", "w").alias("value")).write.text(path)
        from gridrounds.sources.files import edge_list

        return edge_list(spark, path)
    getattr(writer, kind)(path)
    return getattr(spark.read.schema(schema), kind)(path)


def op_csv_roundtrip(spark, sf):
    return _roundtrip(spark, sf, "csv")


def op_json_roundtrip(spark, sf):
    return _roundtrip(spark, sf, "json")


def op_orc_roundtrip(spark, sf):
    return _roundtrip(spark, sf, "orc")


def op_text_roundtrip(spark, sf):
    return _roundtrip(spark, sf, "text")


# projection and filter ---------------------------------------------------
def op_project(spark, sf):
    """Weight left out, as for programs without weights."""
    return _g1(spark, sf).select("src", "dst")


def op_filter_range(spark, sf):
    return _g1(spark, sf).filter(F.col("src").between(10, 99))


def op_filter_in(spark, sf):
    return _g1(spark, sf).filter(F.col("src").isin(1, 5, 9, 13) & (F.col("w") > 3))


def op_filter_like(spark, sf):
    return table(spark, sf, "part").filter(F.col("p_type").isNotNull() & F.col("p_name").like("%a%") & F.col("p_brand").rlike("[13]")).select("p_partkey", "p_name")


# joins -------------------------------------------------------------------
def op_join_broadcast(spark, sf):
    """A frontier of checked size against the edges."""
    front = _front(spark, sf)
    small = front.count() <= 1_000_000
    side = F.broadcast(front) if small else front
    return _g1(spark, sf).join(side, F.col("src") == F.col("vid")).select("src", "dst", "w")


def _state_join(spark, sf, hint):
    e, d = _g1(spark, sf), _degrees(spark, sf)
    return e.join(d.hint(hint), e.src == d.vid).groupBy("dst").agg(F.sum("out_deg").alias("total"))


def op_join_smj(spark, sf):
    return _state_join(spark, sf, "merge")


def op_join_shj(spark, sf):
    return _state_join(spark, sf, "shuffle_hash")


def op_join_bucketed(spark, sf):
    """Edges and state stored by the same buckets: no exchange for the join itself."""
    import uuid

    name = f"gr_{uuid.uuid4().hex[:12]}"
    e, s = prep.build_bucketed(_g1(spark, sf), _degrees(spark, sf), name, 4)
    return spark.table(e).join(spark.table(s), F.col("src") == F.col("vid")).groupBy("dst").agg(F.sum("out_deg").alias("total"))


def op_semi(spark, sf):
    return _g1(spark, sf).join(_front(spark, sf).withColumnRenamed("vid", "src"), "src", "left_semi").select("src", "dst", "w")


def op_anti(spark, sf):
    return _g1(spark, sf).join(_front(spark, sf).withColumnRenamed("vid", "src"), "src", "left_anti").select("src", "dst", "w")


def op_left_outer(spark, sf):
    inbox = _g1(spark, sf).filter("src % 11 = 0").groupBy(F.col("dst").alias("vid")).agg(F.min("w").alias("acc"))
    n = graphs.vertex_count(_g1(spark, sf))
    return prep.vertices_of(spark, n).join(inbox, "vid", "left").select("vid", "acc")


def op_full_outer(spark, sf):
    e = _g1(spark, sf)
    a = e.filter("src % 11 = 0").groupBy(F.col("dst").alias("vid")).agg(F.min("w").alias("a"))
    b = e.filter("src % 13 = 0").groupBy(F.col("dst").alias("vid")).agg(F.min("w").alias("b"))
    return a.join(b, "vid", "full").select("vid", "a", "b")


def op_range_join(spark, sf):
    """Vertices to unequal id ranges; the range table has as many rows as there are intervals."""
    cuts = spark.createDataFrame([(0, 0, 17), (1, 17, 60), (2, 60, 1 << 40)], "iv int, lo long, hi long")
    n = graphs.vertex_count(_g1(spark, sf))
    return prep.vertices_of(spark, n).join(F.broadcast(cuts), (F.col("vid") >= F.col("lo")) & (F.col("vid") < F.col("hi"))).select("vid", "iv")


def op_asof(spark, sf):
    """Each event with the user's latest earlier click."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    click = F.when(F.col("event_type") == "click", F.col("event_id"))
    return table(spark, sf, "events").select("event_id", F.last(click, ignorenulls=True).over(before).alias("click_id"))


def op_interval_join(spark, sf):
    """Purchases within an hour after a view of the same user; hour buckets make the time range an equality."""
    e = table(spark, sf, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    views = e.filter("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("us").alias("at"), F.explode(F.array(F.expr(f"us div {hour}"), F.expr(f"us div {hour} + 1"))).alias("bucket"))
    buys = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), "us", F.expr(f"us div {hour}").alias("bucket"))
    return views.join(buys, ["user_id", "bucket"]).filter((F.col("us") >= F.col("at")) & (F.col("us") - F.col("at") <= hour)).select("view_id", "purchase_id")


def op_self_join(spark, sf):
    """Pairs of lines of one order with the lower part first."""
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = li.withColumnRenamed("l_partkey", "other")
    return li.join(other, "l_orderkey").filter("l_partkey < other").groupBy("l_partkey", "other").agg(F.count("*").alias("orders")).filter("orders >= 2")


def op_cross(spark, sf):
    """Regions by priorities; both sides are dimension tables of fixed size."""
    p = table(spark, sf, "orders").select("o_orderpriority").distinct()
    return table(spark, sf, "region").select("r_name").crossJoin(p).select("r_name", "o_orderpriority")


# aggregation -------------------------------------------------------------
def op_msg_agg(spark, sf):
    return _g1(spark, sf).groupBy("dst").agg(F.min("w").alias("lo"), F.max("w").alias("hi"), F.sum("w").alias("total"), F.count("*").alias("n"))


def op_count_distinct(spark, sf):
    li = table(spark, sf, "lineitem")
    return li.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"))


def op_approx_distinct(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


def op_argmin(spark, sf):
    best = F.min(F.struct("w", "src"))
    return _g1(spark, sf).groupBy("dst").agg(best.alias("b")).select("dst", F.col("b.src").alias("src"), F.col("b.w").alias("w"))


def op_adjacency(spark, sf):
    lists = F.sort_array(F.collect_list(F.struct("dst", "w")))
    return _g1(spark, sf).groupBy("src").agg(F.concat_ws(",", F.transform(lists, lambda x: F.concat_ws(":", x["dst"].cast("string"), x["w"].cast("string")))).alias("adjacent"))


def _grid_blocks(spark, sf):
    e = _g1(spark, sf)
    return prep.blocked(e, graphs.vertex_count(e), 4)


def op_rollup_blocks(spark, sf):
    return _grid_blocks(spark, sf).rollup("src_iv", "dst_iv").agg(F.count("*").alias("edges"))


def op_cube_blocks(spark, sf):
    return _grid_blocks(spark, sf).cube("src_iv", "dst_iv").agg(F.count("*").alias("edges"))


def op_gsets(spark, sf):
    return _grid_blocks(spark, sf).groupingSets([["src_iv"], ["dst_iv"]], "src_iv", "dst_iv").agg(F.count("*").alias("edges"))


def op_pivot_grid(spark, sf):
    return _grid_blocks(spark, sf).groupBy("src_iv").pivot("dst_iv", [0, 1, 2, 3]).agg(F.count("src")).select("src_iv", *(F.col(str(i)).alias(f"to_{i}") for i in range(4)))


def op_percentile(spark, sf):
    return _degrees(spark, sf).agg(F.expr("percentile(out_deg, 0.5)").alias("median"), F.expr("percentile(out_deg, 0.9)").alias("p90"), F.max("out_deg").alias("top"), F.round(F.stddev_pop("out_deg"), 6).alias("spread"), F.bool_or(F.col("out_deg") == 0).alias("has_sink"))


def op_hist(spark, sf):
    return _degrees(spark, sf).groupBy(F.least(F.expr("out_deg div 5"), F.lit(10)).alias("bin")).agg(F.count("*").alias("vertices"))


# windows and order -------------------------------------------------------
def op_rank(spark, sf):
    """Ranks of edges by weight within their source."""
    w = Window.partitionBy("src").orderBy(F.desc("w"), "dst")
    by_w = Window.partitionBy("src").orderBy(F.desc("w"))
    return _g1(spark, sf).select("src", "dst", F.row_number().over(w).alias("rn"), F.rank().over(by_w).alias("rk"), F.dense_rank().over(by_w).alias("dr"), F.ntile(4).over(w).alias("quarter"))


def op_lag_lead(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    full = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(w).alias("prev_id"), F.lead("event_id").over(w).alias("next_id"), F.first("event_id").over(full).alias("first_id"), F.nth_value("event_id", 2).over(full).alias("second_id"))


def op_running_offset(spark, sf):
    w = Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, -1)
    return _g1(spark, sf).select("src", "dst", F.coalesce(F.sum("w").over(w), F.lit(0)).alias("before"))


def op_range_frame(spark, sf):
    """Events of the same user in the hour up to each event."""
    e = table(spark, sf, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)).alias("last_hour"))


def op_topk(spark, sf):
    return _degrees(spark, sf).orderBy(F.desc("in_deg"), "vid").limit(20).select("vid", "in_deg")


def op_topk_group(spark, sf):
    w = Window.partitionBy("src").orderBy(F.desc("w"), "dst")
    return _g1(spark, sf).withColumn("r", F.row_number().over(w)).filter("r <= 3").select("src", "dst", "w")


# sets and subqueries -----------------------------------------------------
def _two_sets(spark, sf):
    e = _g1(spark, sf)
    return e.filter("w <= 10").select(F.col("dst").alias("vid")), e.filter("w >= 40").select(F.col("dst").alias("vid"))


def op_union(spark, sf):
    a, b = _two_sets(spark, sf)
    return a.union(b).distinct()


def op_intersect(spark, sf):
    a, b = _two_sets(spark, sf)
    return a.intersect(b)


def op_except(spark, sf):
    a, b = _two_sets(spark, sf)
    return a.exceptAll(b).groupBy("vid").agg(F.count("*").alias("times"))


def _views(spark, sf, *names):
    for n in names:
        table(spark, sf, n).createOrReplaceTempView(n)


def op_exists(spark, sf):
    _views(spark, sf, "orders", "lineitem")
    return spark.sql("SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity = 50) AND o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_quantity = 1)")


def op_scalar_sub(spark, sf):
    _views(spark, sf, "orders", "customer")
    return spark.sql("SELECT c_custkey, (SELECT count(*) FROM orders o WHERE o.o_custkey = c.c_custkey) AS n_orders FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")


def op_lateral(spark, sf):
    _views(spark, sf, "orders", "customer")
    return spark.sql("SELECT c.c_custkey, t.o_orderkey FROM customer c, LATERAL (SELECT max(o_orderkey) AS o_orderkey FROM orders o WHERE o.o_custkey = c.c_custkey) t WHERE t.o_orderkey IS NOT NULL")


def op_recursive_reach(spark, sf):
    graphs.geo(spark, sf).createOrReplaceTempView("geo_edges")
    return spark.sql("WITH RECURSIVE r(vid, depth) AS (SELECT CAST(1 AS BIGINT), 0 UNION ALL SELECT dst, depth + 1 FROM r JOIN geo_edges ON src = vid WHERE depth < 3) SELECT vid, depth FROM r")


# scalar functions --------------------------------------------------------
def op_string(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.md5(F.encode("url", "utf-8")).alias("digest"), F.length("url").alias("n"), F.lower(F.trim("url")).alias("low"), F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.size(F.split("url", "/")).alias("parts"), F.concat_ws("-", F.substring("url", 1, 4), F.lit("x")).alias("joined"))


def op_date(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("string").alias("month"), F.datediff(F.lit("1999-01-01"), F.to_date("o_orderdate")).alias("days"), F.year("o_orderdate").alias("y"), F.dayofyear("o_orderdate").alias("doy"))


def op_math(spark, sf):
    return _g1(spark, sf).select("src", "dst", F.expr("(src - dst) div 7").alias("q"), F.expr("(src - dst) % 7").alias("r"), F.pmod(F.col("src") - F.col("dst"), F.lit(7)).alias("pm"), F.greatest("src", "dst").alias("hi"), F.least("src", "dst").alias("lo"), F.abs(F.col("src") - F.col("dst")).alias("gap"), F.col("src").bitwiseXOR(F.col("dst")).alias("x"), F.shiftleft("w", 2).alias("w4"), F.floor(F.col("w") / 3).alias("third"))


def op_cond(spark, sf):
    e = _g1(spark, sf)
    return e.select("src", "dst", F.coalesce(F.nullif(F.col("w"), F.lit(1)), F.lit(-1)).alias("w_or"), F.when(F.col("src") < F.col("dst"), "leading").when(F.col("src") == F.col("dst"), "diagonal").otherwise("trailing").alias("kind"))


def op_array(spark, sf):
    v = F.transform("embedding", lambda x: F.round(x.cast("float") * F.lit(1000).cast("float")).cast("long"))  # in single precision throughout, as SQL multiplies
    e = table(spark, sf, "embeddings").select("vec_id", v.alias("v"))
    return e.select("vec_id", F.array_min("v").alias("lo"), F.array_max("v").alias("hi"), F.size(F.filter("v", lambda x: x > 0)).alias("positive"), F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.element_at(F.sort_array("v"), 3).alias("third"), F.size(F.flatten(F.array("v", "v"))).alias("twice"), F.aggregate(F.zip_with("v", "v", lambda a, b: a * b), F.lit(0).cast("long"), lambda a, x: a + x).alias("square"))


def op_map(spark, sf):
    m = F.map_from_entries(F.collect_list(F.struct("event_type", "n")))
    counts = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    return counts.groupBy("user_id").agg(m.alias("m")).select("user_id", F.explode(F.transform_values("m", lambda k, v: v * 2)).alias("event_type", "doubled"))


def op_json(spark, sf):
    e = table(spark, sf, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("j"))


def op_struct(spark, sf):
    rows = _g1(spark, sf).select(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"))).alias("both"))
    return rows.select(F.inline("both")).groupBy("src").agg(F.count("*").alias("n"))


def op_cosine(spark, sf):
    return graphs.knn(spark, sf, 1)


def op_sample(spark, sf):
    return _g1(spark, sf).sample(0.1, seed=7).select("src", "dst")


def op_salted_agg(spark, sf):
    """Messages per destination, hot destinations spread over salts first."""
    salted = _g1(spark, sf).withColumn("salt", F.pmod(F.xxhash64("src"), F.lit(8))).groupBy("dst", "salt").agg(F.sum("w").alias("part"))
    return salted.groupBy("dst").agg(F.sum("part").alias("total"))


def op_salted_join(spark, sf):
    """Edges of hot sources are hashed over salts, their state rows repeated once per salt; others join as they are."""
    e, d = _g1(spark, sf), _degrees(spark, sf)
    hot = 30
    salts = F.when(F.col("out_deg") > hot, F.sequence(F.lit(0), F.lit(3))).otherwise(F.array(F.lit(0)))
    state = d.select(F.col("vid").alias("src"), "out_deg", F.explode(salts).alias("salt"))
    is_hot = d.filter(F.col("out_deg") > hot).select(F.col("vid").alias("src"), F.lit(True).alias("hot"))
    edges = e.join(is_hot, "src", "left").withColumn("salt", F.when(F.col("hot"), F.pmod(F.xxhash64("dst"), F.lit(4))).otherwise(0).cast("int"))
    return edges.join(state, ["src", "salt"]).groupBy("dst").agg(F.sum("out_deg").alias("total"))


_BLK = oracles.blocked("copurchase", 4)
_TOTAL = f"SELECT dst, sum(out_deg)::BIGINT AS total FROM ({G1}) e JOIN {_DEG} d ON d.vid = e.src GROUP BY dst"
_SETS = f"g AS ({G1}), a AS (SELECT dst AS vid FROM g WHERE w <= 10), b AS (SELECT dst AS vid FROM g WHERE w >= 40)"

SQL: dict[str, str | None] = {
    "op_scan_prune": "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 45",
    "op_csv_roundtrip": G1, "op_json_roundtrip": G1, "op_orc_roundtrip": G1, "op_text_roundtrip": G1,
    "op_project": f"SELECT src, dst FROM ({G1})",
    "op_filter_range": f"SELECT * FROM ({G1}) WHERE src BETWEEN 10 AND 99",
    "op_filter_in": f"SELECT * FROM ({G1}) WHERE src IN (1, 5, 9, 13) AND w > 3",
    "op_filter_like": "SELECT p_partkey, p_name FROM part WHERE p_type IS NOT NULL AND p_name LIKE '%a%' AND regexp_matches(p_brand, '[13]')",
    "op_join_broadcast": f"WITH g AS ({G1}) SELECT src, dst, w FROM g JOIN ({_FRONT}) f ON f.vid = g.src",
    "op_join_smj": _TOTAL, "op_join_shj": _TOTAL, "op_join_bucketed": _TOTAL, "op_salted_join": _TOTAL,
    "op_semi": f"WITH g AS ({G1}) SELECT * FROM g WHERE src IN ({_FRONT})",
    "op_anti": f"WITH g AS ({G1}) SELECT * FROM g WHERE src NOT IN ({_FRONT})",
    "op_left_outer": f"WITH g AS ({G1}) SELECT v.vid, a.acc FROM (SELECT range::BIGINT AS vid FROM range((SELECT max(greatest(src, dst)) + 1 FROM g))) v LEFT JOIN (SELECT dst, min(w) AS acc FROM g WHERE src % 11 = 0 GROUP BY dst) a ON a.dst = v.vid",
    "op_full_outer": f"WITH g AS ({G1}) SELECT coalesce(x.dst, y.dst) AS vid, a, b FROM (SELECT dst, min(w) AS a FROM g WHERE src % 11 = 0 GROUP BY dst) x FULL JOIN (SELECT dst, min(w) AS b FROM g WHERE src % 13 = 0 GROUP BY dst) y ON x.dst = y.dst",
    "op_range_join": f"WITH g AS ({G1}) SELECT range::BIGINT AS vid, (CASE WHEN range < 17 THEN 0 WHEN range < 60 THEN 1 ELSE 2 END)::INTEGER AS iv FROM range((SELECT max(greatest(src, dst)) + 1 FROM g))",
    "op_asof": "SELECT event_id, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS click_id FROM events",
    "op_interval_join": "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON p.user_id = v.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR",
    "op_self_join": "WITH l AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT a.l_partkey, b.l_partkey AS other, count(*)::BIGINT AS orders FROM l a JOIN l b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2 HAVING count(*) >= 2",
    "op_cross": "SELECT r_name, o_orderpriority FROM region, (SELECT DISTINCT o_orderpriority FROM orders)",
    "op_msg_agg": f"SELECT dst, min(w) AS lo, max(w) AS hi, sum(w)::BIGINT AS total, count(*)::BIGINT AS n FROM ({G1}) GROUP BY dst",
    "op_count_distinct": "SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts FROM lineitem GROUP BY 1",
    "op_approx_distinct": None,
    "op_argmin": f"SELECT dst, src, w FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY w, src) AS r FROM ({G1})) WHERE r = 1",
    "op_adjacency": f"SELECT src, string_agg(dst || ':' || w, ',' ORDER BY dst) AS adjacent FROM ({G1}) GROUP BY src",
    "op_rollup_blocks": f"{_BLK} SELECT src_iv, dst_iv, count(*)::BIGINT AS edges FROM b GROUP BY ROLLUP (src_iv, dst_iv)",
    "op_cube_blocks": f"{_BLK} SELECT src_iv, dst_iv, count(*)::BIGINT AS edges FROM b GROUP BY CUBE (src_iv, dst_iv)",
    "op_gsets": f"{_BLK} SELECT src_iv, dst_iv, count(*)::BIGINT AS edges FROM b GROUP BY GROUPING SETS ((src_iv), (dst_iv))",
    "op_pivot_grid": f"{_BLK} SELECT src_iv, " + ", ".join(f"nullif(count(*) FILTER (WHERE dst_iv = {i}), 0)::BIGINT AS to_{i}" for i in range(4)) + " FROM b GROUP BY src_iv",
    "op_percentile": f"SELECT quantile_cont(out_deg, 0.5)::DOUBLE AS median, quantile_cont(out_deg, 0.9)::DOUBLE AS p90, max(out_deg) AS top, round(stddev_pop(out_deg), 6) AS spread, bool_or(out_deg = 0) AS has_sink FROM {_DEG}",
    "op_hist": f"SELECT least(out_deg // 5, 10)::BIGINT AS bin, count(*)::BIGINT AS vertices FROM {_DEG} GROUP BY 1",
    "op_rank": f"SELECT src, dst, (row_number() OVER a)::INTEGER AS rn, (rank() OVER b)::INTEGER AS rk, (dense_rank() OVER b)::INTEGER AS dr, (ntile(4) OVER a)::INTEGER AS quarter FROM ({G1}) WINDOW a AS (PARTITION BY src ORDER BY w DESC, dst), b AS (PARTITION BY src ORDER BY w DESC)",
    "op_lag_lead": "SELECT event_id, lag(event_id) OVER w AS prev_id, lead(event_id) OVER w AS next_id, first_value(event_id) OVER f AS first_id, nth_value(event_id, 2) OVER f AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id), f AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "op_running_offset": f"SELECT src, dst, coalesce(sum(w) OVER (PARTITION BY src ORDER BY dst ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM ({G1})",
    "op_range_frame": "SELECT event_id, (count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW))::BIGINT AS last_hour FROM events",
    "op_topk": f"SELECT vid, in_deg FROM {_DEG} ORDER BY in_deg DESC, vid LIMIT 20",
    "op_topk_group": f"SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS r FROM ({G1})) WHERE r <= 3",
    "op_union": f"WITH {_SETS} SELECT vid FROM a UNION SELECT vid FROM b",
    "op_intersect": f"WITH {_SETS} SELECT vid FROM a INTERSECT SELECT vid FROM b",
    "op_except": f"WITH {_SETS} SELECT vid, count(*)::BIGINT AS times FROM (SELECT vid FROM a EXCEPT ALL SELECT vid FROM b) GROUP BY vid",
    "op_exists": "SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity = 50) AND o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_quantity = 1)",
    "op_scalar_sub": "SELECT c_custkey, (SELECT count(*) FROM orders o WHERE o.o_custkey = c.c_custkey)::BIGINT AS n_orders FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)",
    "op_lateral": "SELECT o_custkey AS c_custkey, max(o_orderkey) AS o_orderkey FROM orders JOIN customer ON c_custkey = o_custkey GROUP BY 1",
    "op_recursive_reach": f"WITH RECURSIVE g AS ({oracles.edges('geo')}), r(vid, depth) AS (SELECT 1::BIGINT, 0 UNION ALL SELECT dst, depth + 1 FROM r JOIN g ON src = vid WHERE depth < 3) SELECT vid, depth FROM r",
    "op_string": "SELECT page_id, md5(url) AS digest, length(url)::INTEGER AS n, lower(trim(url)) AS low, regexp_extract(url, '^https?://([^/]+)', 1) AS host, len(string_split(url, '/'))::INTEGER AS parts, url[1:4] || '-x' AS joined FROM pages",
    "op_date": "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d %H:%M:%S') AS month, date_diff('day', o_orderdate::DATE, DATE '1999-01-01')::INTEGER AS days, year(o_orderdate)::INTEGER AS y, dayofyear(o_orderdate)::INTEGER AS doy FROM orders",
    "op_math": f"SELECT src, dst, ((src - dst) // 7)::BIGINT AS q, ((src - dst) % 7)::BIGINT AS r, (((src - dst) % 7 + 7) % 7)::BIGINT AS pm, greatest(src, dst) AS hi, least(src, dst) AS lo, abs(src - dst)::BIGINT AS gap, xor(src, dst)::BIGINT AS x, (w * 4)::BIGINT AS w4, floor(w / 3)::BIGINT AS third FROM ({G1})",
    "op_cond": f"SELECT src, dst, coalesce(nullif(w, 1), -1) AS w_or, CASE WHEN src < dst THEN 'leading' WHEN src = dst THEN 'diagonal' ELSE 'trailing' END AS kind FROM ({G1})",
    "op_array": """WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: round(x::FLOAT * 1000)::BIGINT) AS v FROM embeddings)
        SELECT vec_id, list_min(v) AS lo, list_max(v) AS hi, len(list_filter(v, lambda x: x > 0))::INTEGER AS positive, list_sum(v)::BIGINT AS total, list_sort(v)[3] AS third, (2 * len(v))::INTEGER AS twice, list_sum(list_transform(v, lambda x: x * x))::BIGINT AS square FROM e""",
    "op_map": "SELECT user_id, event_type, (2 * count(*))::BIGINT AS doubled FROM events GROUP BY 1, 2",
    "op_json": """SELECT event_id, (props->>'$.k')::BIGINT AS k, (props->>'$.k')::BIGINT AS k2, '{"u":' || user_id || '}' AS j FROM events""",
    "op_struct": f"SELECT src, count(*)::BIGINT AS n FROM (SELECT src FROM ({G1}) UNION ALL SELECT dst FROM ({G1})) GROUP BY src",
    "op_cosine": oracles.NEAREST.format(k=1),
    "op_sample": None,
    "op_salted_agg": f"SELECT dst, sum(w)::BIGINT AS total FROM ({G1}) GROUP BY dst",
}


def queries() -> dict:
    return {name: globals()[name] for name in SQL}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, sql in SQL.items() if sql}
