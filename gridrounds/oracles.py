"""DuckDB SQL for the graphs and the algorithms' results."""

from __future__ import annotations

from gridrounds.graphs import LCG
from gridrounds.programs import BASE, SCALE


def _kron_sql(ids: str, scale: int = 9) -> str:
    a, c, m = LCG
    inner = f"SELECT ((i * 7919 + 17) % {m})::BIGINT AS s, 0::BIGINT AS src, 0::BIGINT AS dst FROM {ids}"
    for _ in range(scale):
        stepped = f"SELECT (s * {a} + {c}) % {m} AS s, src, dst FROM ({inner})"
        odds = f"SELECT s, src, dst, (s // 65536) % 100 AS o FROM ({stepped})"
        inner = f"SELECT s, src * 2 + (o >= 76)::BIGINT AS src, dst * 2 + ((o >= 57 AND o < 76) OR o >= 95)::BIGINT AS dst FROM ({odds})"
    return f"SELECT src, dst, min(s % 16 + 1)::BIGINT AS w FROM ({inner}) WHERE src <> dst GROUP BY src, dst"


_WEB_LINKS = """SELECT DISTINCT page_id AS src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS label FROM pages"""
_WEB = f"""SELECT l.src::BIGINT AS src, ((SELECT max(page_id) + 1 FROM pages) + dense_rank() OVER (ORDER BY l.label) - 1)::BIGINT AS dst, 1::BIGINT AS w FROM ({_WEB_LINKS}) l"""
_DOCLINE_LINES = """SELECT DISTINCT doc_id, md5(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 40"""
_DOCLINE = f"""SELECT a.doc_id::BIGINT AS src, b.doc_id::BIGINT AS dst, count(*)::BIGINT AS w
FROM ({_DOCLINE_LINES}) a JOIN ({_DOCLINE_LINES}) b ON a.line = b.line AND a.doc_id <> b.doc_id
WHERE a.line IN (SELECT line FROM ({_DOCLINE_LINES}) GROUP BY line HAVING count(*) BETWEEN 2 AND 20) GROUP BY a.doc_id, b.doc_id"""
_LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_NC = "(SELECT count(*) FROM customer)"
_NR, _NN = "(SELECT count(*) FROM region)", "(SELECT count(*) FROM nation)"

EDGES = {
    "copurchase": """SELECT src::BIGINT AS src, dst::BIGINT AS dst, min(w)::BIGINT AS w FROM (
        SELECT l_partkey AS src, lead(l_partkey) OVER o AS dst, (1 + abs(lead(l_quantity) OVER o - l_quantity))::BIGINT AS w FROM lineitem
        WINDOW o AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice))
        WHERE dst IS NOT NULL AND src <> dst GROUP BY src, dst""",
    "handoff": """SELECT src::BIGINT AS src, dst::BIGINT AS dst, count(*)::BIGINT AS w FROM (
        SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY src, dst""",
    "web": _WEB,
    "session": """SELECT src::BIGINT AS src, dst::BIGINT AS dst, 1::BIGINT AS w FROM (
        SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL""",
    "docline": _DOCLINE,
    "trade": f"SELECT o_custkey::BIGINT AS src, (l_suppkey + {_NC})::BIGINT AS dst, min(l_quantity)::BIGINT AS w FROM {_LINES} GROUP BY 1, 2",
    "trade_sparse": f"SELECT o_custkey::BIGINT AS src, (l_partkey + {_NC})::BIGINT AS dst, min(l_quantity)::BIGINT AS w FROM {_LINES} WHERE l_quantity = 50 GROUP BY 1, 2",
    "web_union": f"""SELECT src, dst, w FROM ({_WEB}) UNION ALL
        SELECT src + k, dst + k, w FROM ({_DOCLINE}), (SELECT max(greatest(src, dst)) + 1 AS k FROM ({_WEB}))""",
    "kron": _kron_sql(f"range({8 << 9}) t(i)"),
    "kron_events": _kron_sql("(SELECT event_id AS i FROM events)"),
    "geo": f"""SELECT n_regionkey::BIGINT AS src, (n_nationkey + {_NR})::BIGINT AS dst, 1::BIGINT AS w FROM nation UNION ALL
        SELECT c_nationkey + {_NR}, c_custkey + {_NR} + {_NN}, 1 FROM customer UNION ALL
        SELECT s_nationkey + {_NR}, s_suppkey + {_NR} + {_NN} + {_NC}, 1 FROM supplier""",
}
EDGES["session_rev"] = f"SELECT dst AS src, src AS dst, w FROM ({EDGES['session']})"
NEAREST = """WITH e AS (SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings),
d AS (SELECT a.vec_id AS src, b.vec_id AS dst, round(10000 * (1 - list_inner_product(a.v, b.v) / (sqrt(list_inner_product(a.v, a.v)) * sqrt(list_inner_product(b.v, b.v)))))::BIGINT AS w FROM e a JOIN e b ON a.label = b.label AND a.vec_id <> b.vec_id)
SELECT src::BIGINT AS src, dst::BIGINT AS dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS r FROM d) WHERE r <= {k}"""
#: Vertices of a graph are 0 to its largest id.
_SPAN = "v AS MATERIALIZED (SELECT range::BIGINT AS vid FROM range((SELECT max(greatest(src, dst)) + 1 FROM e)))"


def edges(graph: str) -> str:
    return f"SELECT src, dst, w FROM ({EDGES[graph]})"


def _parts(graph: str, symmetric: bool) -> str:
    found = f"g AS MATERIALIZED ({edges(graph)})"
    if symmetric:
        return found + ", e AS MATERIALIZED (SELECT src, dst, min(w) AS w FROM (SELECT src, dst, w FROM g UNION ALL SELECT dst, src, w FROM g) WHERE src <> dst GROUP BY src, dst)"
    return found + ", e AS MATERIALIZED (SELECT src, dst, min(w) AS w FROM g WHERE src <> dst GROUP BY src, dst)"


def labels(graph: str, rounds: int = 40) -> str:
    return f"""WITH RECURSIVE {_parts(graph, True)}, {_SPAN},
    s AS MATERIALIZED (SELECT src, dst FROM e UNION ALL SELECT vid, vid FROM v),
    r(k, vid, label) AS (SELECT 0, vid, vid FROM v UNION ALL
      SELECT r.k + 1, s.dst, min(r.label) FROM r JOIN s ON s.src = r.vid WHERE r.k < {rounds} GROUP BY r.k, s.dst)
    SELECT vid, label FROM r WHERE k = {rounds}"""


def _paths(graph: str, root: int, rounds: int, weighted: bool, symmetric: bool = False) -> str:
    w = "w" if weighted else "1"
    return f"""WITH RECURSIVE {_parts(graph, symmetric)}, {_SPAN},
    s AS MATERIALIZED (SELECT src, dst, {w} AS w FROM e UNION ALL SELECT vid, vid, 0 FROM v),
    r(k, vid, dist) AS (SELECT 0, {root}::BIGINT, 0::BIGINT UNION ALL
      SELECT r.k + 1, s.dst, min(r.dist + s.w)::BIGINT FROM r JOIN s ON s.src = r.vid WHERE r.k < {rounds} GROUP BY r.k, s.dst)"""


def distances(graph: str, root: int = 0, rounds: int = 40, weighted: bool = True) -> str:
    return f"{_paths(graph, root, rounds, weighted)} SELECT vid, dist FROM r WHERE k = {rounds}"


def distance_rounds(graph: str, root: int, rounds: int) -> str:
    return f"{_paths(graph, root, rounds, True)} SELECT k::INTEGER AS round, vid, dist FROM r WHERE k BETWEEN 1 AND {rounds}"


def distance_trace(graph: str, root: int, rounds: int) -> str:
    return f"""{_paths(graph, root, rounds, True)}, t AS (SELECT k, vid, dist, lag(dist) OVER (PARTITION BY vid ORDER BY k) AS old FROM r),
    d AS (SELECT src, count(*) AS deg FROM e GROUP BY src)
    SELECT (k + 1)::INTEGER AS round, count(*)::BIGINT AS active, coalesce(sum(deg), 0)::BIGINT AS active_edges
    FROM t LEFT JOIN d ON d.src = t.vid WHERE old IS NULL OR old <> dist GROUP BY k"""


def parents(graph: str, root: int = 0, rounds: int = 40) -> str:
    return f"""{_paths(graph, root, rounds, True)}, f AS (SELECT vid, dist FROM r WHERE k = {rounds})
    SELECT a.vid, a.dist, min(e.src)::BIGINT AS parent FROM f a LEFT JOIN (e JOIN f b ON b.vid = e.src) ON e.dst = a.vid AND b.dist + e.w = a.dist AND a.vid <> {root} GROUP BY a.vid, a.dist"""


def ranks(graph: str, rounds: int = 5, symmetric: bool = False, dangling: bool = False, roots: tuple[int, ...] = ()) -> str:
    """Fixed-point ranks; with `dangling`, what vertices without edges hold is dealt to all in equal whole parts."""
    base = f"CASE WHEN dst IN ({', '.join(map(str, roots))}) THEN {BASE} ELSE 0 END" if roots else str(BASE)
    if dangling:
        return f"""WITH RECURSIVE {_parts(graph, symmetric)}, {_SPAN}, d AS MATERIALIZED (SELECT v.vid, count(e.dst) AS deg FROM v LEFT JOIN e ON e.src = v.vid GROUP BY v.vid),
        s AS MATERIALIZED (SELECT e.src, e.dst, deg, false AS own FROM e JOIN d ON d.vid = e.src UNION ALL SELECT vid, vid, deg, true FROM d),
        r(k, vid, rank) AS (SELECT 0, vid, {SCALE}::BIGINT FROM v UNION ALL
          SELECT k + 1, dst, ({BASE} + (85 * got) // 100 + (85 * (lost // (SELECT count(*) FROM v))) // 100)::BIGINT FROM (
            SELECT k, dst, sum(msg) AS got, max(lost) AS lost FROM (
              SELECT r.k, s.dst, CASE WHEN s.own THEN 0 ELSE r.rank // s.deg END AS msg, sum(CASE WHEN s.own AND s.deg = 0 THEN r.rank ELSE 0 END) OVER () AS lost
              FROM r JOIN s ON s.src = r.vid WHERE r.k < {rounds}) GROUP BY k, dst))
        SELECT vid, rank FROM r WHERE k = {rounds}"""
    return f"""WITH RECURSIVE {_parts(graph, symmetric)}, {_SPAN}, d AS MATERIALIZED (SELECT src, count(*) AS deg FROM e GROUP BY src),
    s AS MATERIALIZED (SELECT e.src, e.dst, deg FROM e JOIN d ON d.src = e.src UNION ALL SELECT vid, vid, NULL FROM v),
    r(k, vid, rank) AS (SELECT 0, vid, {SCALE}::BIGINT FROM v UNION ALL
      SELECT k + 1, dst, ({base} + (85 * got) // 100)::BIGINT FROM (
        SELECT r.k, s.dst, sum(coalesce(r.rank // s.deg, 0)) AS got FROM r JOIN s ON s.src = r.vid WHERE r.k < {rounds} GROUP BY r.k, s.dst))
    SELECT vid, rank FROM r WHERE k = {rounds}"""


def rank_deltas(graph: str, theta: int, rounds: int = 20, symmetric: bool = False) -> str:
    return f"""WITH RECURSIVE {_parts(graph, symmetric)}, {_SPAN}, d AS MATERIALIZED (SELECT src, count(*) AS deg FROM e GROUP BY src),
    s AS MATERIALIZED (SELECT e.src, e.dst, deg FROM e JOIN d ON d.src = e.src UNION ALL SELECT vid, vid, NULL FROM v),
    r(k, vid, rank, resid, delta) AS (SELECT 0, vid, {BASE}::BIGINT, 0::BIGINT, {BASE}::BIGINT FROM v UNION ALL
      SELECT k + 1, dst, (rank + gain)::BIGINT, (CASE WHEN abs(resid + gain) > {theta} THEN 0 ELSE resid + gain END)::BIGINT, (CASE WHEN abs(resid + gain) > {theta} THEN resid + gain ELSE 0 END)::BIGINT FROM (
        SELECT k, dst, rank, resid, (85 * got) // 100 AS gain FROM (
          SELECT r.k, s.dst, sum(coalesce(r.delta // s.deg, 0)) AS got, max(CASE WHEN s.deg IS NULL THEN r.rank END) AS rank, max(CASE WHEN s.deg IS NULL THEN r.resid END) AS resid
          FROM r JOIN s ON s.src = r.vid WHERE r.k < {rounds} GROUP BY r.k, s.dst)))
    SELECT vid, rank FROM r WHERE k = {rounds}"""


def blocked(graph: str, p: int) -> str:
    return f"""WITH e AS MATERIALIZED ({edges(graph)}), n AS (SELECT max(greatest(src, dst)) + 1 AS n FROM e),
    b AS MATERIALIZED (SELECT src, dst, w, (src * {p} // n)::INTEGER AS src_iv, (dst * {p} // n)::INTEGER AS dst_iv FROM e, n)"""


def active_islands(graph: str, active: str, p: int, per_edge: int, run_bytes: int) -> str:
    """Runs of active vertices inside intervals and their bytes."""
    return f"""WITH e AS MATERIALIZED ({edges(graph)}), n AS (SELECT max(greatest(src, dst)) + 1 AS n FROM e),
    a AS (SELECT range::BIGINT AS vid, (range * {p} // n)::INTEGER AS iv FROM n, range((SELECT n FROM n)) WHERE {active}),
    d AS (SELECT src, count(*) AS deg FROM e GROUP BY src),
    i AS (SELECT a.vid, a.iv, coalesce(d.deg, 0) AS deg, a.vid - row_number() OVER (PARTITION BY a.iv ORDER BY a.vid) AS run FROM a LEFT JOIN d ON d.src = a.vid),
    runs AS (SELECT iv, run, min(vid)::BIGINT AS first, max(vid)::BIGINT AS last, count(*)::BIGINT AS vertices, sum(deg)::BIGINT AS edges,
      (sum(deg) * {per_edge})::BIGINT AS bytes, sum(deg) * {per_edge} >= {run_bytes} AS sequential FROM i GROUP BY iv, run)"""
