"""What a round is made of: reading edges, sending, combining, applying."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridrounds.cost import Frontier
from gridrounds.prep import StoredGrid
from gridrounds.programs import Values, VertexProgram


def values_of(program: VertexProgram, prefix: str = "") -> Values:
    return {v: F.col(prefix + v) for v in program.values}


def start_state(program: VertexProgram, grid: StoredGrid) -> DataFrame:
    """vid, iv, out_deg, values, sent (always false) and changed (the first frontier)."""
    values, active = program.start(F.col("vid"), F.col("out_deg"))
    return grid.degrees().select("vid", "iv", "out_deg", *(values[v].cast(t).alias(v) for v, t in program.values.items()), F.lit(False).alias("sent"), active.alias("changed"))


def state_schema(program: VertexProgram) -> str:
    return "vid long, iv int, out_deg long, " + "".join(f"{v} {t}, " for v, t in program.values.items()) + "sent boolean, changed boolean"


#: Most ranges of ids in one predicate: the filter is generated and compiled anew every round, and more of them cost more time than the rows they save.
RANGES = 32


def any_of(terms: list[Column]) -> Column:
    """A balanced disjunction."""
    if not terms:
        return F.lit(False)
    while len(terms) > 1:
        terms = [terms[i] | terms[i + 1] if i + 1 < len(terms) else terms[i] for i in range(0, len(terms), 2)]
    return terms[0]


def access_predicate(frontier: Frontier, most: int = RANGES) -> Column:
    """Literal ranges of active sources: directories, files and pages (small, and indexed by source) without them are not read.

    Ranges that would leave less than half of an interval's ids out are not worth their filter; its bounds stay.
    """
    merged, bounds = frontier.ranges(most), [(i[3], i[4]) for i in frontier.intervals]
    if 2 * sum(hi - lo + 1 for lo, hi in merged) > sum(hi - lo + 1 for lo, hi in bounds) and len(merged) > len(bounds):
        merged = bounds
    ranges = any_of([F.col("src") == lo if lo == hi else F.col("src").between(lo, hi) for lo, hi in merged])
    return F.col("src_iv").isin([i[0] for i in frontier.intervals]) & ranges if frontier.intervals else F.lit(False)


def sources(program: VertexProgram, state: DataFrame) -> DataFrame:
    """The state's rows as message sources."""
    return state.select(F.col("vid").alias("src"), F.col("out_deg").alias("__deg"), *(F.col(v).alias(f"s_{v}") for v in program.values))


def load_active(grid: StoredGrid, frontier: Frontier, weight: bool = True) -> DataFrame:
    """Edges that can belong to active vertices, by literal predicates; the join with the frontier drops the rest."""
    return grid.active_edges(weight).filter(access_predicate(frontier))


#: Most rows (of a few numbers each, so at most some 150 MB) of a side that is sent to every executor; beyond it both sides are dealt by key and the vertices' side is hashed.
BROADCAST_ROWS = 3_000_000


def placed(side: DataFrame, rows: int | None) -> DataFrame:
    """A vertex-keyed join side with the strategy that its counted rows allow; without a count, Spark decides."""
    if rows is None:
        return side
    return F.broadcast(side) if rows <= BROADCAST_ROWS else side.hint("shuffle_hash")


def with_sources(program: VertexProgram, edges: DataFrame, senders: DataFrame, rows: int | None = None) -> DataFrame:
    """Edges of the senders, the senders' values beside them; no sort of the edges either way."""
    return edges.join(placed(sources(program, senders), rows), "src")


def sent(program: VertexProgram, joined: DataFrame, ahead: bool = False) -> DataFrame:
    """(dst, msg) for edges that carry their source's values."""
    send = program.ahead_message if ahead and program.ahead_message else program.message
    weight = F.col("w") if "w" in joined.columns else F.lit(None).cast("bigint")
    return joined.select("dst", send(values_of(program, "s_"), weight, F.col("__deg")).cast(program.acc).alias("msg"))


def messages(program: VertexProgram, edges: DataFrame, senders: DataFrame, ahead: bool = False, rows: int | None = None) -> DataFrame:
    """(dst, msg) for every edge of a sender."""
    return sent(program, with_sources(program, edges, senders, rows), ahead)


def two_messages(program: VertexProgram, edges: DataFrame, now: DataFrame, following: DataFrame | None, rows: int) -> DataFrame:
    """(dst, msg, next): messages of this round and, along the same edges, of the next from sources (`following`) that are final."""
    here = now.select(F.col("vid").alias("src"), F.col("out_deg").alias("__deg"), *(F.col(v).alias(f"s_{v}") for v in program.values), F.lit(True).alias("__now"))
    if following is None:
        senders = here.withColumns({f"t_{v}": F.lit(None).cast(t) for v, t in program.values.items()} | {"__next": F.lit(False)})
    else:
        there = following.select(F.col("vid").alias("src"), F.col("out_deg").alias("__deg2"), *(F.col(v).alias(f"t_{v}") for v in program.values), F.lit(True).alias("__next"))
        senders = here.join(there, "src", "full").withColumn("__deg", F.coalesce("__deg", "__deg2")).drop("__deg2")
    joined = edges.join(placed(senders, rows), "src")
    weight = F.col("w") if "w" in joined.columns else F.lit(None).cast("bigint")
    later = program.ahead_message or program.message
    msg = F.when(F.col("__now"), program.message(values_of(program, "s_"), weight, F.col("__deg"))).cast(program.acc)
    return joined.select("dst", msg.alias("msg"), F.when(F.col("__next"), later(values_of(program, "t_"), weight, F.col("__deg"))).cast(program.acc).alias("next"))


def combined(program: VertexProgram, parts: list[DataFrame]) -> DataFrame:
    """(vid, acc): messages and what was sent ahead, combined by destination; partial sums come before the shuffle."""
    every = reduce(DataFrame.union, parts)
    return every.groupBy(F.col("dst").alias("vid")).agg(program.merge("msg").alias("acc"))


def applied(program: VertexProgram, state: DataFrame, acc: DataFrame, sent: Column, rows: int | None = None) -> DataFrame:
    """The next state: new values, `sent` (was in the frontier of this round) and `changed`."""
    old = values_of(program)
    joined = state.join(acc if rows is None or rows <= BROADCAST_ROWS else acc.hint("shuffle_hash"), "vid", "left")
    new = program.apply(old, F.col("acc"))
    touched = F.lit(True) if program.everyone else F.col("acc").isNotNull()
    fresh = {v: F.when(touched, new[v]).otherwise(F.col(v)).cast(t).alias(v) for v, t in program.values.items()}
    renamed = joined.select("vid", "iv", "out_deg", *(F.col(v).alias(f"o_{v}") for v in program.values), *fresh.values(), sent.alias("sent"), touched.alias("__touched"))
    change = program.changed(values_of(program, "o_"), values_of(program))
    return renamed.select("vid", "iv", "out_deg", *program.values, "sent", (F.col("__touched") & F.coalesce(change, F.lit(False))).alias("changed"))
