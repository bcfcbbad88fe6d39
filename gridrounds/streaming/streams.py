"""Edge and event streams: windows, watermarks, state, joins and sinks, run over what is available and read back."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from gridrounds import oracles
from gridrounds.session import remove, scratch_path, table

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def split_events(spark: SparkSession, sf_dir: str, files: int = 4) -> str:
    """The events as a folder of files in time order, written one after the other; NTZ times become UTC timestamps, as watermarks need them."""
    path = scratch_path(spark, "events")
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("at", F.unix_micros("ts"))
    bounds = e.agg(F.percentile_approx("at", [k / files for k in range(1, files)])).first()[0] or []
    edges = [None, *dict.fromkeys(bounds), None]
    for low, high in zip(edges, edges[1:]):
        part = e
        part = part.filter(F.col("at") >= low) if low is not None else part
        part = part.filter(F.col("at") < high) if high is not None else part
        part.drop("at").coalesce(1).write.mode("append").parquet(path)
    return path


def events_stream(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", per_trigger).parquet(path)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there into a stored table; returns the result.  In other modes than append, that is the table which the last batch wrote."""
    spark = stream.sparkSession
    state, out = scratch_path(spark, "stream-state"), scratch_path(spark, "stream-out")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    last: list[str] = []

    def keep(batch: DataFrame, number: int) -> None:
        path = f"{out}/batch={number}"
        batch.write.mode("overwrite").parquet(path)
        for old in last:
            if old != path:
                remove(spark, old)
        last[:] = [path]

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", state).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(last[0]) if last else spark.createDataFrame([], stream.schema)


def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events_stream(spark, split_events(spark, sf_dir))


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events per hour and type."""
    counted = _source(spark, sf_dir).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drained(counted, "complete").select(F.unix_seconds("window.start").alias("start_s"), "event_type", "n")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = _source(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n"))
    return drained(counted, "complete").select(F.unix_seconds("window.start").alias("start_s"), "n")


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of each user, closed by 30 idle minutes."""
    counted = _source(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return drained(counted, "complete").select("user_id", F.unix_seconds("session_window.start").alias("start_s"), "n")


def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed hours under a one-hour watermark; the files come in time order, so nothing is late."""
    counted = _source(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return drained(counted).select(F.unix_seconds("window.start").alias("start_s"), "n")


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream twice over, duplicates dropped within the watermark."""
    source = _source(spark, sf_dir)
    twice = source.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).withWatermark("ts", "30 days")
    return drained(twice.dropDuplicatesWithinWatermark(["event_id"])).select("event_id", "user_id")


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drained(_source(spark, sf_dir).join(customers, "user_id")).select("event_id", "c_mktsegment")


def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within an hour after a view of the same user."""
    path = split_events(spark, sf_dir)
    views = events_stream(spark, path).filter("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("at")).withWatermark("at", "1 day")
    buys = events_stream(spark, path).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("buyer"), F.col("ts").alias("bought")).withWatermark("bought", "1 day")
    return drained(views.join(buys, F.expr("user_id = buyer AND bought >= at AND bought <= at + INTERVAL 1 HOUR"))).select("view_id", "purchase_id")


def _last_event(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    last = state.get[0] if state.exists else None
    columns = [(frame["ts"].to_numpy(), frame["event_id"].to_numpy()) for frame in frames]  # plain arrays: most groups are a few rows
    at, events = (np.concatenate(x) for x in zip(*columns))
    events = events[np.lexsort((events, at))]
    chain = events if last is None else np.concatenate(([last], events))
    state.update((int(chain[-1]),))
    yield pd.DataFrame({"src": chain[:-1], "dst": chain[1:]}, dtype="int64")


def session_edges(stream: DataFrame) -> DataFrame:
    """Edges from each event to the same user's next; the last event of a user is kept as state."""
    return stream.groupBy("user_id").applyInPandasWithState(_last_event, "src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def stream_session_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drained(session_edges(_source(spark, sf_dir))).select("src", "dst")


def stream_foreach_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges of a stream merged batch by batch: every batch adds its counts, reading sums them."""
    out, state = scratch_path(spark, "delta"), scratch_path(spark, "stream-state")

    def merge(batch: DataFrame, number: int) -> None:
        batch.groupBy("user_id", "event_type").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    _source(spark, sf_dir).writeStream.foreachBatch(merge).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("user_id long, event_type string, n long, batch int").parquet(out).groupBy("user_id", "event_type").agg(F.sum("n").alias("n"))


def incremental_components(labels: DataFrame, new_edges: DataFrame) -> DataFrame:
    """Labels after edges were added: only labels that meet on a new edge are contracted, by one task if they are few, then looked up."""
    from gridrounds.operators import components
    from gridrounds.session import pinned

    links = components.contracted(new_edges)
    named = links.join(labels.select(F.col("vid").alias("src"), F.col("label").alias("a")), "src").join(labels.select(F.col("vid").alias("dst"), F.col("label").alias("b")), "dst")
    meeting = pinned(named.select("a", "b").filter("a <> b"))
    few = meeting.count() <= components.ONE_TASK_LINKS
    moved = (components.components_in_one_task if few else components.connected_components)(meeting).select(F.col("node").alias("label"), "component")
    return labels.join(moved, "label", "left").select("vid", F.coalesce("component", "label").alias("label"))


def followed(events: DataFrame, last: DataFrame | None) -> DataFrame:
    """user_id, event_id, next: a batch's events, and the users' last ones before it, each with the same user's next; a user's last one has none."""
    rows = events.select("user_id", "event_id", "ts", F.lit(1).alias("new"))
    if last is not None:
        rows = rows.unionByName(last.select("user_id", "event_id", F.lit(None).cast("timestamp").alias("ts"), F.lit(0).alias("new")))
    after = Window.partitionBy("user_id").orderBy("new", F.asc_nulls_last("ts"), "event_id")
    return rows.select("user_id", "event_id", F.lead("event_id").over(after).alias("next"))


def stream_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of the session graph, its edges arriving in batches; the users' last events are stored from batch to batch.

    A batch's edges are made in one window for all users: a function called for each user costs milliseconds a call.
    """
    from gridrounds.session import pinned

    labels = [table(spark, sf_dir, "events").select(F.col("event_id").alias("vid"), F.col("event_id").alias("label"))]
    last: list[DataFrame | None] = [None]

    def grow(batch: DataFrame, number: int) -> None:
        chains = pinned(followed(batch, last[0]))
        last[0] = chains.filter("next is null").select("user_id", "event_id")
        labels[0] = pinned(incremental_components(labels[0], chains.filter("next is not null").select(F.col("event_id").alias("src"), F.col("next").alias("dst"))))

    _source(spark, sf_dir).writeStream.foreachBatch(grow).option("checkpointLocation", scratch_path(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return labels[0]


def queries() -> dict:
    found = (stream_tumbling, stream_sliding, stream_session, stream_late, stream_dedup, stream_static_join, stream_interval_join, stream_session_edges, stream_foreach_batch, stream_components)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {
        "stream_tumbling": "SELECT (floor(epoch(ts))::BIGINT // 3600 * 3600)::BIGINT AS start_s, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2",
        "stream_sliding": "SELECT (h - k * 3600)::BIGINT AS start_s, count(*)::BIGINT AS n FROM (SELECT floor(epoch(ts))::BIGINT // 3600 * 3600 AS h FROM events), (VALUES (0), (1)) t(k) GROUP BY 1",
        "stream_session": """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS starts FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
            s AS (SELECT user_id, ts, sum(starts) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start_s, count(*)::BIGINT AS n FROM s GROUP BY user_id, k""",
        "stream_late": "WITH h AS (SELECT floor(epoch(ts))::BIGINT // 3600 * 3600 AS start_s, count(*)::BIGINT AS n FROM events GROUP BY 1) SELECT start_s, n FROM h WHERE start_s + 3600 <= (SELECT floor(epoch(max(ts)) * 1000) / 1000 - 3600 FROM events)",
        "stream_dedup": "SELECT event_id, user_id FROM events",
        "stream_static_join": "SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id",
        "stream_interval_join": "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON p.user_id = v.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR",
        "stream_session_edges": f"SELECT src, dst FROM ({oracles.edges('session')})",
        "stream_foreach_batch": "SELECT user_id, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2",
        "stream_components": "SELECT event_id AS vid, min(event_id) OVER (PARTITION BY user_id) AS label FROM events",
    }
