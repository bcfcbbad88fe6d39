"""Sharding by fixed virtual slots (DataFrame and SQL functions only).

A record's slot is a hash of its id and never changes.  The versioned
slot-to-shard map is the only thing that a rebalancing edits: version 0 deals
slots round robin; `rebalance` takes from every shard that holds more bytes
than its part the smallest slots above that part, and gives each, largest
first, to the shard with the fewest bytes at that moment.  All other slots,
and so nearly all rows, stay where they are.

The map has as many rows as there are slots, whatever the input, so the greedy
dealing runs inside one array expression and the map is broadcast.

Both versions are stored, and the newest stored one decides.

Results by case: a null text has no bytes (size 1, checksum of nothing); a row
without an id goes by its text's digest, so that such rows are spread, and
copies of one text share a slot; repeated ids share a slot and get places of
their own there, ties by the text's checksum; very long texts only count by
their bytes; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrounds.llm import common

SLOTS = 4096


def slot_of(key: Column, other: Column | None = None, slots: int = SLOTS) -> Column:
    """Slot of a record, by its key alone; by `other` where it has none."""
    other = F.lit("") if other is None else F.concat(F.lit("no key: "), F.md5(F.coalesce(other, F.lit("")).cast("binary")))
    return F.pmod(F.xxhash64(F.coalesce(key.cast("string"), other)), F.lit(slots)).cast("int")


def measured(docs: DataFrame, slots: int = SLOTS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32 and virtual_slot of every row."""
    data = F.encode(F.coalesce(F.col(text_col), F.lit("")), "utf-8")
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        (F.octet_length(F.coalesce(F.col(text_col), F.lit(""))) + 1).cast("long").alias("size"),
        F.crc32(data).alias("text_crc32"),
        slot_of(F.col(id_col), F.col(text_col), slots).alias("virtual_slot"),
    )


def slot_bytes(rows: DataFrame) -> DataFrame:
    """Bytes and rows of every slot that has any; summed before the shuffle."""
    return rows.groupBy("virtual_slot").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows"))


def initial_map(spark: SparkSession, shards: int, slots: int = SLOTS) -> DataFrame:
    """Version 0: slots dealt round robin."""
    return spark.range(0, slots, 1, 1).select(
        F.lit(0).alias("version"), F.col("id").cast("int").alias("virtual_slot"), (F.col("id") % shards).cast("int").alias("shard")
    )


def rebalance(current: DataFrame, loads: DataFrame, shards: int) -> DataFrame:
    """The next version of a map, for the byte loads given and 0..shards-1; slots of shards beyond that are all moved."""
    full = current.join(F.broadcast(loads.select("virtual_slot", "bytes")), "virtual_slot", "left").withColumn("bytes", F.coalesce("bytes", F.lit(0)))
    one = full.agg(F.max("version").alias("version"), F.sum("bytes").alias("total"), F.array_sort(F.collect_list(F.struct(F.col("shard"), (-F.col("bytes")).alias("less"), "virtual_slot"))).alias("all"))
    part = F.floor(F.col("total") / shards)

    def place(state: Column, slot: Column, target: Column) -> Column:
        loads = F.transform(state["loads"], lambda x, i: F.when(i == target, x - slot["less"]).otherwise(x))
        return F.struct(loads.alias("loads"), F.concat(state["kept"], F.array(F.struct(slot["virtual_slot"].alias("virtual_slot"), target.cast("int").alias("shard")))).alias("kept"), state["free"].alias("free"))

    def keep(state: Column, slot: Column) -> Column:
        room = (slot["shard"] < shards) & (F.element_at(state["loads"], F.least(slot["shard"], F.lit(shards - 1)) + 1) - slot["less"] <= part)
        free = F.struct(state["loads"].alias("loads"), state["kept"].alias("kept"), F.concat(state["free"], F.array(F.struct(slot["less"].alias("less"), slot["virtual_slot"].alias("virtual_slot")))).alias("free"))
        return F.when(room, place(state, slot, slot["shard"])).otherwise(free)

    pairs = "array<struct<virtual_slot:int,shard:int>>"
    start = F.struct(F.array_repeat(F.lit(0).cast("long"), shards).alias("loads"), F.array().cast(pairs).alias("kept"), F.array().cast("array<struct<less:bigint,virtual_slot:int>>").alias("free"))
    deal = lambda state, slot: place(state, slot, F.array_position(state["loads"], F.array_min(state["loads"])) - 1)
    stayed = one.select("version", F.aggregate("all", start, keep).alias("s"))
    dealt = stayed.select("version", F.aggregate(F.array_sort("s.free"), F.col("s"), deal).alias("s"))
    return dealt.select((F.col("version") + 1).alias("version"), F.inline("s.kept"))


def save_map(slot_map: DataFrame, path: str) -> None:
    """Adds a version to a stored map; earlier versions stay readable."""
    slot_map.write.mode("append").partitionBy("version").parquet(path)


def load_map(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    """A stored version, the newest if none is named."""
    stored = spark.read.schema("virtual_slot int, shard int, version int").parquet(path)
    if version is None:
        newest = stored.agg(F.max("version").alias("version"))
        return stored.join(F.broadcast(newest), "version").select("version", "virtual_slot", "shard")
    return stored.filter(F.col("version") == version).select("version", "virtual_slot", "shard")


def place(rows: DataFrame, slot_map: DataFrame, loads: DataFrame) -> DataFrame:
    """shard of every row and its gapless place there: the rows of a shard's earlier slots, then the place within its slot."""
    with_counts = slot_map.join(F.broadcast(loads), "virtual_slot", "left").select("version", "virtual_slot", "shard", F.coalesce("rows", F.lit(0)).alias("rows"))
    before = Window.partitionBy("shard").orderBy("virtual_slot").rowsBetween(Window.unboundedPreceding, -1)
    offsets = with_counts.select("version", "virtual_slot", "shard", F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("offset"))
    within = F.row_number().over(Window.partitionBy("virtual_slot").orderBy("doc_id", "text_crc32")) - 1
    return rows.withColumn("within", within).join(F.broadcast(offsets), "virtual_slot").withColumn("slot", (F.col("offset") + F.col("within")).cast("long")).drop("offset", "within")


def shard_documents(docs: DataFrame, shards: int = 8, slots: int = SLOTS, map_path: str | None = None) -> DataFrame:
    """Every row with its shard under the law `bytes`: the stored map's newest version, rebalanced on the bytes of all rows.

    A map that does not exist yet begins with version 0.
    """
    spark = docs.sparkSession
    rows = measured(docs, slots)
    loads = common.pinned(slot_bytes(rows))
    if map_path is None:
        map_path = common.scratch_path(spark, "slot-map")
        save_map(initial_map(spark, shards, slots), map_path)
    save_map(rebalance(load_map(spark, map_path), loads, shards), map_path)
    placed = place(rows, load_map(spark, map_path), loads)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "virtual_slot", F.col("version").alias("map_version"))
