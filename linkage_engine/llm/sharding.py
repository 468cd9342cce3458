"""Fixed virtual slots with a versioned slot-to-shard map (native operators only).

A record's key is hashed into one of ``slots`` virtual slots; that never changes.
Bytes are summed per slot, and a map of slots to shards, a table of a few thousand
rows, is what balancing edits.  Edits make a new version; older versions stay.

Defined cases: a null text counts as no bytes, a null key falls into the slot of
null, equal keys share a slot, an empty table gives a map with every slot (all of no
bytes), and other columns of the input are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SLOTS = 4096


def slot_of(key: str | Column, slots: int = SLOTS) -> Column:
    """The fixed virtual slot of a key."""
    return F.pmod(F.xxhash64(F.col(key) if isinstance(key, str) else key), F.lit(slots)).cast("int")


def slot_sizes(rows: DataFrame, slot: str, size: str, slots: int = SLOTS) -> DataFrame:
    """(virtual_slot, bytes, rows) of every slot, empty ones too; partial sums before the shuffle."""
    sums = rows.groupBy(F.col(slot).alias("virtual_slot")).agg(F.sum(size).alias("bytes"), F.count(F.lit(1)).alias("rows"))
    return (
        rows.sparkSession.range(slots).select(F.col("id").cast("int").alias("virtual_slot"))
        .join(sums, "virtual_slot", "left")
        .select("virtual_slot", F.coalesce("bytes", F.lit(0)).alias("bytes"), F.coalesce("rows", F.lit(0)).alias("rows"))
    )


def balance(sizes: DataFrame, shards: int, version: int = 1) -> DataFrame:
    """First map: heaviest slot first, each to the shard that is lightest so far.

    The slot table has a fixed number of rows, so one row can hold it as an array; the
    walk over it is an ``aggregate`` expression.
    """
    heavy = sizes.agg(F.sort_array(F.collect_list(F.struct((-F.col("bytes")).alias("neg"), "virtual_slot"))).alias("todo"))
    empty = F.struct(F.array_repeat(F.lit(0).cast("long"), shards).alias("load"), F.array().cast("array<int>").alias("to"))

    def place(state, item):
        target = F.array_position(state["load"], F.array_min(state["load"])).cast("int")
        load = F.transform(state["load"], lambda x, i: F.when(i == target - 1, x - item["neg"]).otherwise(x))
        return F.struct(load.alias("load"), F.concat(state["to"], F.array(target - 1)).alias("to"))

    walked = heavy.select("todo", F.aggregate("todo", empty, place)["to"].alias("to"))
    pairs = walked.select(F.explode(F.arrays_zip("todo", "to")).alias("p"))
    return pairs.select(F.lit(version).alias("version"), F.col("p.todo.virtual_slot").alias("virtual_slot"), F.col("p.to").alias("shard"))


def add_shard(sizes: DataFrame, current: DataFrame, shards: int) -> DataFrame:
    """Next version of the map with one more shard: slots move only into the new shard.

    Every old shard gives up slots, smallest first, while what it has given stays
    within its share of the new shard.
    """
    total = sizes.agg(F.sum("bytes").alias("all"))
    w = Window.partitionBy("shard").orderBy("bytes", "virtual_slot").rowsBetween(Window.unboundedPreceding, 0)
    every = Window.partitionBy("shard")
    moved = (
        current.join(sizes, "virtual_slot").crossJoin(F.broadcast(total))
        .withColumn("given", F.sum("bytes").over(w)).withColumn("held", F.sum("bytes").over(every))
        .withColumn("give", (F.col("bytes") > 0) & (F.col("given") <= F.col("held") - F.col("all") / (shards + 1)))
    )
    return moved.select((F.col("version") + 1).alias("version"), "virtual_slot", F.when(F.col("give"), F.lit(shards)).otherwise(F.col("shard")).alias("shard"))


def store_map(mapping: DataFrame, path: str) -> None:
    """Add a version to the stored map; stored versions are never rewritten."""
    mapping.write.partitionBy("version").mode("append").parquet(path)


def load_map(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    """A stored version of the map, the newest where none is named."""
    every = spark.read.parquet(path)
    if version is None:
        version = every.agg(F.max("version")).first()[0]
    return every.where(F.col("version") == version).select("version", "virtual_slot", "shard")


def assign(rows: DataFrame, mapping: DataFrame, slot: str) -> DataFrame:
    """Rows with their shard; the map has one row per virtual slot and is broadcast."""
    return rows.join(F.broadcast(mapping.select(F.col("virtual_slot").alias(slot), "shard")), slot)


def numbered(rows: DataFrame, sizes: DataFrame, mapping: DataFrame, slot: str, order: list[str]) -> DataFrame:
    """Rows with ``shard`` and ``slot``: a gapless place from 0 within the shard.

    A virtual slot is a window partition; where it begins in its shard is a running
    count over the slot table.
    """
    w = Window.partitionBy("shard").orderBy("virtual_slot").rowsBetween(Window.unboundedPreceding, -1)
    begins = mapping.join(sizes, "virtual_slot").select(F.col("virtual_slot").alias(slot), "shard", F.coalesce(F.sum("rows").over(w), F.lit(0)).alias("_begin"))
    place = F.row_number().over(Window.partitionBy(slot).orderBy(*order)) - 1
    return rows.withColumn("_place", place).join(F.broadcast(begins), slot).withColumn("slot", (F.col("_begin") + F.col("_place")).cast("long")).drop("_begin", "_place")


def shard_documents(docs: DataFrame, shards: int = 8, slots: int = SLOTS, root: str | None = None) -> tuple[DataFrame, DataFrame, str]:
    """Documents with size, text_crc32, virtual_slot, shard, slot, map_version and next_shard; the slot sizes; the stored map.

    Near-equal bytes per shard.  Text is reduced to its length and checksum in the scan,
    so only narrow rows are shuffled.  The map is stored below ``root`` as version 1 and rows are placed by what is
    read from there; its edit for one more shard is stored as version 2, which is ``next_shard``.
    """
    from linkage_engine.storage import new_path, stash

    spark, root = docs.sparkSession, root or new_path(docs.sparkSession, "slot-map")
    body = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    rows = docs.select("doc_id", (F.length(body) + 1).cast("long").alias("size"), F.crc32(body).alias("text_crc32"), slot_of("doc_id", slots).alias("virtual_slot"))
    rows = stash(rows, "slots")
    sizes = stash(slot_sizes(rows, "virtual_slot", "size", slots), "slot-sizes")
    store_map(balance(sizes, shards, 1), root)
    mapping = load_map(spark, root, 1)
    store_map(add_shard(sizes, mapping, shards), root)
    grown = load_map(spark, root, 2).select("virtual_slot", F.col("shard").alias("next_shard"))
    placed = numbered(rows, sizes, mapping, "virtual_slot", ["doc_id", "text_crc32", "size"])
    out = placed.withColumn("map_version", F.lit(1)).join(F.broadcast(grown), "virtual_slot")
    return out, sizes, root
