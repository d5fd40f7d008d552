"""Sharding over fixed virtual slots.

Every record hashes into one of 4096 slots, bytes are summed per slot, and a small versioned map says which
shard holds each slot. The map is a table with a version: placing reads its latest version, and writes the next one, an
edit of at most 4096 rows, where there is none yet, the number of shards is another, or a shard holds too much. Records never choose a shard by
themselves.

Defined results: a null text counts as empty (16 bytes of overhead, crc 0); a null doc_id hashes by its text, so such
rows spread; repeated rows are kept, each with its own position; an empty table gives an empty result; extra columns
are ignored by `place` and kept by `assign`, whose own column gets a longer name where the table has its name already.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planpress.llm.names import unused
from planpress.session import scratch, stage

#: Three hexadecimal digits of an MD5.
SLOTS = 4096
OVERHEAD = 16
#: Parts of a slot that are numbered by themselves.
PARTS = 16
#: A shard may hold this much more than its even share before slots move.
SLACK = 1.05


def slot_of(key: str = "doc_id"):
    """The virtual slot of a record: fixed for ever, whatever the number of shards."""
    digest = F.md5(F.coalesce(F.col(key).cast("string"), F.concat(F.lit("text:"), F.coalesce(F.col("text"), F.lit("")))))
    return F.conv(F.substring(digest, 1, 3), 16, 10).cast("int")


@dataclass(frozen=True)
class SlotMap:
    """A version of the slot-to-shard map."""

    version: int
    shards: int
    shard_of: dict[int, int] = field(default_factory=dict)

    def to_frame(self, spark: SparkSession) -> DataFrame:
        """One row per slot: at most 4096."""
        rows = [(self.version, slot, shard) for slot, shard in sorted(self.shard_of.items())]
        return spark.createDataFrame(rows, "version int, virtual_slot int, shard int")

    def save(self, spark: SparkSession, path: str) -> None:
        """Append this version to the map table; older versions stay readable."""
        self.to_frame(spark).coalesce(1).write.mode("append").partitionBy("version").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str, version: int | None = None) -> SlotMap:
        """A saved version, by default the latest."""
        table = spark.read.parquet(path)
        version = table.agg(F.max("version")).first()[0] if version is None else version
        rows = table.where(F.col("version") == version).select("virtual_slot", "shard").collect()
        return SlotMap(version, 1 + max((r.shard for r in rows), default=0), {r.virtual_slot: r.shard for r in rows})


def first_map(loads: dict[int, int], shards: int) -> SlotMap:
    """Version 1: the heaviest slot first, each to the shard with the fewest bytes (ties: lower numbers)."""
    heap = [(0, shard) for shard in range(shards)]
    placed = {}
    for slot, load in sorted(loads.items(), key=lambda x: (-x[1], x[0])):
        held, shard = heapq.heappop(heap)
        placed[slot] = shard
        heapq.heappush(heap, (held + load, shard))
    return SlotMap(1, shards, placed)


def rebalance(old: SlotMap, loads: dict[int, int], shards: int) -> SlotMap:
    """The next version: only slots above an even share leave their shard, the smallest of them first."""
    target = -(-sum(loads.values()) // max(1, shards))
    held = dict.fromkeys(range(shards), 0)
    placed, moving = {}, []
    for slot in sorted(loads, key=lambda s: (-loads[s], s)):
        shard = old.shard_of.get(slot, -1)
        if 0 <= shard < shards and held[shard] + loads[slot] <= target:
            placed[slot] = shard
            held[shard] += loads[slot]
        else:
            moving.append(slot)
    for slot in moving:
        shard = min(held, key=lambda s: (held[s], s))
        placed[slot] = shard
        held[shard] += loads[slot]
    return SlotMap(old.version + 1, shards, placed)


def current_map(spark: SparkSession, path: str, loads: dict[int, int], shards: int, slack: float = SLACK) -> SlotMap:
    """The latest map of the table, edited and saved as the next version where it doesn't fit any more.

    Without records there is nothing to map, and no version is written.
    """
    if not loads:
        return SlotMap(0, shards)
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if not hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(hadoop):
        first_map(loads, shards).save(spark, path)
        return SlotMap.load(spark, path)
    old = SlotMap.load(spark, path)
    held = dict.fromkeys(range(shards), 0)
    for slot, load in loads.items():
        shard = old.shard_of.get(slot, -1)
        if shard not in held:
            break
        held[shard] += load
    else:
        even = sum(held.values()) / max(1, shards)
        if old.shards == shards and all(x <= max(slack * even, even + max(loads.values(), default=0)) for x in held.values()):
            return old
    rebalance(old, loads, shards).save(spark, path)
    return SlotMap.load(spark, path)


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32, virtual_slot and part of each record: all that placing needs, without the text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        "doc_id",
        (F.octet_length(text) + OVERHEAD).cast("long").alias("size"),
        F.crc32(text).alias("text_crc32"),
        slot_of().alias("virtual_slot"),
    ).withColumn("part", F.pmod(F.xxhash64("text_crc32", "size"), F.lit(PARTS)).cast("int"))


def slot_loads(records: DataFrame) -> dict[int, int]:
    """Bytes of each slot that has any; at most 4096 rows come to the driver."""
    return {r.virtual_slot: r.bytes for r in records.groupBy("virtual_slot").agg(F.sum("size").alias("bytes")).collect()}


def place(docs: DataFrame, shards: int = 40, maps: str | None = None) -> DataFrame:
    """Each record's shard and its position there, by the map table at `maps` (a new one by default).

    Positions are a rank within a part of a virtual slot plus the rows of the parts before it in that shard, so no window
    is larger than such a part. The law is `bytes`.
    """
    spark = docs.sparkSession
    records = stage(measured(docs), "shard_records")
    counts = records.groupBy("virtual_slot", "part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n")).collect()
    loads: dict[int, int] = {}
    for r in counts:
        loads[r.virtual_slot] = loads.get(r.virtual_slot, 0) + r.bytes
    plan = current_map(spark, maps or scratch(spark, "slot_map"), loads, shards)
    rows, seen = [], dict.fromkeys(range(shards), 0)
    for r in sorted(counts, key=lambda r: (r.virtual_slot, r.part)):
        shard = plan.shard_of[r.virtual_slot]
        rows.append((r.virtual_slot, r.part, shard, seen[shard], plan.version))
        seen[shard] += r.n
    # At most 4096 slots times 16 parts.
    directory = spark.createDataFrame(rows, "virtual_slot int, part int, shard int, before long, map_version int")
    order = Window.partitionBy("virtual_slot", "part").orderBy("doc_id", "text_crc32", "size")
    return (
        records.withColumn("rank", F.row_number().over(order))
        .join(F.broadcast(directory), ["virtual_slot", "part"])
        .select(
            "doc_id",
            "size",
            "text_crc32",
            F.lit("bytes").alias("law"),
            "shard",
            (F.col("before") + F.col("rank") - 1).cast("long").alias("slot"),
            F.lit(None).cast("int").alias("grown_shard"),
            "virtual_slot",
            "map_version",
        )
    )


def assign(docs: DataFrame, shards: int = 40, at: str = "shard", maps: str | None = None) -> DataFrame:
    """docs with a shard column: a narrow map over all rows, after one pass that sums bytes per slot."""
    spark = docs.sparkSession
    plan = current_map(spark, maps or scratch(spark, "slot_map"), slot_loads(measured(docs)), shards)
    slot, found = unused(docs, "virtual_slot", at)
    directory = plan.to_frame(spark).select(F.col("virtual_slot").alias(slot), F.col("shard").alias(found))
    return docs.withColumn(slot, slot_of()).join(F.broadcast(directory), slot).select(*[docs[c] for c in docs.columns], found)
