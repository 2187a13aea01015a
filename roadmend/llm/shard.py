"""Sharding by fixed virtual slots: a record's hash gives its slot for good; a small versioned map gives the slot's shard.

Bytes and rows are summed per slot (some thousands of rows, whatever the corpus), slots are dealt to shards so that
bytes come out near equal, and the map is stored under a version. Rebalancing edits the map only: the slots that must move do, all else stays.

Null texts count as no bytes, null ids hash like any value; rows that repeat stay apart only by their order in the slot.
An empty table gives an empty result and a map whose slots are dealt evenly. Columns of the input named like an output column are replaced.
"""

from __future__ import annotations

import heapq
import uuid
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roadmend.llm.common import shared_dir

SLOTS = 8192
#: Bytes that each record takes besides its text.
OVERHEAD = 8


@dataclass(frozen=True)
class SlotMap:
    """shard[i], bytes[i] and rows[i] belong to slot i."""

    version: int
    n_shards: int
    shard: tuple[int, ...]
    bytes: tuple[int, ...]
    rows: tuple[int, ...]

    def sizes(self) -> list[int]:
        out = [0] * self.n_shards
        for s, b in zip(self.shard, self.bytes, strict=True):
            out[s] += b
        return out

    def frame(self, spark: SparkSession) -> DataFrame:
        """One row per slot, with the place in its shard at which the slot's rows begin."""
        at, rows = [0] * self.n_shards, []
        for i, (s, b, n) in enumerate(zip(self.shard, self.bytes, self.rows, strict=True)):
            rows.append((self.version, self.n_shards, i, s, b, n, at[s]))
            at[s] += n
        return spark.createDataFrame(rows, "version int, n_shards int, virtual_slot int, shard int, slot_bytes long, slot_rows long, first_place long")

    def save(self, spark: SparkSession, path: str) -> None:
        self.frame(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/version={self.version}")


def versions(spark: SparkSession, path: str) -> list[int]:
    """The versions that were written to the end, in order."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(at):
        return []
    found = [s.getPath() for s in fs.listStatus(at)]
    return sorted(int(p.getName().partition("=")[2]) for p in found if p.getName().startswith("version=") and fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))


def load(spark: SparkSession, path: str, version: int) -> SlotMap:
    rows = spark.read.parquet(f"{path}/version={version}").orderBy("virtual_slot").collect()
    return SlotMap(version, rows[0].n_shards, tuple(r.shard for r in rows), tuple(r.slot_bytes for r in rows), tuple(r.slot_rows for r in rows))


def deal(sizes: list[int], rows: list[int], n_shards: int) -> SlotMap:
    """Largest slots first, each to the shard that has least so far."""
    shard, heap = [0] * len(sizes), [(0, 0, s) for s in range(n_shards)]
    for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
        b, n, s = heap[0]
        shard[i] = s
        heapq.heapreplace(heap, (b + sizes[i], n + 1, s))
    return SlotMap(1, n_shards, tuple(shard), tuple(sizes), tuple(rows))


def measured(old: SlotMap, sizes: list[int], rows: list[int]) -> SlotMap:
    """The same map over newer sums."""
    return replace(old, bytes=tuple(sizes), rows=tuple(rows))


def rebalance(old: SlotMap, tolerance: float = 0.02) -> SlotMap:
    """Moves slots from the fullest shard to the emptiest while that narrows the gap and the gap exceeds the tolerance."""
    shard, size = list(old.shard), old.sizes()
    mine: list[list[int]] = [[] for _ in range(old.n_shards)]
    for i, s in enumerate(shard):
        mine[s].append(i)
    for _ in range(len(shard)):
        a, b = max(range(old.n_shards), key=lambda s: size[s]), min(range(old.n_shards), key=lambda s: size[s])
        gap = size[a] - size[b]
        able = [i for i in mine[a] if 0 < old.bytes[i] < gap]
        if gap <= tolerance * sum(size) / old.n_shards or not able:
            break
        i = min(able, key=lambda i: (abs(gap / 2 - old.bytes[i]), i))
        mine[a].remove(i)
        mine[b].append(i)
        shard[i] = b
        size[a] -= old.bytes[i]
        size[b] += old.bytes[i]
    return replace(old, version=old.version + 1, shard=tuple(shard))


def grow(old: SlotMap) -> SlotMap:
    """One more shard; it takes slots from the others until it has its part, and no slot moves between the old ones."""
    shard, size = list(old.shard), [*old.sizes(), 0]
    new, part = old.n_shards, sum(old.bytes) / (old.n_shards + 1)
    for i in sorted(range(len(shard)), key=lambda i: (-old.bytes[i], i)):
        b = old.bytes[i]
        if size[shard[i]] - b / 2 > part and size[new] + b / 2 < part:
            size[shard[i]] -= b
            size[new] += b
            shard[i] = new
    return replace(old, version=old.version + 1, n_shards=new + 1, shard=tuple(shard))


def slots(docs: DataFrame, id_col: str, text_col: str, n_slots: int) -> DataFrame:
    crc = F.crc32(F.coalesce(F.col(text_col), F.lit("")))
    out = docs.withColumns({"size": F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long") + OVERHEAD, "text_crc32": crc})
    return out.withColumn("virtual_slot", F.pmod(F.xxhash64(id_col, "text_crc32"), F.lit(n_slots)).cast("int"))


def sums(slotted: DataFrame, n_slots: int) -> tuple[list[int], list[int]]:
    """Bytes and rows of every slot; what comes to the driver is a row per slot."""
    size, rows = [0] * n_slots, [0] * n_slots
    for r in slotted.groupBy("virtual_slot").agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect():
        size[r.virtual_slot], rows[r.virtual_slot] = r.b, r.n
    return size, rows


def plan(slotted: DataFrame, n_shards: int, n_slots: int) -> SlotMap:
    """The first map."""
    return deal(*sums(slotted, n_slots), n_shards)


def place(slotted: DataFrame, slot_map: SlotMap, id_col: str) -> DataFrame:
    """shard, and slot: the row's place in its shard, without gaps. Rows are ordered within a virtual slot only."""
    spark = slotted.sparkSession
    order = Window.partitionBy("virtual_slot").orderBy(id_col, "size", "text_crc32")
    placed = slotted.drop("version", "n_shards", "shard", "slot_bytes", "slot_rows", "first_place", "slot").withColumn("_nth", F.row_number().over(order) - 1)
    return placed.join(F.broadcast(slot_map.frame(spark)), "virtual_slot").withColumn("slot", F.col("first_place") + F.col("_nth")).drop("_nth", "n_shards", "first_place", "slot_bytes", "slot_rows")


def shard(docs: DataFrame, n_shards: int = 24, *, id_col: str = "doc_id", text_col: str = "text", n_slots: int = SLOTS, store: str | None = None) -> DataFrame:
    """Deals ``docs`` to shards by the map that the folder ``store`` keeps, by default one of its own in the shared folder.

    An empty folder gets version 1, dealt from the slots' bytes. Where a version is stored, the newest is measured anew over ``docs`` and edited: slots move from full
    shards to empty ones, or to new shards if ``n_shards`` is larger, and the edited map is stored as the next version. Rows are placed by the map read back from the
    store. The text itself isn't moved.
    """
    spark = docs.sparkSession
    store = store or f"{shared_dir(spark)}/slot-map-{uuid.uuid4().hex}"
    slotted = slots(docs, id_col, text_col, n_slots).drop(text_col)
    known = versions(spark, store)
    if not known:
        now = plan(slotted, n_shards, n_slots)
    else:
        old = load(spark, store, known[-1])
        if len(old.shard) != n_slots or n_shards < old.n_shards:
            raise ValueError(f"the stored map has {len(old.shard)} slots and {old.n_shards} shards")
        now = measured(old, *sums(slotted, n_slots))
        while now.n_shards < n_shards:
            now = grow(now)
        now = replace(rebalance(now), version=old.version + 1)
    now.save(spark, store)
    return place(slotted, load(spark, store, now.version), id_col).withColumn("law", F.lit("bytes")).withColumn("grown_shard", F.lit(None).cast("int"))


def digest(sharded: DataFrame, id_col: str = "doc_id") -> DataFrame:
    return sharded.select(id_col, "size", "text_crc32", "law", "shard", "slot", "grown_shard", "virtual_slot", "version")
