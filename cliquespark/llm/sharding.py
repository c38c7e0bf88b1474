"""Sharding over fixed virtual slots with a versioned slot-to-shard map.

A record's slot is a hash of its identity; the number of slots is fixed for good.  What changes over time is the map from slots to shards:
version 0 deals the slots out in turn, and each rebalancing reads the bytes per slot and edits the last version, moving as few slots as it
can.  The map is a table (version, slot, shard, shards) of at most slots * versions rows, so it is small whatever the data.

Law of the query: `bytes`, that is, the shards' sizes come out near equal; a slot is never divided, so a slot heavier than the mean of the
other shards has a shard of its own, and those share the rest evenly.  The position of a row in its shard comes from the slots too:
rows before its slot (from the map) plus its place in the slot, so no shard is ever sorted as a whole.

Defined results: a null text is empty (size 16, crc32 of no bytes); null and repeated doc_ids are told apart by text; rows that repeat
wholly share a slot; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common as C

SLOTS = 8192


class SlotMap:
    """Versions of the slot-to-shard map: versions[v][slot] is the shard."""

    def __init__(self, versions: list[np.ndarray], shards: list[int]):
        self.versions, self.shards = versions, shards

    @classmethod
    def initial(cls, slots: int, shards: int) -> SlotMap:
        return cls([np.arange(slots, dtype=np.int32) % shards], [shards])

    @property
    def current(self) -> np.ndarray:
        return self.versions[-1]

    def rebalanced(self, weight: np.ndarray, shards: int | None = None) -> SlotMap:
        """One more version: slots move from the fullest to the emptiest shard while that narrows the gap between the two.  A fullest shard
        that has no slot lighter than the gap is set aside, until it is given one, and the next fullest is taken; it ends when no shard can give."""
        shards = shards or self.shards[-1]
        at = self.current.copy()
        if shards < self.shards[-1]:
            at[at >= shards] %= shards
        load = np.bincount(at, weights=weight, minlength=shards).astype(np.int64)
        gives = np.ones(shards, bool)
        while gives.any():  # ends: each move lowers the sum of squared loads
            full, free = int(np.where(gives, load, -1).argmax()), int(load.argmin())
            gap = load[full] - load[free]
            own = np.flatnonzero((at == full) & (weight > 0))
            fits = own[weight[own] < gap]
            if not len(fits):
                gives[full] = False
                continue
            move = fits[np.abs(weight[fits] - gap // 2).argmin()]
            at[move] = free
            load[full] -= weight[move]
            load[free] += weight[move]
            gives[free] = True
        return SlotMap([*self.versions, at], [*self.shards, shards])

    def rows(self) -> list[tuple[int, int, int, int]]:
        """(version, slot, shard, number of shards): shards without a slot count too."""
        return [(v, s, int(x), n) for v, (m, n) in enumerate(zip(self.versions, self.shards)) for s, x in enumerate(m)]

    def save(self, spark: SparkSession, path: str) -> None:
        C.small_frame(spark, self.rows(), version=pa.int32(), slot=pa.int32(), shard=pa.int32(), shards=pa.int32()).coalesce(1).write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> SlotMap:
        versions: dict[int, dict[int, int]] = {}
        shards: dict[int, int] = {}
        for v, s, x, shards[v] in spark.read.parquet(path).select("version", "slot", "shard", "shards").collect():
            versions.setdefault(v, {})[s] = x
        maps = [np.array([m[s] for s in range(len(m))], np.int32) for _, m in sorted(versions.items())]
        return cls(maps, [n for _, n in sorted(shards.items())])


def slotted(docs: DataFrame, slots: int = SLOTS) -> DataFrame:
    """doc_id, size, text_crc32, virtual_slot of every row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    sized = docs.select("doc_id", (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    return sized.withColumn("virtual_slot", F.pmod(F.xxhash64("doc_id", "text_crc32", "size"), F.lit(slots)).cast("int"))


def slot_totals(rows: DataFrame, slots: int) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and rows per slot: one value per slot comes to the driver, whatever the data."""
    size, count = np.zeros(slots, np.int64), np.zeros(slots, np.int64)
    for s, b, n in rows.groupBy("virtual_slot").agg(F.sum("size"), F.count("*")).collect():
        size[s], count[s] = b, n
    return size, count


def placed(rows: DataFrame, slot_map: SlotMap, counts: np.ndarray) -> DataFrame:
    """rows + shard, slot: the place of each row in its shard, without gaps from 0."""
    at = slot_map.current
    order = np.lexsort((np.arange(len(at)), at))
    before = np.zeros(len(at), np.int64)
    running = np.cumsum(counts[order]) - counts[order]
    first = np.searchsorted(at[order], at[order])
    before[order] = running - running[first]
    plan = [(int(s), int(x), int(b)) for s, (x, b) in enumerate(zip(at, before))]
    plan = C.small_frame(rows.sparkSession, plan, virtual_slot=pa.int32(), shard=pa.int32(), rows_before=pa.int64())
    place = F.row_number().over(Window.partitionBy("virtual_slot").orderBy("doc_id", "text_crc32", "size"))
    return rows.withColumn("place", place).join(F.broadcast(plan), "virtual_slot").withColumn("slot", F.col("rows_before") + F.col("place") - 1).drop("place", "rows_before")


def op2_virtual_slots(spark: SparkSession, sf_dir: str, shards: int = 40, slots: int = SLOTS) -> DataFrame:
    rows = C.stored(slotted(C.read_table(spark, sf_dir, "documents", "doc_id", "text"), slots), "slotted")
    size, count = slot_totals(rows, slots)
    slot_map = SlotMap.initial(slots, shards).rebalanced(size)
    path = f"{C.scratch_root(spark)}/slot-map-{C.uuid.uuid4().hex[:12]}"
    slot_map.save(spark, path)
    out = placed(rows, SlotMap.load(spark, path), count)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "virtual_slot")
