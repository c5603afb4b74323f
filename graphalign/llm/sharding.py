"""Sharding by fixed virtual slots.

Every record hashes into one of thousands of slots; a small versioned table says which shard
holds each slot.  Every version is stored.  Growing and rebalancing (by the bytes of slots) edit
that table, so whole slots move and other records stay.

Edge cases: a null doc_id hashes like the word "null"; a null text has size 1; repeated rows
share a slot and get neighbouring positions; an empty table gives an empty result; columns
other than doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import Scratch, table

SLOTS = 4096


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    """The virtual slot of a key: 32 bits of its MD5, so that any engine can find it again."""
    text = F.coalesce(key.cast("string"), F.lit("null"))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long") % slots).cast("int")


def _order(slot: int) -> str:
    return hashlib.md5(f"slot {slot}".encode()).hexdigest()


@dataclass(frozen=True)
class SlotMap:
    """Version by version, the shard of each slot."""

    shards: int
    owner: tuple[int, ...]
    version: int = 1
    moved: tuple[int, ...] = field(default=(), compare=False)

    @classmethod
    def of(cls, shards: int, slots: int = SLOTS) -> SlotMap:
        """The map for so many shards.  It depends on the two numbers alone."""
        if not 1 <= shards <= slots:
            raise ValueError("there must be at least one shard and at most one for each slot")
        now = cls(1, (0,) * slots)
        while now.shards < shards:
            now = now.grow()
        return now

    def slots_of(self, shard: int) -> list[int]:
        return [s for s, o in enumerate(self.owner) if o == shard]

    def grow(self) -> SlotMap:
        """One more shard: it takes slots from the fullest shards, and no others move."""
        held = {k: sorted(self.slots_of(k), key=_order) for k in range(self.shards)}
        owner, moved = list(self.owner), []
        for _ in range(len(owner) // (self.shards + 1)):
            giver = max(held, key=lambda k: (len(held[k]), -k))
            moved.append(s := held[giver].pop())
            owner[s] = self.shards
        return SlotMap(self.shards + 1, tuple(owner), self.version + 1, tuple(moved))

    def rebalance(self, size: dict[int, int], tolerance: float = 0.02) -> SlotMap:
        """Moves slots off the heaviest shard onto the lightest until their bytes differ little or no move helps.

        size: bytes by slot, from slot_sizes(); it has one entry a slot at most.
        """
        owner = list(self.owner)
        load = [0] * self.shards
        for s, o in enumerate(owner):
            load[o] += size.get(s, 0)
        mean, moved = sum(load) / self.shards, []
        for _ in range(len(owner)):
            high, low = max(range(self.shards), key=lambda k: (load[k], -k)), min(range(self.shards), key=lambda k: (load[k], k))
            gap = load[high] - load[low]
            if gap <= tolerance * mean:
                break
            fits = [s for s in range(len(owner)) if owner[s] == high and 0 < size.get(s, 0) < gap]
            if not fits:
                break
            s = min(fits, key=lambda s: (abs(gap - 2 * size[s]), s))
            owner[s] = low
            load[high] -= size[s]
            load[low] += size[s]
            moved.append(s)
        return SlotMap(self.shards, tuple(owner), self.version + 1, tuple(moved))

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(self.version, self.shards, s, o) for s, o in enumerate(self.owner)]
        return spark.createDataFrame(rows, "version int, shards int, vslot int, shard int")


def save(spark: SparkSession, m: SlotMap, path: str) -> None:
    """Adds a version to the table of maps; versions already there are never rewritten."""
    m.frame(spark).coalesce(1).write.mode("errorifexists").parquet(f"{path}/map_version={m.version}")


def load(spark: SparkSession, path: str, version: int) -> SlotMap:
    rows = sorted((r.vslot, r.shard, r.shards) for r in spark.read.parquet(f"{path}/map_version={version}").collect())
    return SlotMap(rows[0][2], tuple(r[1] for r in rows), version)


def sized(docs: DataFrame, slots: int = SLOTS) -> DataFrame:
    """A row for each document without its text: doc_id, size in bytes, checksum, virtual slot."""
    raw = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(raw) + 1).cast("long").alias("size"),
        F.crc32(raw.cast("binary")).cast("long").alias("text_crc32"),
        slot_of(F.col("doc_id"), slots).alias("vslot"),
    )


def slot_sizes(rows: DataFrame) -> DataFrame:
    """Rows and bytes of each slot; summed before the shuffle, one row a slot at most."""
    return rows.groupBy("vslot").agg(F.count("*").alias("n"), F.sum("size").alias("bytes"))


def assign(rows: DataFrame, now: SlotMap, later: SlotMap | None = None, balanced: SlotMap | None = None, sizes: DataFrame | None = None) -> DataFrame:
    """Puts sized() rows into shards; slot is the row's place in its shard, from 0 and without gaps.

    Places come from a sum over the few thousand slots and a count within each slot, so no
    task ever holds a shard.  The slot table that is broadcast has one row a slot.
    """
    spark = rows.sparkSession
    m = now.frame(spark).select("vslot", "shard")
    for name, other in (("grown_shard", later), ("balanced_shard", balanced)):
        m = m.join(other.frame(spark).select("vslot", F.col("shard").alias(name)), "vslot") if other is not None else m.withColumn(name, F.lit(None).cast("int"))
    before = W.partitionBy("shard").orderBy("vslot").rowsBetween(W.unboundedPreceding, -1)
    m = m.join(sizes if sizes is not None else slot_sizes(rows), "vslot", "left").withColumn("first", F.coalesce(F.sum("n").over(before), F.lit(0)))
    place = F.row_number().over(W.partitionBy("vslot").orderBy("doc_id", "text_crc32", "size"))
    return rows.withColumn("place", place).join(F.broadcast(m.select("vslot", "shard", "grown_shard", "balanced_shard", "first", F.col("bytes").alias("slot_bytes"))), "vslot").select(
        "doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("first") + F.col("place") - 1).alias("slot"), "grown_shard", "vslot", "slot_bytes", F.lit(now.version).alias("map_version"), "balanced_shard"
    )


def op10_sharding(spark: SparkSession, sf_dir: str, shards: int = 8) -> DataFrame:
    """The stored map of the shards decides; the next version has one more shard, and the one after is edited by the bytes of the slots."""
    scratch = Scratch(spark)
    rows = scratch.put(sized(table(spark, sf_dir, "documents")), "sized")
    sizes = scratch.put(slot_sizes(rows), "sizes")
    maps = f"{scratch.root}/maps"
    now = SlotMap.of(shards)
    save(spark, now, maps)
    save(spark, later := now.grow(), maps)
    bytes_of = {r.vslot: r.bytes for r in sizes.collect()}  # one row a slot
    edited = now.rebalance(bytes_of)
    save(spark, SlotMap(edited.shards, edited.owner, later.version + 1), maps)
    held = [load(spark, maps, v) for v in (now.version, later.version, later.version + 1)]
    return assign(rows, *held, sizes=sizes)
