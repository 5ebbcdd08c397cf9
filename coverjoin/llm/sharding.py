"""Sharding by fixed virtual slots: records hash into slots, bytes are summed by slot, a versioned map deals slots to shards.

The law is ``key``: the record's id and the number of shards decide. Native: DataFrame functions only.
A map is a table with a partition for each version. Assigning stores the map that it uses and reads it back, so a later run
can take the same version; rebalancing makes the next version from the bytes of the slots.
Null ids share a virtual slot; a null text has no bytes; repeated rows get places of their own; an empty table gives no rows.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import shared_dir, stage

VIRTUAL_SLOTS = 4096
OVERHEAD = 16
#: Parts of a virtual slot that are put in order apart from one another, by a hash of the record.
PARTS = 16


@dataclass(frozen=True)
class SlotMap:
    """Version, number of shards, and the shard of each virtual slot."""

    version: int
    shards: int
    owner: tuple[int, ...]

    @staticmethod
    def even(shards: int, slots: int = VIRTUAL_SLOTS) -> SlotMap:
        return SlotMap(1, shards, tuple(s % shards for s in range(slots)))

    def grown(self) -> SlotMap:
        """One more shard: it takes its even part, slot by slot from whoever owns most; nothing else moves."""
        owner, new = list(self.owner), self.shards
        held = {s: [i for i, o in enumerate(owner) if o == s] for s in range(new)}
        for _ in range(len(owner) // (new + 1)):
            most = max(range(new), key=lambda s: (len(held[s]), -s))
            owner[held[most].pop()] = new
        return SlotMap(self.version + 1, new + 1, tuple(owner))

    def balanced(self, slot_bytes: dict[int, int], tolerance: float = 0.02) -> SlotMap:
        """Move slots from the fullest to the emptiest shard until no move narrows the gap or all lie within tolerance."""
        owner, load = list(self.owner), [0] * self.shards
        for slot, o in enumerate(owner):
            load[o] += slot_bytes.get(slot, 0)
        mean = sum(load) / self.shards
        for _ in range(len(owner)):
            full, free = max(range(self.shards), key=load.__getitem__), min(range(self.shards), key=load.__getitem__)
            gap = load[full] - load[free]
            fits = [s for s, o in enumerate(owner) if o == full and 0 < slot_bytes.get(s, 0) < gap]
            if gap <= tolerance * mean or not fits:
                break
            move = min(fits, key=lambda s: abs(gap / 2 - slot_bytes[s]))
            owner[move] = free
            load[full] -= slot_bytes[move]
            load[free] += slot_bytes[move]
        return SlotMap(self.version + 1, self.shards, tuple(owner))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.version, self.shards, s, o) for s, o in enumerate(self.owner)], "version int, shards int, vslot int, shard int")

    def save(self, spark: SparkSession, path: str) -> None:
        """Each version is a partition of its own; older versions stay readable."""
        self.frame(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/map_version={self.version}")

    @staticmethod
    def read(spark: SparkSession, path: str, version: int) -> DataFrame:
        return spark.read.schema("version int, shards int, vslot int, shard int").parquet(f"{path}/map_version={version}")

    @staticmethod
    def load(spark: SparkSession, path: str, version: int) -> SlotMap:
        rows = SlotMap.read(spark, path, version).orderBy("vslot").collect()
        return SlotMap(version, rows[0].shards, tuple(r.shard for r in rows))

    def to_json(self) -> str:
        return json.dumps({"version": self.version, "shards": self.shards, "owner": self.owner})


def slotted(docs: DataFrame, slots: int = VIRTUAL_SLOTS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32 and the virtual slot; the text is read here and nowhere later."""
    text = F.col(text_col).cast("string")
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + OVERHEAD).cast("long").alias("size"),
        F.crc32(F.coalesce(text, F.lit(""))).alias("text_crc32"),
        F.pmod(F.xxhash64(F.col(id_col).cast("long")), F.lit(slots)).cast("int").alias("vslot"),
    ).withColumn("part", F.pmod(F.xxhash64("doc_id", "size", "text_crc32", F.lit(1)), F.lit(PARTS)).cast("int"))


def slot_loads(records: DataFrame, *also: str) -> DataFrame:
    """Rows and bytes of each virtual slot (with also, of its parts): at most one row each, summed before the shuffle."""
    return records.groupBy("vslot", *also).agg(F.count(F.lit(1)).alias("n_rows"), F.sum("size").alias("n_bytes"))


def rebalance(records: DataFrame, slot_map: SlotMap, path: str, tolerance: float = 0.02) -> SlotMap:
    """The next version of a map by the bytes of its slots, stored beside the others. Only a number a slot comes to the driver."""
    made = slot_map.balanced({r["vslot"]: r["n_bytes"] for r in slot_loads(records).collect()}, tolerance)
    made.save(records.sparkSession, path)
    return made


def assign(docs: DataFrame, slot_map: SlotMap, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """One row per record: its shard under the stored map, its gapless place there, its shard once one more is added, and the
    bytes of its virtual slot. path: where the versions of the map are; else a folder of their own."""
    spark = docs.sparkSession
    path = path or f"{shared_dir(spark)}/coverjoin-maps-{uuid.uuid4().hex}"
    slot_map.save(spark, path)
    grown = slot_map.grown()
    grown.save(spark, path)
    records = stage(slotted(docs, len(slot_map.owner), id_col, text_col), "slotted")
    maps = SlotMap.read(spark, path, slot_map.version).select("vslot", "shard").join(SlotMap.read(spark, path, grown.version).select("vslot", F.col("shard").alias("grown_shard")), "vslot")
    parts = maps.join(slot_loads(records, "part"), "vslot")  # a row for each part of the fixed slots
    first = Window.partitionBy("shard").orderBy("vslot", "part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.withColumn("first", F.coalesce(F.sum("n_rows").over(first), F.lit(0))).withColumn("slot_bytes", F.sum("n_bytes").over(Window.partitionBy("vslot")))
    place = Window.partitionBy("vslot", "part").orderBy("doc_id", "size", "text_crc32")
    return (
        records.withColumn("place", F.row_number().over(place))
        .join(F.broadcast(parts.drop("n_rows", "n_bytes")), ["vslot", "part"])
        .select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("first") + F.col("place") - 1).cast("long").alias("slot"), "grown_shard", "vslot", F.lit(slot_map.version).alias("map_version"), "slot_bytes")
    )
