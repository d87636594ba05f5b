"""Sharding by fixed virtual slots, with DataFrame functions only.

Records are hashed into a fixed number of virtual slots. Bytes are summed per slot, and a versioned slot-to-shard map,
kept as a table, is edited when shards are rebalanced or added: whole slots move, nothing else does.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import new_path, table

SLOTS = 8192


@dataclass(frozen=True)
class SlotMap:
    """Shard of each virtual slot; its size is fixed, whatever the data."""

    version: int
    shards: int
    owner: tuple[int, ...]

    def frame(self, spark: SparkSession) -> DataFrame:
        """(version, shards, vslot, shard), one row per slot."""
        owner = F.split(F.lit(",".join(map(str, self.owner))), ",")
        return spark.range(len(self.owner)).select(
            F.lit(self.version).alias("version"), F.lit(self.shards).alias("shards"), F.col("id").cast("int").alias("vslot"), owner[F.col("id").cast("int")].cast("int").alias("shard")
        )

    def save(self, spark: SparkSession, path: str) -> None:
        self.frame(spark).coalesce(1).write.mode("append").partitionBy("version").parquet(path)


def load(spark: SparkSession, path: str, version: int | None = None) -> SlotMap:
    """A stored version of the map, the latest by default."""
    rows = spark.read.parquet(path)
    version = rows.agg(F.max("version")).first()[0] if version is None else version
    found = rows.where(F.col("version") == version).orderBy("vslot").collect()  # SLOTS rows
    return SlotMap(version, found[0]["shards"], tuple(r["shard"] for r in found))


def plan(weight: list[int], shards: int, version: int = 1) -> SlotMap:
    """First map: heaviest slot first, each to the shard with the least bytes so far."""
    load_, owner = [0] * shards, [0] * len(weight)
    for s in sorted(range(len(weight)), key=lambda s: (-weight[s], s)):
        k = min(range(shards), key=lambda k: (load_[k], k))
        owner[s], load_[k] = k, load_[k] + weight[s]
    return SlotMap(version, shards, tuple(owner))


def rebalance(old: SlotMap, weight: list[int], shards: int, tolerance: float = 0.01) -> SlotMap:
    """The next version: slots of shards that are gone, then slots from shards above the mean, move to the lightest shards.

    A slot moves only if that brings the sizes nearer to the mean, and no more slots move than that needs.
    """
    owner, load_ = list(old.owner), [0] * shards
    for s, k in enumerate(owner):
        if k < shards:
            load_[k] += weight[s]
    mean = sum(weight) / shards
    for s in sorted((s for s, k in enumerate(owner) if k >= shards), key=lambda s: (-weight[s], s)):
        k = min(range(shards), key=lambda k: (load_[k], k))
        owner[s], load_[k] = k, load_[k] + weight[s]
    held: list[list[int]] = [[] for _ in range(shards)]
    for s in sorted(range(len(weight)), key=lambda s: (weight[s], s)):
        held[owner[s]].append(s)
    while True:
        full, free = max(range(shards), key=lambda k: (load_[k], -k)), min(range(shards), key=lambda k: (load_[k], k))
        room = min(load_[full] - mean, mean - load_[free])
        if load_[full] <= mean * (1 + tolerance) or not held[full]:
            break
        s = max((s for s in held[full] if 0 < weight[s] <= max(room, 1)), key=lambda s: weight[s], default=None)
        if s is None:
            s = next((s for s in held[full] if 0 < weight[s] < load_[full] - load_[free]), None)
            if s is None:
                break
        held[full].remove(s)
        held[free].append(s)
        load_[full], load_[free], owner[s] = load_[full] - weight[s], load_[free] + weight[s], free
    return SlotMap(old.version + 1, shards, tuple(owner))


def slotted(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", slots: int = SLOTS) -> DataFrame:
    """doc_id, size (UTF-8 bytes of the text plus 16), text_crc32 and the virtual slot, a function of the id."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(
        F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + 16).alias("size"), F.crc32(text).alias("text_crc32"), F.pmod(F.xxhash64(id_col), F.lit(slots)).cast("int").alias("vslot")
    )


def slot_sizes(records: DataFrame, slots: int = SLOTS) -> tuple[list[int], list[int]]:
    """Bytes and rows of each slot: two lists of ``slots`` numbers."""
    size, rows = [0] * slots, [0] * slots
    for r in records.groupBy("vslot").agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect():  # ``slots`` rows at most
        size[r["vslot"]], rows[r["vslot"]] = r["b"], r["n"]
    return size, rows


def assign(records: DataFrame, shards: SlotMap, rows: list[int], law: str = "bytes") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, vslot.

    ``slot`` is the place in the shard: the rows of the shard's earlier virtual slots plus the rank inside the own one, so
    that no task holds more than one virtual slot. Null ids share one virtual slot; repeated rows keep their own places.
    """
    spark, before, start = records.sparkSession, [0] * shards.shards, []
    for s, k in enumerate(shards.owner):
        start.append(before[k])
        before[k] += rows[s]
    starts = F.split(F.lit(",".join(map(str, start))), ",")
    where = shards.frame(spark).select("vslot", "shard", starts[F.col("vslot")].cast("long").alias("start"))
    # the rank inside a virtual slot is taken after range-free local ordering of its rows only
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("vslot").orderBy("doc_id", "text_crc32", "size"))
    out = records.withColumn("rank", rank).join(F.broadcast(where), "vslot")
    return out.select(
        "doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", (F.col("start") + F.col("rank") - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "vslot"
    )


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents into 40 shards by the law ``bytes``; the map is stored as a table and read back."""
    records = slotted(table(spark, sf_dir, "documents"))
    size, rows = slot_sizes(records)
    path = new_path(spark, "slot-map")
    plan(size, 40).save(spark, path)
    return assign(records, load(spark, path), rows)


SQL = None
