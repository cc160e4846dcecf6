"""Sharding through fixed virtual slots and a versioned slot-to-shard map.

Records are hashed into thousands of slots; a slot never changes for a record. Bytes are summed per
slot, and a map from slots to shards is edited until the shards weigh nearly the same. Each edit is a
new version of the map, kept as a Parquet table, that moves as few slots as it can.

Null texts count one byte, like empty ones; very long texts count all their bytes and may outweigh a shard's even share.
Repeated rows (ties) share a slot and each get a place of their own. Rows with a null id are spread by their text. Extra columns are ignored. An empty table
gives an empty result and a map of equal slot counts.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairsieve.runtime import work_path

#: Virtual slots. All that the driver handles is one row per slot.
SLOTS = 8192


def sized(docs: DataFrame, slots: int = SLOTS, text: str = "text") -> DataFrame:
    """doc_id, size (UTF-8 bytes + 1), text_crc32 and virtual_slot of every row."""
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(
        "doc_id", (F.octet_length(body) + 1).cast("long").alias("size"), F.crc32(body).cast("long").alias("text_crc32")
    )
    return rows.withColumn("virtual_slot", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(slots)).cast("int"))


def slot_weights(rows: DataFrame) -> dict[int, tuple[int, int]]:
    """slot -> (bytes, rows); at most one entry per slot reaches the driver."""
    sums = rows.groupBy("virtual_slot").agg(F.sum("size").alias("b"), F.count(F.lit(1)).alias("n")).collect()
    return {r["virtual_slot"]: (r["b"], r["n"]) for r in sums}


def even_map(shards: int, slots: int = SLOTS) -> list[int]:
    """The first version, made before anything is known of the data: slots dealt in turn."""
    return [s % shards for s in range(slots)]


def rebalanced(current: list[int], weights: dict[int, int], shards: int, slack: float = 0.0005) -> list[int]:
    """The map edited so that shard weights are nearly equal.

    Each move takes from the heaviest shard the slot whose weight is nearest to half the gap to the
    lightest, so the gap always shrinks. Slots of shards that no longer exist are dealt out first,
    heaviest first. Ends within ``slack`` of the mean, or when no move helps.
    """
    new = list(current)
    load = [0] * shards
    own: list[dict[int, int]] = [{} for _ in range(shards)]
    homeless = []
    for slot, shard in enumerate(new):
        if shard < shards:
            own[shard][slot] = weights.get(slot, 0)
            load[shard] += weights.get(slot, 0)
        else:
            homeless.append(slot)
    heap = [(load[s], s) for s in range(shards)]
    heapq.heapify(heap)
    for slot in sorted(homeless, key=lambda s: -weights.get(s, 0)):
        least, shard = heapq.heappop(heap)
        new[slot] = shard
        own[shard][slot] = weights.get(slot, 0)
        load[shard] = least + weights.get(slot, 0)
        heapq.heappush(heap, (load[shard], shard))
    mean = sum(load) / shards
    for _ in range(4 * len(new)):
        high, low = max(range(shards), key=load.__getitem__), min(range(shards), key=load.__getitem__)
        gap = load[high] - load[low]
        if gap <= slack * mean:
            break
        fits = [(abs(w - gap / 2), slot, w) for slot, w in own[high].items() if 0 < w < gap]
        if not fits:
            break
        _, slot, w = min(fits)
        del own[high][slot]
        own[low][slot] = w
        load[high] -= w
        load[low] += w
        new[slot] = low
    return new


class SlotMap:
    """Versions of a slot-to-shard map under one folder, each a small Parquet table."""

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark, self.folder = spark, folder or work_path(spark, "slot-map")

    def save(self, version: int, owners: list[int]) -> None:
        rows = self.spark.createDataFrame(list(enumerate(owners)), "virtual_slot int, shard int")
        rows.coalesce(1).write.parquet(f"{self.folder}/version={version}")

    def load(self, version: int) -> DataFrame:
        return self.spark.read.schema("virtual_slot int, shard int").parquet(f"{self.folder}/version={version}")

    def owners(self, version: int) -> list[int]:
        return [r["shard"] for r in self.load(version).orderBy("virtual_slot").collect()]

    def rebalance(self, version: int, weights: dict[int, int], shards: int) -> int:
        """Edit a version into the next one; returns its number."""
        self.save(version + 1, rebalanced(self.owners(version), weights, shards))
        return version + 1


def assign(docs: DataFrame, shards: int = 16, slots: int = SLOTS, folder: str | None = None) -> DataFrame:
    """doc_id, size, text_crc32, virtual_slot, shard and place (0.. within the shard) of every row.

    Two scans: the bytes of each slot, then the rows. Rows are numbered within their virtual slot,
    behind the rows of the shard's smaller slots, so no task holds more than a slot.
    """
    spark = docs.sparkSession
    rows = sized(docs, slots)
    seen = slot_weights(rows)
    maps = SlotMap(spark, folder)
    maps.save(1, even_map(shards, slots))
    owners = maps.owners(maps.rebalance(1, {s: b for s, (b, _) in seen.items()}, shards))
    filled, placed = [0] * shards, []
    for slot, shard in enumerate(owners):
        placed.append((slot, shard, filled[shard]))
        filled[shard] += seen.get(slot, (0, 0))[1]
    where = spark.createDataFrame(placed, "virtual_slot int, shard int, before long")
    # One row per slot: of fixed size, so it may be broadcast at any scale.
    numbered = rows.withColumn(
        "at", F.row_number().over(Window.partitionBy("virtual_slot").orderBy("doc_id", "text_crc32"))
    )
    return numbered.join(F.broadcast(where), "virtual_slot").select(
        "doc_id", "size", "text_crc32", "virtual_slot", "shard", (F.col("before") + F.col("at") - 1).alias("place")
    )
