"""Sharding by fixed virtual slots.

Every record hashes into one of a few thousand slots, for ever. Bytes and rows are summed per slot (pre-aggregated before the shuffle, at
most `n_slots` rows reach the driver, whatever the input), and a versioned map says which shard each slot belongs to. Rebalancing edits
the map: it moves or swaps slots, never single records, and keeps the old versions. Stage: narrow rows are written once to the shared folder, so
texts are scanned once.

Defined results: null text counts as empty (16 bytes of overhead remain); null doc_id hashes with its text; repeated rows each get a
place of their own; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fdscope.llm.common import shared_path, staged, table, whole_text

N_SLOTS = 4096
N_SHARDS = 40
OVERHEAD_BYTES = 16


@dataclass
class SlotMap:
    """Slot -> shard, with every earlier version kept. `versions[-1]` is in force."""

    n_slots: int
    n_shards: int
    versions: list[list[int]] = field(default_factory=list)

    @classmethod
    def uniform(cls, n_slots: int = N_SLOTS, n_shards: int = N_SHARDS) -> SlotMap:
        return cls(n_slots, n_shards, [[slot % n_shards for slot in range(n_slots)]])

    @property
    def current(self) -> list[int]:
        return self.versions[-1]

    def rebalanced(self, weight: dict[int, int], most_edits: int | None = None) -> SlotMap:
        """A new version: slots move from the heaviest to the lightest shard, or are swapped between them, while that narrows their gap."""
        shard_of = list(self.current)
        loads = [0] * self.n_shards
        held: list[list[tuple[int, int]]] = [[] for _ in range(self.n_shards)]
        for slot in range(self.n_slots):
            if w := weight.get(slot, 0):
                loads[shard_of[slot]] += w
                bisect.insort(held[shard_of[slot]], (w, slot))
        for _ in range(most_edits if most_edits is not None else 8 * self.n_slots):
            order = sorted(range(self.n_shards), key=lambda s: (loads[s], s))
            heavy = order[-1]
            edit = None
            for light in order[: max(1, self.n_shards // 4)]:
                edit = self._edit(held[heavy], held[light], loads[heavy] - loads[light])
                if edit:
                    break
            if not edit:
                break
            out, back = edit
            for (w, slot), source, target in ((out, heavy, light), (back, light, heavy)):
                if slot >= 0:
                    held[source].remove((w, slot))
                    bisect.insort(held[target], (w, slot))
                    loads[source] -= w
                    loads[target] += w
                    shard_of[slot] = target
        return SlotMap(self.n_slots, self.n_shards, [*self.versions, shard_of])

    @staticmethod
    def _edit(heavy: list, light: list, gap: int) -> tuple | None:
        """The move or swap that brings the two loads nearest to each other; None if none does."""
        best, chosen = gap, None
        for back in [(0, -1), *light[:: max(1, len(light) // 64)]]:
            at = bisect.bisect_left(heavy, (back[0] + gap / 2, -1))
            for out in heavy[max(0, at - 1) : at + 1]:
                left = abs(gap - 2 * (out[0] - back[0]))
                if out[0] > back[0] and left < best:
                    best, chosen = left, (out, back)
        return chosen

    def grown(self) -> SlotMap:
        """A new version with one more shard: it takes an even share of slots from the others; no slot moves between old shards."""
        n, shard_of = self.n_shards + 1, list(self.current)
        counts = [shard_of.count(s) for s in range(self.n_shards)]
        for _ in range(self.n_slots // n):
            giver = max(range(self.n_shards), key=lambda s: (counts[s], -s))
            slot = max(i for i, s in enumerate(shard_of) if s == giver)
            shard_of[slot] = self.n_shards
            counts[giver] -= 1
        return SlotMap(self.n_slots, n, [*self.versions, shard_of])

    def rows(self) -> Iterable[tuple[int, int, int]]:
        return ((v, slot, shard) for v, version in enumerate(self.versions) for slot, shard in enumerate(version))

    def store(self, spark: SparkSession, path: str) -> None:
        schema = T.StructType([T.StructField(c, T.IntegerType()) for c in ("version", "map_slot", "shard")])
        spark.createDataFrame(list(self.rows()), schema).coalesce(1).write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str, n_shards: int) -> SlotMap:
        versions: dict[int, dict[int, int]] = {}
        for r in spark.read.parquet(path).collect():  # versions x slots rows
            versions.setdefault(r.version, {})[r.map_slot] = r.shard
        found = [[version[s] for s in range(len(version))] for _, version in sorted(versions.items())]
        return cls(len(found[0]), n_shards, found)


def measured(docs: DataFrame, n_slots: int = N_SLOTS) -> DataFrame:
    """doc_id, size, text_crc32 and the virtual slot of every record."""
    text = whole_text()
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + F.lit(OVERHEAD_BYTES)).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.pmod(F.xxhash64(F.col("doc_id").cast("long"), text), F.lit(n_slots)).cast("int").alias("map_slot"),
    )


def slot_statistics(rows: DataFrame) -> DataFrame:
    return rows.groupBy("map_slot").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"))


def place(rows: DataFrame, slot_map: SlotMap, counts: dict[int, int]) -> DataFrame:
    """Shard of each record, and its gapless place there: the rows before its slot, plus its rank within the slot."""
    spark = rows.sparkSession
    before, running = {}, [0] * slot_map.n_shards
    for slot, shard in enumerate(slot_map.current):
        before[slot] = running[shard]
        running[shard] += counts.get(slot, 0)
    schema = T.StructType([T.StructField("map_slot", T.IntegerType()), T.StructField("shard", T.IntegerType()), T.StructField("before", T.LongType())])
    lookup = spark.createDataFrame([(s, shard, before[s]) for s, shard in enumerate(slot_map.current)], schema)
    rank = F.row_number().over(Window.partitionBy("map_slot").orderBy("doc_id", "text_crc32", "size"))
    ranked = rows.withColumn("rank", rank)
    # The lookup has n_slots rows, a parameter that doesn't grow with the data.
    return ranked.join(F.broadcast(lookup), "map_slot").withColumn("slot", F.col("before") + F.col("rank") - 1)


def shard_documents(docs: DataFrame, n_shards: int = N_SHARDS, n_slots: int = N_SLOTS, store_at: str | None = None) -> DataFrame:
    """Shards of near-equal bytes. The map (its first, uniform version and the rebalanced one) is stored under `store_at`."""
    spark = docs.sparkSession
    rows = staged(measured(docs, n_slots))
    stats = {r.map_slot: (r.bytes, r.n) for r in slot_statistics(rows).collect()}  # n_slots rows at most
    slot_map = SlotMap.uniform(n_slots, n_shards).rebalanced({s: b for s, (b, _) in stats.items()})
    path = store_at or shared_path(spark, "slot-map")
    slot_map.store(spark, path)
    return place(rows, SlotMap.load(spark, path, n_shards), {s: n for s, (_, n) in stats.items()})


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = shard_documents(table(spark, sf_dir, "documents"))
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "map_slot")
