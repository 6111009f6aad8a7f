"""Sharding over fixed virtual slots.

Every record hashes into one of ``N_SLOTS`` virtual slots for ever; bytes are summed per slot; a small versioned map
says which shard holds a slot. Only the map is edited when shards are levelled, added or retired, so a rebalance moves
whole slots and leaves all other records where they are. The map has at most N_SLOTS rows, whatever the corpus, so the
driver may hold and broadcast it.

Cases. Null text: no bytes, crc 0. Null doc_id: a key like any other. Copies (equal doc_id and text) share a slot;
equal texts under different ids spread over slots, so a group of copies can't overfill a shard. Empty table: empty
result. A single record larger than a shard's share: it stands alone in its slot; levelling works around it.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import shared_dir, table, text_bytes

N_SLOTS = 8192
N_SHARDS = 8


def slotted(docs: DataFrame, n_slots: int = N_SLOTS) -> DataFrame:
    """(doc_id, size, text_crc32, vslot) of each record."""
    crc = F.crc32(F.encode(F.coalesce("text", F.lit("")), "UTF-8"))
    rows = docs.select("doc_id", (text_bytes(F.col("text")) + 1).cast("long").alias("size"), crc.cast("long").alias("text_crc32"))
    return rows.withColumn("vslot", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(n_slots)).cast("int"))


def slot_loads(rows: DataFrame) -> DataFrame:
    return rows.groupBy("vslot").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows"))


@dataclass
class SlotMap:
    """One version of the slot-to-shard map, with the loads it was made for."""

    version: int
    shard_of: dict[int, int]
    bytes_of: dict[int, int]
    rows_of: dict[int, int] = field(default_factory=dict)

    @classmethod
    def build(cls, loads: list[tuple[int, int, int]], n_shards: int, n_slots: int = N_SLOTS) -> SlotMap:
        """Largest slot first into the lightest shard; slots without bytes go round robin."""
        import heapq

        heap, shard_of = [(0, s) for s in range(n_shards)], {}
        for slot, size, _ in sorted(loads, key=lambda x: (-x[1], x[0])):
            load, shard = heapq.heappop(heap)
            shard_of[slot] = shard
            heapq.heappush(heap, (load + size, shard))
        for slot in range(n_slots):
            shard_of.setdefault(slot, slot % n_shards)
        return cls(1, shard_of, {s: b for s, b, _ in loads}, {s: r for s, _, r in loads})

    def shard_bytes(self) -> dict[int, int]:
        out = dict.fromkeys(self.shard_of.values(), 0)
        for slot, shard in self.shard_of.items():
            out[shard] += self.bytes_of.get(slot, 0)
        return out

    def _edited(self, moves: dict[int, int]) -> SlotMap:
        return SlotMap(self.version + 1, self.shard_of | moves, dict(self.bytes_of), dict(self.rows_of))

    def grow(self, shard: int | None = None) -> SlotMap:
        """Add one shard: it takes slots from the fullest shards until it has its share; nothing else moves."""
        new = max(self.shard_of.values()) + 1 if shard is None else shard
        load = self.shard_bytes()
        share = sum(load.values()) / (len(load) + 1)
        have, moves, held = 0, {}, {}
        for slot, s in sorted(self.shard_of.items()):
            held.setdefault(s, []).append(slot)
        for slots in held.values():
            slots.sort(key=lambda x: (self.bytes_of.get(x, 0), x))
        while load:
            fullest = max(load, key=lambda s: (load[s], -s))
            slots = held[fullest]
            size = self.bytes_of.get(slots[-1], 0) if slots else 0
            if not slots or have + size / 2 > share or load[fullest] - size < 0.5 * share and have:
                break
            slot = slots.pop()
            moves[slot] = new
            have += size
            load[fullest] -= size
        return self._edited(moves)

    def level(self, loads: list[tuple[int, int, int]], slack: float = 0.02) -> SlotMap:
        """After loads changed: move the fewest bytes that bring every shard within ``slack`` of the mean."""
        now = SlotMap(self.version, dict(self.shard_of), {s: b for s, b, _ in loads}, {s: r for s, _, r in loads})
        load = now.shard_bytes()
        mean, moves = sum(load.values()) / max(1, len(load)), {}
        order = sorted(now.bytes_of, key=lambda s: (-now.bytes_of[s], s))
        for slot in order:
            src = moves.get(slot, now.shard_of[slot])
            size = now.bytes_of[slot]
            if load[src] > mean * (1 + slack):
                dst = min(load, key=lambda s: (load[s], s))
                if load[dst] + size < load[src]:
                    moves[slot] = dst
                    load[src] -= size
                    load[dst] += size
        return now._edited(moves)

    def retire(self, shard: int) -> SlotMap:
        """Empty one shard into the others, lightest first."""
        load, moves = self.shard_bytes(), {}
        load.pop(shard)
        for slot in sorted((s for s, x in self.shard_of.items() if x == shard), key=lambda s: (-self.bytes_of.get(s, 0), s)):
            dst = min(load, key=lambda s: (load[s], s))
            moves[slot] = dst
            load[dst] += self.bytes_of.get(slot, 0)
        return self._edited(moves)

    def rows(self) -> list[tuple[int, int, int, int, int]]:
        """(version, vslot, shard, bytes, first): first is where the slot's rows start inside its shard."""
        at: dict[int, int] = {}
        out = []
        for slot in sorted(self.shard_of):
            shard = self.shard_of[slot]
            out.append((self.version, slot, shard, self.bytes_of.get(slot, 0), at.get(shard, 0)))
            at[shard] = at.get(shard, 0) + self.rows_of.get(slot, 0)
        return out


MAP_SCHEMA = "version int, vslot int, shard int, bytes long, first long"


def save_map(spark: SparkSession, slot_map: SlotMap, path: str) -> None:
    """Append the version to the stored map; earlier versions stay readable."""
    spark.createDataFrame(slot_map.rows(), MAP_SCHEMA).coalesce(1).write.mode("append").partitionBy("version").parquet(path)


def load_map(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    rows = spark.read.parquet(path)
    if version is None:
        version = rows.agg(F.max("version")).first()[0]
    return rows.filter(F.col("version") == version)


def shard(docs: DataFrame, n_shards: int = N_SHARDS, n_slots: int = N_SLOTS, path: str | None = None) -> tuple[DataFrame, SlotMap]:
    """Rows (doc_id, size, text_crc32, vslot, shard, slot) and the map: shards of near-equal bytes; slot numbers the
    rows of a shard without gaps (virtual slots one after the other, rows of one by doc_id). The map is stored under ``path`` (a new folder in the
    shared one by default), where rebalancing appends further versions, and joined as loaded."""
    from pyspark.sql import Window

    spark = docs.sparkSession
    rows = slotted(docs, n_slots)
    loads = [(r.vslot, r.bytes, r.rows) for r in slot_loads(rows).collect()]  # n_slots rows at most
    slot_map = SlotMap.build(loads, n_shards, n_slots)
    path = path or f"{shared_dir(spark)}/slot-map-{uuid.uuid4().hex}"
    save_map(spark, slot_map, path)
    held = load_map(spark, path, slot_map.version).select("vslot", "shard", "first")
    at = F.row_number().over(Window.partitionBy("vslot").orderBy("doc_id", "text_crc32", "size"))
    out = rows.withColumn("at", at).join(F.broadcast(held), "vslot")
    return out.select("doc_id", "size", "text_crc32", "vslot", "shard", (F.col("first") + F.col("at") - 1).alias("slot")), slot_map


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out, _ = shard(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), F.col("vslot").alias("virtual_slot"))
