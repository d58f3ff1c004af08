"""Sharding through a fixed number of virtual slots and a versioned map from slots to shards.

A record's slot depends on its id alone and never changes. Bytes are summed per slot; the map, a table of as many rows as
there are slots, gives each slot a shard. Rebalancing edits the map (a new version) by moving few slots. Only DataFrame
functions touch records; the driver handles the map, whose size is the number of slots.
"""

from __future__ import annotations

import heapq
import json
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch

SLOTS = 4096
OVERHEAD = 8
#: Rows of a slot are numbered in so many parts, so that an id with very many rows is not one task's work.
PARTS = 64


@dataclass(frozen=True)
class ShardMap:
    """Shard of each slot, and the bytes that the decision saw."""

    version: int
    shards: int
    shard_of: tuple[int, ...]
    slot_bytes: tuple[int, ...]

    def loads(self) -> list[int]:
        out = [0] * self.shards
        for s, b in zip(self.shard_of, self.slot_bytes, strict=True):
            out[s] += b
        return out

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = json.dumps([{"vslot": i, "shard": s, "bytes": b} for i, (s, b) in enumerate(zip(self.shard_of, self.slot_bytes, strict=True))])
        each = spark.range(1).select(F.explode(F.from_json(F.lit(rows), "array<struct<vslot:int,shard:int,bytes:bigint>>")).alias("r"))
        return each.select(F.lit(self.version).alias("version"), F.lit(self.shards).alias("shards"), "r.vslot", "r.shard", "r.bytes")

    def save(self, spark: SparkSession, path: str) -> None:
        """Each version is a folder of its own; older ones stay readable."""
        self.frame(spark).coalesce(1).write.mode("error").parquet(f"{path}/version={self.version}")

    @staticmethod
    def load(spark: SparkSession, path: str, version: int | None = None) -> ShardMap:
        rows = spark.read.parquet(path)
        if version is None:
            version = rows.agg(F.max("version")).first()[0]
        found = rows.where(F.col("version") == version).orderBy("vslot").collect()
        return ShardMap(version, found[0]["shards"], tuple(r["shard"] for r in found), tuple(r["bytes"] for r in found))


def first_map(slot_bytes: list[int], shards: int) -> ShardMap:
    """Slots by falling bytes, each to the shard with the fewest so far; ties go to the smaller number."""
    loads = [(0, s) for s in range(shards)]
    shard_of = [0] * len(slot_bytes)
    for i in sorted(range(len(slot_bytes)), key=lambda i: (-slot_bytes[i], i)):
        load, s = heapq.heappop(loads)
        shard_of[i] = s
        # empty slots are dealt too, as they may fill later
        heapq.heappush(loads, (load + max(1, slot_bytes[i]), s))
    return ShardMap(1, shards, tuple(shard_of), tuple(slot_bytes))


def rebalance(old: ShardMap, slot_bytes: list[int], shards: int | None = None, tolerance: float = 0.01) -> ShardMap:
    """A new version for new bytes or more shards: slots move from the fullest to the emptiest shard until both are near the mean.

    A move is made only if it narrows the gap, so the edit ends; slots that need not move keep their shard.
    """
    shards = shards or old.shards
    if shards < old.shards:
        raise ValueError("shards can only be added")
    shard_of = list(old.shard_of)
    own: list[list[int]] = [[] for _ in range(shards)]
    for i, s in enumerate(shard_of):
        own[s].append(i)
    loads = [sum(slot_bytes[i] for i in o) for o in own]
    mean = sum(loads) / shards
    for _ in range(4 * len(slot_bytes)):
        high, low = max(range(shards), key=lambda s: (loads[s], -s)), min(range(shards), key=lambda s: (loads[s], s))
        gap = loads[high] - loads[low]
        if loads[high] <= mean * (1 + tolerance) and loads[low] >= mean * (1 - tolerance):
            break
        fit = [i for i in own[high] if 0 < slot_bytes[i] < gap]
        if not fit:
            break
        i = min(fit, key=lambda i: (abs(slot_bytes[i] - gap / 2), i))
        own[high].remove(i)
        own[low].append(i)
        shard_of[i] = low
        loads[high] -= slot_bytes[i]
        loads[low] += slot_bytes[i]
    return ShardMap(old.version + 1, shards, tuple(shard_of), tuple(slot_bytes))


def slot_column(id_col: Column, slots: int = SLOTS, spread: Column | None = None) -> Column:
    """The slot of an id; rows without one are spread by ``spread``."""
    h = F.xxhash64(id_col) if spread is None else F.when(id_col.isNull(), F.xxhash64(spread)).otherwise(F.xxhash64(id_col))
    return F.pmod(h, F.lit(slots)).cast("int")


def sized(docs: DataFrame, slots: int = SLOTS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, size, text_crc32, vslot): the size is the UTF-8 bytes of the text (null: none) and OVERHEAD."""
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    crc = F.crc32(F.encode(text, "UTF-8"))
    return docs.select(F.col(f"`{id_col}`").alias("id"), (F.octet_length(text) + OVERHEAD).cast("long").alias("size"), crc.alias("text_crc32"), slot_column(F.col(f"`{id_col}`"), slots, text).alias("vslot"))


def slot_totals(rows: DataFrame, slots: int = SLOTS) -> tuple[list[int], list[int]]:
    """Bytes and rows of each slot; the driver gets one row per slot at most."""
    totals, counts = [0] * slots, [0] * slots
    for r in rows.groupBy("vslot").agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect():
        totals[r["vslot"]], counts[r["vslot"]] = r["b"], r["n"]
    return totals, counts


def assign(rows: DataFrame, plan: ShardMap, counts: list[int]) -> DataFrame:
    """Rows with ``shard`` and ``slot``, their gapless place in it: the places of their virtual slot, of their part of it, and in the part."""
    first, ahead = [0] * len(counts), [0] * plan.shards
    for i, s in enumerate(plan.shard_of):
        first[i] = ahead[s]
        ahead[s] += counts[i]
    table = json.dumps([{"vslot": i, "shard": s, "first": f} for i, (s, f) in enumerate(zip(plan.shard_of, first, strict=True))])
    places = rows.sparkSession.range(1).select(F.explode(F.from_json(F.lit(table), "array<struct<vslot:int,shard:int,first:bigint>>")).alias("r")).select("r.*")
    # written, so that a row's part stays what it is
    dealt = Scratch(rows.sparkSession, "shards").write(rows.withColumn("part", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(PARTS)).cast("int")), "rows")
    before = Window.partitionBy("vslot").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = dealt.groupBy("vslot", "part").agg(F.count("*").alias("n")).withColumn("ahead", F.coalesce(F.sum("n").over(before), F.lit(0)))
    places = parts.join(F.broadcast(places), "vslot").select("vslot", "part", "shard", (F.col("first") + F.col("ahead")).alias("first"))
    order = Window.partitionBy("vslot", "part").orderBy(F.col("id").asc_nulls_first(), "text_crc32", "size")
    numbered = dealt.withColumn("place", F.row_number().over(order) - 1)
    # the numbering has dealt the rows by these keys already
    return numbered.join(places, ["vslot", "part"]).withColumn("slot", (F.col("first") + F.col("place")).cast("long"))


def shard(docs: DataFrame, shards: int = 24, slots: int = SLOTS, plan: ShardMap | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each row's id, ``size``, ``text_crc32``, ``vslot``, ``shard`` and ``slot`` (gapless from 0 in the shard).

    Shards get nearly equal bytes. Equal texts of different ids are placed independently of each other; rows that repeat an id
    share its virtual slot and so its shard. A null text counts no bytes; rows with a null id are spread by their text; repeated
    rows are placed each; an empty table gives an empty result. Other columns are not read. With ``plan`` its map is used as it is.
    """
    rows = sized(docs, slots, id_col, text_col)
    totals, counts = slot_totals(rows, slots)
    plan = plan or first_map(totals, shards)
    out = assign(rows, plan, counts)
    return out.select(F.col("id").alias(id_col), "size", "text_crc32", "vslot", "shard", "slot")
