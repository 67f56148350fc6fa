"""Sharding [native]: fixed virtual slots, and a versioned map from slots to shards that is edited, never rebuilt.

A row's slot is the first 12 bits of md5(doc_id), so it never changes. Bytes and rows are aggregated by slot with
map-side combine: at most ``SLOTS`` rows, whatever the input's size, and this summary alone comes to the driver. Version
1 of a map deals slots out in turn. ``rebalance`` moves slots from the fullest shard to the emptiest while that brings
them nearer, so that law ``bytes`` holds (shards near equal in bytes). ``grow`` adds a shard, and slots move only into
it. Maps are stored by version; a run starts from the latest one and adds its own if it edits it. Ranks inside a shard
need no sort of a shard: equal rows are counted, the distinct ones are numbered inside ``PARTS`` parts of a slot by text
(one id may hold many rows), and offsets come from the summaries.

Equal rows are each dealt; rows with one id share a slot. A null id hashes as the empty string. Null text has size 1. A
very long text weighs what it weighs: its shard takes less of the rest. Rows that tie in id are numbered by the checksum
of their text. Empty table: no rows.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid.llm.common import documents, durable, numbered, whole_text
from solenoid.sources.scratch import scratch_path

SLOTS, PARTS = 4096, 256


def virtual_slot(key: Column) -> Column:
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, 3), 16, 10).cast("int")


@dataclass(frozen=True)
class SlotMap:
    """``shards[slot]`` for each of the ``SLOTS`` slots; ``version`` counts edits."""

    version: int
    n_shards: int
    shards: tuple[int, ...]

    @staticmethod
    def dealt(n_shards: int) -> SlotMap:
        return SlotMap(1, n_shards, tuple(s % n_shards for s in range(SLOTS)))

    def _edited(self, shards: list[int], n_shards: int | None = None) -> SlotMap:
        same = tuple(shards) == self.shards and n_shards in (None, self.n_shards)
        return self if same else replace(self, version=self.version + 1, n_shards=n_shards or self.n_shards, shards=tuple(shards))

    def loads(self, sizes: dict[int, int], shards: list[int] | None = None) -> list[int]:
        out = [0] * self.n_shards
        for s, to in enumerate(shards or self.shards):
            out[to] += sizes.get(s, 0)
        return out

    def rebalance(self, sizes: dict[int, int]) -> SlotMap:
        """Moves a slot, or swaps two, between the fullest and the emptiest shard while that lessens the gap of the two.

        Every edit lessens the sum of squares of the loads, so this ends; the largest slot that fits goes first. A shard
        that nothing can lighten (one slot outweighs its part) is set aside, and the others go on.
        """
        shards, load = list(self.shards), self.loads(sizes)
        members = [sorted((sizes.get(s, 0), s) for s in range(SLOTS) if shards[s] == k) for k in range(self.n_shards)]
        open_ = set(range(self.n_shards))
        for _ in range(4 * SLOTS):
            top, low = max(open_, key=lambda k: (load[k], -k)), min(open_, key=lambda k: (load[k], k))
            gap = load[top] - load[low]
            if gap <= 1:
                break
            best = max(((min(2 * z, 2 * (gap - z)), z, s, None) for z, s in members[top] if 0 < z < gap), default=None)
            if not best or best[0] < gap // 2:  # no single slot brings the pair much nearer: look for a swap
                mine, at = members[low], 0
                for z, s in members[top]:
                    while at + 1 < len(mine) and z - mine[at + 1][0] >= gap / 2:
                        at += 1
                    for y, other in mine[at : at + 2]:
                        if 0 < z - y < gap:
                            swap = (min(2 * (z - y), 2 * (gap - z + y)), z - y, s, other)
                            best = max(best or swap, swap, key=lambda x: x[:3])
            if not best or best[0] <= 0:
                open_.remove(top)
                continue
            _, moved, s, other = best
            for slot, a, b in ((s, top, low), *([(other, low, top)] if other is not None else [])):
                members[a].remove((sizes.get(slot, 0), slot))
                members[b] = sorted([*members[b], (sizes.get(slot, 0), slot)])
                shards[slot] = b
            load[top] -= moved
            load[low] += moved
        return self._edited(shards)

    def grow(self, sizes: dict[int, int] | None = None) -> SlotMap:
        """One more shard; slots move only into it, the fullest shards giving first until it has its part."""
        sizes = sizes or dict.fromkeys(range(SLOTS), 1)
        shards, load, new = list(self.shards), [*self.loads(sizes), 0], self.n_shards
        part = sum(load) / (new + 1)
        for slot in sorted(range(SLOTS), key=lambda s: (-sizes.get(s, 0), s)):
            z = sizes.get(slot, 0)
            if z and load[new] + z <= part and load[shards[slot]] - z >= part - z / 2:
                load[shards[slot]] -= z
                load[new] += z
                shards[slot] = new
        return self._edited(shards, new + 1)

    def column(self, slot: Column) -> Column:
        return F.element_at(F.lit(list(self.shards)), slot + 1).cast("int")

    def save(self, spark: SparkSession, path: str) -> None:
        """Adds this version to the table of maps at ``path``, one row for each slot."""
        spark.range(SLOTS).select(F.lit(self.version).alias("version"), F.lit(self.n_shards).alias("n_shards"), F.col("id").cast("int").alias("slot"), self.column(F.col("id").cast("int")).alias("shard")).coalesce(1).write.mode("append").partitionBy("version").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str, version: int | None = None) -> SlotMap:
        """The given version, or the latest."""
        table = spark.read.parquet(path)
        version = version or table.agg(F.max("version")).first()[0]
        rows = sorted((r.slot, r.shard, r.n_shards) for r in table.filter(F.col("version") == version).collect())
        return SlotMap(int(version), rows[0][2], tuple(r[1] for r in rows))


def slotted(docs: DataFrame) -> DataFrame:
    """doc_id, size (UTF-8 bytes of the text plus 1), text_crc32 and virtual_slot."""
    return docs.select("doc_id", (F.octet_length(whole_text()) + 1).cast("long").alias("size"), F.crc32(whole_text().cast("binary")).alias("text_crc32"), virtual_slot(F.col("doc_id")).alias("virtual_slot"))


def slot_sizes(rows: DataFrame) -> list[tuple[int, int, int]]:
    """(slot, bytes, rows), at most ``SLOTS`` of them; ``rows`` are distinct rows with their number ``n``."""
    return [tuple(r) for r in rows.groupBy("virtual_slot").agg(F.sum(F.col("size") * F.col("n")), F.sum("n")).collect()]


def stored_map(spark: SparkSession, path: str, n_shards: int) -> SlotMap:
    """The latest map at ``path``; where there is none, slots dealt in turn, stored as version 1."""
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    if jpath.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).exists(jpath):
        return SlotMap.load(spark, path)
    first = SlotMap.dealt(n_shards)
    first.save(spark, path)
    return first


def shard(docs: DataFrame, n_shards: int = 8, slot_map: SlotMap | None = None, maps: str | None = None) -> tuple[DataFrame, SlotMap]:
    """Rows with their shard and gapless ``slot`` inside it, and the map that was used: ``slot_map``, or the latest one
    stored at ``maps``, rebalanced. An edited map is added to ``maps``."""
    if maps:
        slot_map = slot_map or stored_map(docs.sparkSession, maps, n_shards)
    rows = durable(slotted(docs).groupBy("doc_id", "size", "text_crc32", "virtual_slot").agg(F.count("*").alias("n")), "slotted")
    summary = slot_sizes(rows)
    given = slot_map or SlotMap.dealt(n_shards)
    final = given.rebalance({s: b for s, b, _ in summary})
    if maps and final.version > given.version:
        final.save(docs.sparkSession, maps)
    ahead, offset = [0] * final.n_shards, [0] * SLOTS
    for s, _, n in sorted(summary):
        offset[s] = ahead[final.shards[s]]
        ahead[final.shards[s]] += n
    rows = rows.withColumn("part", F.pmod(F.xxhash64("text_crc32", "size"), F.lit(PARTS)).cast("int"))
    parts = rows.groupBy("virtual_slot", "part").agg(F.sum("n").alias("m"))
    parts = parts.select("virtual_slot", "part", (F.sum("m").over(Window.partitionBy("virtual_slot").orderBy("part")) - F.col("m")).alias("before"))
    inside = F.sum("n").over(Window.partitionBy("virtual_slot", "part").orderBy("doc_id", "text_crc32", "size")) - F.col("n")
    base = F.element_at(F.lit(offset), F.col("virtual_slot") + 1) + F.col("before")
    placed = rows.withColumn("inside", inside).join(parts, ["virtual_slot", "part"]).withColumn("first", base + F.col("inside"))
    each = numbered(placed, F.col("n"), "k")
    return each.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), final.column(F.col("virtual_slot")).alias("shard"), (F.col("first") + F.col("k")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "virtual_slot", F.lit(final.version).alias("map_version")), final


def op6_slot_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard(documents(spark, sf_dir), maps=scratch_path(spark, "slot-maps"))[0]


QUERIES = {"op6_slot_sharding": op6_slot_sharding}
ORACLES: dict[str, str] = {}
