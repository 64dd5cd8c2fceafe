"""Sharding by best-fit-decreasing bin packing of indivisible groups.

Documents of one group (by default: of one text) go into one shard of fixed capacity in bytes. Groups sorted by decreasing size enter the
shard with the least room that is enough, found in a balanced tree of (room, shard), or else open a shard. A group beyond the capacity is a shard of
its own, marked by its fill. Groups are packed in parallel parts of about `part_shards` shards' bytes, spread by a hash of the group; shards
left under `full` of the capacity by the parts are then packed as groups themselves, in ever fewer parts, so few shards stay slack.

Result: doc_id, n_bytes, shard, fill (the shard's bytes). Defined results: null and empty texts have size 0, are one group each and go
where there is room; ties in size go by group hash; equal rows are each placed, with their group; null ids keep a row; an empty table gives
an empty one; extra columns are read only when named as group columns, and a null there is a value like any other.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, written

CAPACITY = 32 << 20
PART_SHARDS = 128
FULL = 0.98


class RoomTree:
    """A two-level B-tree of (room, shard): sorted leaves under a sorted index of their largest keys, split in halves when full."""

    LEAF = 512

    def __init__(self):
        self.leaves: list[list[tuple[int, int]]] = []
        self.tops: list[tuple[int, int]] = []

    def put(self, room: int, shard: int) -> None:
        key = (room, shard)
        if not self.leaves:
            self.leaves, self.tops = [[key]], [key]
            return
        k = min(bisect_left(self.tops, key), len(self.leaves) - 1)
        leaf = self.leaves[k]
        insort(leaf, key)
        self.tops[k] = leaf[-1]
        if len(leaf) > self.LEAF:
            half = len(leaf) // 2
            self.leaves[k : k + 1] = [leaf[:half], leaf[half:]]
            self.tops[k : k + 1] = [leaf[half - 1], leaf[-1]]

    def take(self, need: int) -> tuple[int, int] | None:
        """Remove and return the smallest (room, shard) with room >= need."""
        k = bisect_left(self.tops, (need, -1))
        if k == len(self.leaves):
            return None
        leaf = self.leaves[k]
        key = leaf.pop(bisect_left(leaf, (need, -1)))
        if leaf:
            self.tops[k] = leaf[-1]
        else:
            del self.leaves[k], self.tops[k]
        return key


def best_fit_decreasing(sizes: list[int], capacity: int) -> list[int]:
    """Shard of each size, in the order given (the caller sorts them by decreasing size)."""
    tree, shards, out = RoomTree(), 0, []
    for n in sizes:
        got = tree.take(n) if n <= capacity else None
        room, shard = got or (capacity, shards)
        shards += got is None
        out.append(shard)
        if room >= n:
            tree.put(room - n, shard)
    return out


def _packed(items: DataFrame, parts: int, capacity: int, level: int) -> DataFrame:
    """items (key long, key2 long, bytes) -> (key, key2, shard, fill); shard carries level and part."""

    def one(table: pa.Table) -> pa.Table:
        sizes, k1, k2 = table["bytes"].to_numpy(), table["key"].to_numpy(), table["key2"].to_numpy()
        part = table["part"][0].as_py()
        order = np.lexsort((k2, k1, -sizes))
        shard = np.array(best_fit_decreasing(sizes[order].tolist(), capacity), np.int64)
        fill = np.bincount(shard, sizes[order]).astype(np.int64)
        name = (np.int64(level) << 56) + (np.int64(part) << 28) + shard
        return pa.Table.from_arrays([pa.array(k1[order]), pa.array(k2[order]), pa.array(name), pa.array(fill[shard])], ["key", "key2", "shard", "fill"])

    spread = items.withColumn("part", F.pmod(F.xxhash64("key", "key2"), F.lit(parts)).cast("int"))
    map_arrow(items.sparkSession.range(0), lambda x: x, "id long")
    return spread.groupBy("part").applyInArrow(one, "key long, key2 long, shard long, fill long")


def shards(docs: DataFrame, capacity: int = CAPACITY, group_columns: list[str] | None = None, part_shards: int = PART_SHARDS, full: float = FULL) -> DataFrame:
    key = [F.coalesce(F.col(c).cast("string"), F.lit("\0null")) for c in group_columns or ["text"]]
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(*key).alias("key"), F.xxhash64(F.lit(1), *key).alias("key2"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    groups = written(rows.groupBy("key", "key2").agg(F.sum("n_bytes").alias("bytes")))
    total = groups.agg(F.sum("bytes")).first()[0] or 0
    parts = max(1, -(-total // (part_shards * capacity)))
    placed = _packed(groups, parts, capacity, 0)
    level = 0
    while parts > 1:
        level += 1
        placed = written(placed)
        parts = max(1, parts // 64)
        slack = placed.where(F.col("fill") < full * capacity).groupBy("shard").agg(F.first("fill").alias("bytes"))
        merged = written(_packed(slack.select(F.col("shard").alias("key"), F.lit(0).cast("long").alias("key2"), "bytes"), parts, capacity, level))
        merged = merged.select(F.col("key").alias("shard"), F.col("shard").alias("to"), F.col("fill").alias("to_fill"))
        placed = placed.join(merged, "shard", "left").select("key", "key2", F.coalesce("to", "shard").alias("shard"), F.coalesce("to_fill", "fill").alias("fill"))
    return rows.join(placed, ["key", "key2"]).select("doc_id", "n_bytes", "shard", "fill")
