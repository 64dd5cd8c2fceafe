"""Conflict-constrained best-fit packing of documents into sequences of a fixed length.

A document's length is its number of white-space separated words. A document longer than the capacity is cut into full pieces, each a bin of
its own, and a rest. Rests are packed by decreasing length: each goes into the open bin with the least room that is enough and that
holds neither its source nor its duplicate cluster, or else opens a bin. Bins are kept by residual; each carries one bitmap of the
sources and repeated clusters in it, and a tree over the residuals holds the intersection of the bitmaps below, so the successor search
passes over ranges in which every bin conflicts and goes on until it meets the tightest compatible bin.

Bins are packed in groups of about `group_rows` rests, which a hash of doc_id and text spreads evenly; only ids, lengths and two keys are moved.

Result: doc_id, piece, first_word, n_words, bin, fill: words [first_word, first_word + n_words) of the document are in that bin; fill is the
words of the bin in all. Defined results: null, empty and blank texts have no piece. A null source conflicts with nothing, and a cluster
is the normalised text (lower case, single spaces) unless a cluster column is named, where null conflicts with nothing. Ties in length go by
doc_id, null last, then text hash. Equal rows are packed separately and, being of one cluster, into different bins.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import P, map_arrow, partitions_for, text_hash

CAPACITY = 1024
GROUP_ROWS = 60_000


class Residuals:
    """Open bins by residual room. One leaf a residual; a node holds the AND of the bitmaps of the bins below (-1: none)."""

    def __init__(self, capacity: int):
        self.size = 1 << capacity.bit_length()
        self.meet = [-1] * (2 * self.size)
        self.bins: list[dict[int, list[int]]] = [{} for _ in range(capacity + 1)]

    def _climb(self, room: int) -> None:
        x = -1
        for bitmap in self.bins[room]:
            x &= bitmap
        k = self.size + room
        meet = self.meet
        meet[k] = x
        while k > 1:
            k >>= 1
            y = meet[2 * k] & meet[2 * k + 1]
            if meet[k] == y:
                break
            meet[k] = y

    def put(self, room: int, bitmap: int, number: int) -> None:
        heap = self.bins[room].setdefault(bitmap, [])
        heapq.heappush(heap, number)
        if len(heap) == 1:
            self._climb(room)

    def take(self, need: int, mask: int) -> tuple[int, int, int] | None:
        """Remove and return (room, bitmap, number) of the tightest bin with room >= need and no bit of mask; the lowest number of equals."""
        k, meet = self.size + need, self.meet
        floor = need
        while True:
            # successor leaf at or after `floor` where some bit of mask is absent from a bin
            k = self.size + floor
            while not self._open(meet[k], mask):
                while k & 1:  # a right child: go up
                    k >>= 1
                    if k == 0:
                        return None
                if k == 0:
                    return None
                k += 1
                if k & (k - 1) == 0:
                    return None
            while k < self.size:
                k = 2 * k if self._open(meet[2 * k], mask) else 2 * k + 1
            room = k - self.size
            best = None
            for bitmap, heap in self.bins[room].items():
                if not bitmap & mask and (best is None or heap[0] < best[1]):
                    best = bitmap, heap[0]
            if best:
                bitmap, number = best
                heap = self.bins[room][bitmap]
                heapq.heappop(heap)
                if not heap:
                    del self.bins[room][bitmap]
                    self._climb(room)
                return room, bitmap, number
            floor = room + 1  # each bin here conflicts in one bit or another: search on
            if floor >= self.size:
                return None

    @staticmethod
    def _open(meet: int, mask: int) -> bool:
        return meet != -1 and (meet & mask) != mask if mask else meet != -1


def pack(lengths: list[int], masks: list[int], capacity: int) -> list[int]:
    """Bin number of every item, in the order given (the caller sorts). A mask has the item's bits."""
    open_bins = Residuals(capacity)
    result, count = [], 0
    for n, mask in zip(lengths, masks):
        got = open_bins.take(n, mask)
        if got is None:
            room, bitmap, number, count = capacity, 0, count, count + 1
        else:
            room, bitmap, number = got
        result.append(number)
        if room > n:
            open_bins.put(room - n, bitmap | mask, number)
    return result


def bits(sources: list, clusters: list) -> list[int]:
    """A bitmap for each item: one bit a source, one a cluster that occurs more than once."""
    at: dict = {}
    seen: dict = {}
    for c in clusters:
        if c is not None:
            seen[c] = seen.get(c, 0) + 1
    out = []
    for s, c in zip(sources, clusters):
        mask = 0
        if s is not None:
            mask |= 1 << at.setdefault(("s", s), len(at))
        if c is not None and seen[c] > 1:
            mask |= 1 << at.setdefault(("c", c), len(at))
        out.append(mask)
    return out


def best_fit(docs: DataFrame, capacity: int = CAPACITY, group_rows: int = GROUP_ROWS, cluster: str | None = None, source: str = "source") -> DataFrame:
    spark = docs.sparkSession
    groups = partitions_for(docs.count(), group_rows)
    norm = F.trim(F.regexp_replace(F.lower("text"), "\\s+", " "))
    view = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), text_hash().alias("th"), F.regexp_count("text", F.lit("\\S+")).alias("n"), F.xxhash64(F.col(source)).alias("sh"), F.col(source).isNull().alias("sn"),
        (F.col(cluster) if cluster else norm).isNull().alias("cn"), F.xxhash64(F.col(cluster) if cluster else norm).alias("c"),
    )
    view = view.where("n > 0").withColumn(P + "g", F.pmod(F.xxhash64("doc_id", "th"), F.lit(groups)).cast("int"))

    def one(table: pa.Table) -> pa.Table:
        ids, ths, ns = table["doc_id"].to_numpy(zero_copy_only=False), table["th"].to_numpy(), table["n"].to_numpy()
        null = np.asarray(table["doc_id"].is_null())
        ids = np.where(null, 0, np.nan_to_num(ids.astype(np.float64)) if ids.dtype.kind == "f" else ids)
        ids = table["doc_id"].fill_null(0).to_numpy()
        group = table[P + "g"][0].as_py()
        rest = ns % capacity
        order = np.lexsort((ths, ids, null, -rest))
        order = order[rest[order] > 0]
        take = pa.array(order)
        sources = [None if x else s for s, x in zip(table["sh"].take(take).to_pylist(), table["sn"].take(take).to_pylist())]
        clusters = [None if x else c for c, x in zip(table["c"].take(take).to_pylist(), table["cn"].take(take).to_pylist())]
        number = np.array(pack(rest[order].tolist(), bits(sources, clusters), capacity), np.int64)
        fill = np.bincount(number, rest[order]).astype(np.int64) if len(number) else np.zeros(0, np.int64)
        full = ns // capacity
        row = np.repeat(np.arange(len(ns)), full)
        piece = np.arange(len(row)) - np.repeat(np.cumsum(full) - full, full)
        rows, pieces = np.concatenate([row, order]), np.concatenate([piece, full[order]])
        words = np.concatenate([np.full(len(row), capacity), rest[order]])
        bins = np.concatenate([len(fill) + np.arange(len(row)), number])
        fills = np.concatenate([np.full(len(row), capacity), fill[number] if len(number) else number])
        out = [table["doc_id"].take(pa.array(rows)).combine_chunks(), pa.array(pieces, pa.int32()), pa.array(pieces * capacity, pa.int64()), pa.array(words, pa.int32()), pa.array((np.int64(group) << 32) + bins), pa.array(fills, pa.int32())]
        return pa.Table.from_arrays(out, ["doc_id", "piece", "first_word", "n_words", "bin", "fill"])

    map_arrow(spark.range(0), lambda x: x, "id long")  # the package is on the workers' path from here on
    return view.groupBy(P + "g").applyInArrow(one, "doc_id long, piece int, first_word long, n_words int, bin long, fill int")
