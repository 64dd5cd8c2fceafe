"""How many nodes each node reaches at each distance, counted or sketched. Weak components that fit one task are searched in whole arrays (64 targets at a
time, or masks of all nodes), without a Spark round a step; larger ones by joins, a round a step."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codecs import slices
from ..iterate import cut, drop, scratch
from ..shipping import ship

#: Nodes and edges of a component that one task searches, and edges of components that it searches together.
MOST_NODES, MOST_EDGES, TOGETHER = 20_000, 1 << 20, 1 << 16


def levels(label: np.ndarray, u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(node, h, c): c nodes are first met h > 0 steps from the node. Edges u -> v, by component."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    n, m = len(nodes), len(u)
    a, b = at[:m], at[m:]
    part = np.zeros(n, label.dtype)
    part[a] = part[b] = label
    by = np.argsort(part, kind="stable")
    ordered = part[by]
    rank = np.empty(n, np.int64)
    rank[by] = np.arange(n) - np.searchsorted(ordered, ordered)
    into = a[np.argsort(b, kind="stable")]
    size = np.bincount(b, minlength=n)
    first = np.cumsum(size) - size
    out = [[], [], []]
    for s in range(int(rank.max()) // 64 + 1 if n else 0):
        active = np.flatnonzero(rank >> 6 == s)
        new = np.zeros(n, np.uint64)
        new[active] = np.uint64(1) << (rank[active] & 63).astype(np.uint64)
        seen, h = new.copy(), 0
        while len(active):
            h += 1
            near = into[slices(first[active], size[active])]
            bits = np.repeat(new[active], size[active])
            new[active] = 0
            np.bitwise_or.at(new, near, bits)
            met = np.unique(near)
            new[met] &= ~seen[met]
            active = met[new[met] != 0]
            seen[active] |= new[active]
            for x, y in zip(out, (active, np.full(len(active), h), np.bitwise_count(new[active]))):
                x.append(y)
    i, h, c = (np.concatenate(x).astype(np.int64) if x else np.zeros(0, np.int64) for x in out)
    return nodes[i], h, c


def _whole(batches: Iterator[pa.RecordBatch], arrays: Callable[[pa.RecordBatch], list[np.ndarray]], together: int) -> Iterator[list[np.ndarray]]:
    """The columns of rows sorted by their first, whole components at a time."""
    held, rows = [], 0
    for batch in batches:
        held.append(arrays(batch))
        rows += batch.num_rows
        if rows >= together:
            columns = [np.concatenate(x) for x in zip(*held)]
            last = int(np.searchsorted(columns[0], columns[0][-1]))  # the last component may go on
            if last:
                yield [x[:last] for x in columns]
            held, rows = [[x[last:] for x in columns]], len(columns[0]) - last
    if rows:
        yield [np.concatenate(x) for x in zip(*held)]


def _search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """levels() over rows (label, u, v) sorted by label."""
    for columns in _whole(batches, lambda b: [x.to_numpy(zero_copy_only=False) for x in b.columns], TOGETHER):
        a, h, c = levels(*columns)
        for k in range(0, len(a), 1 << 18):
            yield pa.RecordBatch.from_arrays([pa.array(a[k : k + (1 << 18)]), pa.array(h[k : k + (1 << 18)].astype(np.int32)), pa.array(c[k : k + (1 << 18)])], names=["a", "h", "c"])


def sketched(u: np.ndarray, v: np.ndarray, bits: np.ndarray, quantile: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(node, radius, ones) by masks ORed along the edges u -> v, a round a step, until none changes. A row with v = u brings the node's masks in bits. ones: lowest
    ones of the node's last masks, from which follows how many nodes it reaches."""
    own = np.flatnonzero(u == v)
    own = own[np.argsort(u[own])]
    nodes, mask = u[own], bits[own]
    inside = (u != v) & np.isin(u, nodes) & np.isin(v, nodes)
    a, b = (np.searchsorted(nodes, x[inside]) for x in (u, v))
    by = np.argsort(b, kind="stable")
    into = a[by]
    size = np.bincount(b, minlength=len(nodes))
    first = np.cumsum(size) - size

    def ones(m: np.ndarray) -> np.ndarray:
        low = ~m & (m + np.uint64(1))  # the lowest bit that is not set
        return np.bitwise_count(low - np.uint64(1)).sum(axis=1, dtype=np.int64)

    near = lambda x: np.power(2.0, x / mask.shape[1]) / 0.77351
    steps = [(np.arange(len(nodes)), 0, ones(mask))]
    active, h = np.arange(len(nodes)), 0
    while len(active):
        h += 1
        to = into[slices(first[active], size[active])]
        got = np.repeat(mask[active], size[active], axis=0)
        order = np.argsort(to, kind="stable")
        to, got = to[order], got[order]
        start = np.flatnonzero(np.diff(to, prepend=-1))
        met = to[start]
        new = mask[met] | (np.bitwise_or.reduceat(got, start, axis=0) if len(start) else got)
        moved = (new != mask[met]).any(axis=1)
        active = met[moved]
        mask[active] = new[moved]
        if len(active):
            steps.append((active, h, ones(mask[active])))
    last = ones(mask)
    radius = np.zeros(len(nodes), np.int32)
    for i, h, s in reversed(steps):  # sizes only grow: the first step that is large enough is written last
        enough = near(s) >= quantile * near(last[i])
        radius[i[enough]] = h
    return nodes, radius, last


def _search_masks(masks: int, quantile: float) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """sketched() over rows (label, u, v, bits) sorted by label; bits: the masks as longs, null for an edge."""

    def arrays(b: pa.RecordBatch) -> list[np.ndarray]:
        bits = np.zeros((b.num_rows, masks), np.uint64)
        held = np.asarray(b.column(3).is_valid())
        if held.any():
            bits[held] = b.column(3).drop_null().flatten().to_numpy().view(np.uint64).reshape(-1, masks)
        return [*(x.to_numpy(zero_copy_only=False) for x in b.columns[:3]), bits]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, u, v, bits in _whole(batches, arrays, TOGETHER):
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in sketched(u, v, bits, quantile)], names=["nid", "radius", "ones"])

    return run


def _rounds(nodes: DataFrame, step: DataFrame) -> DataFrame:
    """(a, h, c), h > 0, by joins: each pair (node, node that it reaches) is written once, in the round that finds it."""
    spark = step.sparkSession
    folder = scratch(spark, "reached")
    pairs = "a bigint, b bigint, h int"
    nodes.select(F.col("nid").alias("a"), F.col("nid").alias("b"), F.lit(0).alias("h")).write.parquet(f"{folder}/0")
    h = 0
    while True:
        seen, frontier = (spark.read.schema(pairs).parquet(f"{folder}/{x}") for x in ("*", h))
        h += 1
        new = frontier.join(step, F.col("b") == F.col("u")).select("a", F.col("v").alias("b")).distinct().join(seen.select("a", "b"), ["a", "b"], "left_anti")
        new.withColumn("h", F.lit(h)).write.parquet(f"{folder}/{h}")
        if spark.read.schema(pairs).parquet(f"{folder}/{h}").isEmpty():
            break
    out = cut(spark.read.schema(pairs).parquet(f"{folder}/*").where("h > 0").groupBy("a", "h").agg(F.count("*").alias("c")))
    drop(spark, folder)
    return out


def components(step: DataFrame, most_nodes: int, most_edges: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(nid, label), (label, u, v) and the labels of weak components too large for a task. Written."""
    from .global_queries import star_components

    ship(step.sparkSession)
    label = cut(star_components(step.select(F.col("u").alias("src"), F.col("v").alias("dst"))))
    marked = cut(step.join(label, F.col("u") == F.col("nid")).select("label", "u", "v"))
    large = label.groupBy("label").agg(F.count("*").alias("n")).join(marked.groupBy("label").agg(F.count("*").alias("m")), "label").where((F.col("n") > most_nodes) | (F.col("m") > most_edges)).select("label")
    return label, marked, cut(large)


def counts(nodes: DataFrame, step: DataFrame, most_nodes: int = MOST_NODES, most_edges: int = MOST_EDGES) -> DataFrame:
    """(a, h, c): c nodes are h steps from a, for each a of nodes (nid), itself at h = 0. step: distinct (u, v) without loops. Written."""
    nodes = cut(nodes.select(F.col("nid").cast("long").alias("nid")).distinct())
    _, marked, large = components(step, most_nodes, most_edges)
    small = marked.join(large, "label", "left_anti").repartition("label").sortWithinPartitions("label")
    found = small.mapInArrow(_search, "a bigint, h int, c bigint").groupBy("a", "h").agg(F.sum("c").alias("c"))
    found = found.join(nodes, F.col("a") == F.col("nid"), "left_semi")
    own = nodes.select(F.col("nid").alias("a"), F.lit(0).alias("h"), F.lit(1).cast("long").alias("c"))
    every = own.union(found)
    if not large.isEmpty():
        rest = cut(marked.join(large, "label", "left_semi").select("u", "v"))
        every = every.union(_rounds(nodes.join(rest, F.col("nid") == F.col("u"), "left_semi"), rest))
    return cut(every)


def sketch(state: DataFrame, step: DataFrame, quantile: float, rest: Callable[[DataFrame, DataFrame], DataFrame], most_nodes: int = MOST_NODES, most_edges: int = MOST_EDGES >> 3) -> DataFrame:
    """(nid, radius, reach) of all nodes of state (nid and masks) over step (u, v), distinct and without loops. rest does the same for the nodes and
    edges of components that are too large for a task, where each edge carries a node's masks."""
    names = [c for c in state.columns if c != "nid"]
    label, marked, large = components(step, most_nodes, most_edges)
    held = cut(state.join(label, "nid", "left").withColumn("label", F.coalesce("label", "nid")))  # a node without edges stands for itself
    rows = held.select("label", F.col("nid").alias("u"), F.col("nid").alias("v"), F.array(*names).alias("bits"))
    rows = rows.union(marked.select("label", "u", "v", F.lit(None).cast("array<bigint>"))).join(large, "label", "left_anti")
    small = rows.repartition("label").sortWithinPartitions("label").mapInArrow(_search_masks(len(names), quantile), "nid bigint, radius int, ones bigint")
    small = small.select("nid", "radius", (F.pow(F.lit(2.0), F.col("ones") / len(names)) / 0.77351).alias("reach"))
    if large.isEmpty():
        return small
    return small.union(rest(cut(held.join(large, "label", "left_semi").select("nid", *names)), cut(marked.join(large, "label", "left_semi").select("u", "v"))))
