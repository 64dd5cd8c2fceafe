"""Near-duplicate embeddings: sign bits of random hyperplanes in several tables, exact cosine check, connected components.

Vectors meet where all bits of one table agree; the number of bits follows the number of vectors, so that buckets of unrelated
vectors stay small, and the number of tables follows from the bits and the recall wanted at the threshold. Pairs of a bucket pass a
filter on 128 further sign bits, and what is left is checked by the cosine of the whole vectors. Equal vectors are one before the search.

Result: vec_id, component (its smallest vec_id), keep (vec_id is the component's). Defined results: null ids have no row; null, empty,
zero or non-finite vectors and null elements match nothing and stay alone; vectors of different length never match; an id with several
rows joins all that they match; an empty table gives an empty one; extra columns are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, written
from .components import components

THRESHOLD = 0.95
RECALL = 0.98
BUCKET = 16


def planes(dim: int, count: int) -> np.ndarray:
    """Random hyperplanes, a fixed function of their number and dimension."""
    return np.random.default_rng(7919 * dim).standard_normal((count, dim)).astype(np.float32).T


def sizes(rows: int, threshold: float, recall: float, bucket: int = BUCKET) -> tuple[int, int]:
    """(bits a table, tables)."""
    bits = max(6, math.ceil(math.log2(max(rows, 2) / bucket)))
    agree = (1 - math.acos(threshold) / math.pi) ** bits
    return bits, max(1, math.ceil(math.log(1 - recall) / math.log(1 - agree)))


def near_dedup(table: DataFrame, threshold: float = THRESHOLD, recall: float = RECALL, id_column: str = "vec_id", vector: str = "embedding") -> DataFrame:
    ok = (F.size(vector) > 0) & ~F.exists(vector, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf"))) & F.exists(vector, lambda v: v != 0)
    rows = table.where(F.col(id_column).isNotNull()).select(F.col(id_column).cast("long").alias("id"), F.col(vector).cast("array<float>").alias("v"), F.coalesce(ok, F.lit(False)).alias("ok"))
    good = rows.where("ok").withColumn("k", F.md5(F.to_json(F.struct("v"))))
    # equal vectors: one node, the smallest id, with an edge to each copy
    firsts = written(good.groupBy("k").agg(F.min("id").alias("id"), F.min("v").alias("v")))
    copies = good.join(firsts.select("k", F.col("id").alias("o")), "k").where("id <> o").select(F.col("id").alias("a"), F.col("o").alias("b"))
    bits, tables = sizes(firsts.count(), threshold, recall)

    def sign(batches):
        cache: dict[int, np.ndarray] = {}
        for b in batches:
            ends = b.column(2).offsets.to_numpy()
            flat = b.column(2).values.to_numpy()
            dims = np.diff(ends)
            for dim in np.unique(dims):
                at = np.flatnonzero(dims == dim)
                x = np.stack([flat[ends[i] : ends[i + 1]] for i in at]).astype(np.float64)
                if dim not in cache:
                    cache[dim] = planes(int(dim), bits * tables + 128)
                s = (x @ cache[dim]) > 0
                sketch = np.packbits(s[:, -128:], axis=1).view(np.int64)
                keys = s[:, : bits * tables].reshape(len(at), tables, bits) @ (1 << np.arange(bits, dtype=np.int64))
                keys = ((np.int64(dim) * tables + np.arange(tables)) << 40) + keys
                r = np.repeat(at, tables)
                q = np.repeat(np.arange(len(at)), tables)
                yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), b.column(0).take(pa.array(r)), b.column(1).take(pa.array(r)), pa.array(sketch[q, 0]), pa.array(sketch[q, 1])], ["key", "k", "id", "s1", "s2"])

    marked = map_arrow(firsts.select("k", "id", "v"), sign, "key long, k string, id long, s1 long, s2 long")
    differ = math.acos(threshold) / math.pi
    most = math.floor(128 * differ + 4 * math.sqrt(128 * differ * (1 - differ)))
    met = marked.alias("l").join(marked.alias("r"), F.col("l.key") == F.col("r.key")).where((F.col("l.k") < F.col("r.k")) & (F.bit_count(F.expr("l.s1 ^ r.s1")) + F.bit_count(F.expr("l.s2 ^ r.s2")) <= most))
    pairs = met.select(F.col("l.k").alias("ka"), F.col("r.k").alias("kb")).distinct()
    va = firsts.select(F.col("k").alias("ka"), F.col("id").alias("a"), F.col("v").alias("va"))
    vb = firsts.select(F.col("k").alias("kb"), F.col("id").alias("b"), F.col("v").alias("vb"))

    def cosine(batches):
        for b in batches:
            n = b.num_rows
            ea, eb = b.column(2).offsets.to_numpy(), b.column(3).offsets.to_numpy()
            fa, fb = b.column(2).values.to_numpy().astype(np.float64), b.column(3).values.to_numpy().astype(np.float64)
            c = np.empty(n)
            for i in range(n):
                x, y = fa[ea[i] : ea[i + 1]], fb[eb[i] : eb[i + 1]]
                c[i] = x @ y / math.sqrt((x @ x) * (y @ y))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(c)], ["a", "b", "c"])

    both = pairs.join(va, "ka").join(vb, "kb").select("a", "b", "va", "vb")
    edges = map_arrow(both, cosine, "a long, b long, c double").where(F.col("c") >= threshold).select("a", "b").union(copies)
    linked = components(edges)
    ids = rows.select(F.col("id").alias("vec_id")).distinct()
    found = ids.join(linked, F.col("vec_id") == F.col("node"), "left").select("vec_id", F.coalesce("component", "vec_id").alias("component"))
    return found.withColumn("keep", F.col("vec_id") == F.col("component"))
