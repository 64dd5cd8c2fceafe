"""The generalised matrix-vector product: a join on the contracted index, a combine, and a grouped reduce."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.codecs import edges_of, slices
from ..iterate import scratch
from ..model import Graph
from ..shipping import ship


CHUNK = 1 << 20  # nodes of a vector file
HELD_CHUNKS = 8  # vector files that a task keeps
PRODUCTS = 1 << 22  # products that a task holds at once


@dataclass(frozen=True)
class Semiring:
    """combine(weight, value), reduce(column), assign(old, new) of a vector entry; zero: what an absent entry means. product and fold are
    combine and reduce over arrays, for tiles; weighted: whether the weight takes part, when the result is a double."""

    combine: Callable[[Column, Column], Column]
    reduce: Callable[[Column], Column]
    assign: Callable[[Column, Column], Column]
    zero: object
    product: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None
    fold: np.ufunc | None = None
    weighted: bool = False


_new = lambda old, new: F.coalesce(new, old)
_value = lambda w, v: v
PLUS_TIMES = Semiring(lambda w, v: w * v, F.sum, _new, 0.0, np.multiply, np.add, True)
OR_AND = Semiring(_value, F.max, lambda old, new: F.greatest(old, new), 0.0, _value, np.maximum)
MIN_PLUS = Semiring(lambda w, v: w + v, F.min, lambda old, new: F.least(old, new), float("inf"), np.add, np.minimum, True)
MIN_LABEL = Semiring(_value, F.min, lambda old, new: F.least(old, new), None, _value, np.minimum)
BIT_OR = Semiring(_value, F.bit_or, lambda old, new: F.coalesce(old, F.lit(0)).bitwiseOR(F.coalesce(new, F.lit(0))), 0, _value, np.bitwise_or)


def mxv(graph: Graph | DataFrame, vector: DataFrame, semiring: Semiring = PLUS_TIMES, transpose: bool = False) -> DataFrame:
    """y = A (x) v, or with transpose A' (x) v. vector: nid, val and optionally qid (several vectors share one pass). Rows are sources."""
    edges = graph.edges() if isinstance(graph, Graph) else graph
    contracted, kept = ("src", "dst") if transpose else ("dst", "src")
    keys = ["qid"] if "qid" in vector.columns else []
    if semiring is OR_AND and not keys:
        hit = edges.join(vector.where("val > 0").select(F.col("nid").alias("_v")), F.col(contracted) == F.col("_v"), "left_semi")
        return hit.select(F.col(kept).alias("nid")).distinct().withColumn("val", F.lit(1.0))
    joined = edges.join(vector.withColumnRenamed("nid", "_v"), F.col(contracted) == F.col("_v"))
    return joined.groupBy(*keys, F.col(kept).alias("nid")).agg(semiring.reduce(semiring.combine(F.col("weight"), F.col("val"))).alias("val"))


def write_vector(vector: DataFrame) -> tuple[DataFrame, str]:
    """vector written in the shared folder in files by ranges of CHUNK nodes, and the folder: how tile tasks find the entries that they need."""
    path = scratch(vector.sparkSession, "vector")
    chunked = vector.withColumn("_chunk", F.floor(F.col("nid") / CHUNK).cast("long")).repartition("_chunk")
    chunked.write.partitionBy("_chunk").parquet(path)
    return vector.sparkSession.read.schema(vector.schema).parquet(path), path


def _reader(path: str, names: list[str]) -> Callable[[int], tuple[np.ndarray, list[np.ndarray]] | None]:
    """A task's access to a written vector: for a chunk, the first entry of each node (and the end) and the columns, sorted by node."""
    held: OrderedDict[int, tuple | None] = OrderedDict()

    def get(chunk: int):
        if chunk in held:
            held.move_to_end(chunk)
            return held[chunk]
        import pyarrow.parquet as pq
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(path)
        folder, got = f"{root}/_chunk={chunk}", None
        if system.get_file_info(folder).type != fs.FileType.NotFound:
            t = pq.read_table(folder, columns=["nid", *names], filesystem=system, partitioning=None)
            t = t.drop_null()
            nid = t["nid"].to_numpy() - chunk * CHUNK
            order = np.argsort(nid, kind="stable")
            got = np.searchsorted(nid[order], np.arange(CHUNK + 1)), [t[c].to_numpy()[order] for c in names]
        held[chunk] = got
        while len(held) > HELD_CHUNKS:
            held.popitem(last=False)
        return got

    return get


def _folded(keys: list[np.ndarray], values: list[np.ndarray], fold: np.ufunc) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Values folded by key."""
    order = np.lexsort(keys)
    keys = [k[order] for k in keys]
    new = np.ones(len(order), bool)
    new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    at = np.flatnonzero(new)
    return [k[at] for k in keys], [fold.reduceat(v[order], at) if len(at) else v[:0] for v in values]


BLOCK_COLUMNS = ["p", "q", "l_p", "l_q", "m", "codec", "payload", "weights"]


def tile_mxv(graph: Graph, vector: DataFrame | tuple[DataFrame, str], semiring: Semiring = PLUS_TIMES, transpose: bool = False, unit: bool = False, columns: tuple[str, ...] = ("val",), batch: bool = False) -> DataFrame:
    """mxv on the store without moving a tile: tasks decode tiles where they read them, look the vector up in its files (see write_vector) and
    fold their products by node, so that only partial results are shuffled. vector: a table, or what write_vector gave of one. unit: all
    weights count 1; columns: several value columns at once; batch: with qid (integers). Null entries are absent."""
    store = graph.store
    if semiring.product is None or semiring.fold is None:
        raise ValueError("a semiring on tiles needs product and fold")
    ship(store.spark)
    table, path = write_vector(vector) if isinstance(vector, DataFrame) else vector
    kinds = dict(table.dtypes)
    keys = ["qid"] if batch else []
    out_kinds = ["double" if semiring.weighted else kinds[c] for c in columns]
    width, width_dst, product, fold = store.manifest["width"], store.manifest["width_dst"], semiring.product, semiring.fold
    names, weighted = [*keys, *columns], semiring.weighted and not unit
    as_type = [{"double": np.float64, "float": np.float32, "int": np.int32}.get(k, np.int64) for k in out_kinds]

    def run(batches):
        entries = _reader(path, names)
        for b in batches:
            for src, dst, w in edges_of(b, width, width_dst, PRODUCTS // 4):
                at, out = (src, dst) if transpose else (dst, src)
                chunk = at // CHUNK
                for c in np.unique(chunk).tolist():
                    found = entries(c)
                    if found is None:
                        continue
                    mine = np.flatnonzero(chunk == c)
                    first, values = found
                    lo = first[at[mine] - c * CHUNK]
                    n = first[at[mine] - c * CHUNK + 1] - lo
                    part = np.cumsum(n) // PRODUCTS
                    cuts = np.concatenate([[0], np.flatnonzero(np.diff(part)) + 1, [len(n)]]).tolist()
                    for a, z in zip(cuts[:-1], cuts[1:]):
                        spots = slices(lo[a:z], n[a:z])
                        if not len(spots):
                            continue
                        ww = np.repeat(w[mine[a:z]] if weighted else np.ones(z - a), n[a:z])
                        group = [np.repeat(out[mine[a:z]], n[a:z]), *(values[k][spots] for k in range(len(keys)))]
                        group, sums = _folded(group, [product(ww, v[spots]) for v in values[len(keys) :]], fold)
                        arrays = [*(pa.array(g.astype(np.int64)) for g in group[1:]), pa.array(group[0]), *(pa.array(x.astype(k)) for x, k in zip(sums, as_type))]
                        yield pa.RecordBatch.from_arrays(arrays, [*keys, "nid", *columns])

    schema = ", ".join([*(f"{k} bigint" for k in keys), "nid bigint", *(f"{c} {k}" for c, k in zip(columns, out_kinds))])
    partial = store.blocks().select(*BLOCK_COLUMNS).mapInArrow(run, schema)
    return partial.groupBy(*keys, "nid").agg(*[semiring.reduce(F.col(c)).alias(c) for c in columns])


def block_mxv(graph: Graph, vector: DataFrame, transpose: bool = False, semiring: Semiring = PLUS_TIMES) -> DataFrame:
    """y = A (x) v on the store's tiles."""
    return tile_mxv(graph, vector.where("val > 0") if semiring is OR_AND else vector, semiring, transpose, batch="qid" in vector.columns)


def profile(graph: Graph) -> DataFrame:
    """(nid, out, into, weight, loops) of every node with an edge: edges out and in, weight of the edges out, self-loops. On a store one pass over the
    tiles, of which only partial counts are shuffled."""
    names = ["out", "into", "weight", "loops"]
    if graph.store is None:
        one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
        loop = F.when(F.col("src") == F.col("dst"), one).otherwise(none)
        ends = F.array(
            F.struct(F.col("src").alias("nid"), one.alias("out"), none.alias("into"), F.col("weight"), loop.alias("loops")),
            F.struct(F.col("dst").alias("nid"), none.alias("out"), one.alias("into"), F.lit(0.0).alias("weight"), none.alias("loops")),
        )
        return graph.edges().select(F.explode(ends).alias("x")).select("x.*").groupBy("nid").agg(*[F.sum(c).alias(c) for c in names])
    store = graph.store
    ship(store.spark)
    width, width_dst = store.manifest["width"], store.manifest["width_dst"]

    def run(batches):
        for b in batches:
            for src, dst, w in edges_of(b, width, width_dst, PRODUCTS // 4):
                one, none = np.ones(len(src), np.int64), np.zeros(len(src), np.int64)
                values = [np.concatenate(x) for x in ((one, none), (none, one), (w, np.zeros(len(w))), ((src == dst).astype(np.int64), none))]
                (nid,), sums = _folded([np.concatenate([src, dst])], values, np.add)
                yield pa.RecordBatch.from_arrays([pa.array(nid), *map(pa.array, sums)], ["nid", *names])

    partial = store.blocks().select(*BLOCK_COLUMNS).mapInArrow(run, "nid bigint, out bigint, into bigint, weight double, loops bigint")
    return partial.groupBy("nid").agg(*[F.sum(c).alias(c) for c in names])
