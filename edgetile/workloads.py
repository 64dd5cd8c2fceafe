"""The experiment workloads on the given tables: storage, indexing, global and targeted times, scaling. Reports of measured values."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .iterate import cut, scratch
from .model import Graph
from .operators import blocks, cost, order, semiring
from .operators import global_queries as gq
from .operators import targeted as t
from .plans import select
from .sources import graphs, store, synth

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SCHEMES = ["RAW", "NNB", "NCB", "CCB"]


def query(f):
    QUERIES[f.__name__] = f
    return f


def timed(df: DataFrame) -> float:
    start = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - start


def seconds(make: Callable[[], DataFrame]) -> float:
    start = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - start


POWER = 5  # of the Kronecker graph beside the tables' graphs


def inputs(spark: SparkSession, d: str) -> dict[str, tuple[DataFrame, DataFrame | None, str, int]]:
    """name -> (edges, edges of the clustered schemes if others, ordering, block width)."""
    return {
        "web_links": (cut(graphs.web_links_text(spark, d).withColumn("weight", F.lit(1.0))), None, "lexicographic", 256),
        "user_flow": (cut(graphs.user_flow(spark, d)), None, "shingle", 64),
        "supply": (cut(graphs.supply(spark, d)), None, "shingle", 1024),
        "part_supp": (cut(graphs.part_supp(spark, d)), None, "shingle", 1024),
        "doc_share": (cut(graphs.doc_share(spark, d)), None, "shingle", 256),
        "random": (cut(synth.uniform(spark, 3**POWER, 7**POWER)), cut(synth.kron(spark, POWER)), "identity", 81),
    }


def union(rows: list[DataFrame]) -> DataFrame:
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


@query
def w1_storage(spark: SparkSession, d: str) -> DataFrame:
    """Bytes on disk of six graphs under the four schemes, gamma code. Weights are stored where a graph has them, in RAW too."""
    rows = []
    for name, (e, clustered, ordering, width) in inputs(spark, d).items():
        built = {s: g for s, _, g, _ in store.builds(e, [(s, None) for s in SCHEMES], width, 4, ordering, clustered)}
        rows.append(cut(cost.storage_report(built)).withColumn("graph", F.lit(name)))
    r = union(rows)
    return r.select("graph", "scheme", "blocks", "edges", "payload_bytes", "weight_bytes", "meta_bytes", "file_bytes", F.round("raw_ratio", 4).alias("raw_ratio"), F.round(8 * F.col("payload_bytes") / F.col("edges"), 4).alias("payload_bits_per_edge"), F.round(8 * F.col("file_bytes") / F.col("edges"), 4).alias("bits_per_edge"))


@query
def w1_large(spark: SparkSession, d: str) -> DataFrame:
    """The pair of generated graphs two powers larger (7^7 edges), where footers weigh little: bytes on disk under the four schemes."""
    e, clustered = cut(synth.uniform(spark, 3**7, 7**7)), cut(synth.kron(spark, 7))
    built = {s: store.build(e, s, width=729, ordering="identity", clustered=clustered, files=4)[0] for s in SCHEMES}
    r = cost.storage_report(built)
    return r.select("scheme", "blocks", "edges", "payload_bytes", "meta_bytes", "file_bytes", F.round("raw_ratio", 4).alias("raw_ratio"), F.round(8 * F.col("file_bytes") / F.col("edges"), 4).alias("bits_per_edge"))


@query
def w1_codecs(spark: SparkSession, d: str) -> DataFrame:
    """Zip against gamma and raw on the clustered graphs."""
    rows = []
    for name, (e, clustered, ordering, width) in inputs(spark, d).items():
        for _, codec, g, _ in store.builds(e, [("CCB", codec) for codec in ("raw", "zip", "gamma", "auto")], width, 4, ordering, clustered):
            rows.append(cost.stored(g).select(F.lit(name).alias("graph"), F.lit(codec).alias("codec"), "blocks", "edges", "payload_bytes", "bits"))
    return union(rows)


@query
def w2_density(spark: SparkSession, d: str) -> DataFrame:
    """Bits an edge as the density of uniform graphs rises."""
    rows = []
    for share in (0.01, 0.03, 0.1, 0.3, 0.5):
        tiles = blocks.tile(synth.bernoulli(spark, 243, share), 243, 27)
        rows.append(cost.estimates(tiles).select(F.lit(share).alias("density"), "edges", F.round("gamma_bits_per_edge", 4).alias("gamma_bits_per_edge"), F.round(F.col("entropy_bits") / F.col("edges"), 4).alias("entropy_bits_per_edge"), F.round(F.col("raw_bits") / F.col("edges"), 4).alias("raw_bits_per_edge")))
    return union(rows)


@query
def w3_structure(spark: SparkSession, d: str) -> DataFrame:
    """Kronecker against its permutation and a uniform graph of the same size."""
    k = cut(synth.kron(spark, 5))
    permuted = order.relabel(k, cut(order.shuffled(k)))
    rows = []
    for name, e in (("kron", k), ("kron_permuted", permuted), ("uniform", synth.uniform(spark, 243, 7**5))):
        rows.append(cost.estimates(blocks.tile(e, 243, 27)).select(F.lit(name).alias("graph"), "blocks", "edges", "gamma_bits", F.round("entropy_bits", 3).alias("entropy_bits"), "raw_bits"))
    return union(rows)


def prefixes(edges: DataFrame, shares: tuple[float, ...]) -> list[tuple[DataFrame, int]]:
    """(edges with dense ids, nodes) of prefixes by hash, in 256ths, each with its own nodes in the order of their ids. An edge is hashed once, and the
    nodes of all prefixes are found in one reading: a node is in those that have its edge of the lowest hash."""
    whole = cut(edges.withColumn("at", synth.md5_int("prefix", F.col("src"), F.col("dst"), digits=2)))
    nodes = cut(whole.select(F.explode(F.array("src", "dst")).alias("ext"), "at").groupBy("ext").agg(F.min("at").alias("at")))
    out = []
    for share in shares:
        near = F.col("at") < int(share * 16**2)
        ids = cut(order.identity(whole, nodes.where(near).select("ext")))
        out.append((cut(order.relabel(whole.where(near), ids.hint("shuffle_hash"))), max(1, ids.count())))
    return out


@query
def w4_indexing(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of indexing by edges for both generators and prefixes of the supply graph, under the schemes of the paper's figure and zip, with the linear fit of each."""
    points = []
    loads = []
    for k in (4, 5, 6, 7):
        n, m = 3**k, 7**k
        loads += [("kron", cut(synth.kron(spark, k)), n, 3 ** max(2, k - 2)), ("uniform", cut(synth.bernoulli(spark, n, m / n**2)), n, 3 ** max(2, k - 2))]
    loads += [("supply", e, n, 1024) for e, n in prefixes(graphs.supply(spark, d), (0.25, 0.5, 1.0))]
    for name, e, n, width in loads:
        m = e.count()
        for codec in ("raw", "gamma", "zip"):
            start = time.time()
            store.write(e, scratch(spark, "index"), n, width, codec, files=9, m=m)
            points.append((name, codec, m, time.time() - start))
    df = spark.createDataFrame(points, "graph string, codec string, edges bigint, seconds double")
    fit = df.groupBy("graph", "codec").agg(F.regr_slope("seconds", "edges").alias("slope"), F.regr_r2("seconds", "edges").alias("r2"))
    raw = df.where("codec = 'raw'").select("graph", "edges", F.col("seconds").alias("raw_seconds"))
    return df.join(fit, ["graph", "codec"]).join(raw, ["graph", "edges"]).withColumn("over_raw_codec", F.col("raw_seconds") / F.col("seconds")).drop("raw_seconds")


@query
def w5_pagerank(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of PageRank (3 rounds) on raw text and on tiles, built before, for all inputs; and the bytes of blocks that a round decodes."""
    points = []
    for name, (e, clustered, ordering, width) in inputs(spark, d).items():
        for s, _, g, _ in store.builds(e, [(s, None) for s in SCHEMES], width, 4, ordering, clustered):
            size = cost.stored(g).first()
            points.append((name, s, size["payload_bytes"], size["file_bytes"], seconds(lambda g=g: gq.pagerank(g, max_iter=3))))
    df = spark.createDataFrame(points, "graph string, scheme string, round_bytes bigint, file_bytes bigint, seconds double")
    raw = df.where("scheme = 'RAW'").select("graph", F.col("seconds").alias("raw_seconds"))
    return df.join(raw, "graph").withColumn("speed_up", F.col("raw_seconds") / F.col("seconds")).drop("raw_seconds")


@query
def w6_task_scaling(spark: SparkSession, d: str) -> DataFrame:
    """Machine scaling: seconds of one PageRank round over a Kronecker graph (7^7 edges) whose store is read in 1, 2, 4 or 8 tasks at once, over
    the seconds in 1. The session's cores stay as they are; bench.py --scaling starts a session for each number."""
    k = 7
    s = store.write(cut(synth.kron(spark, k)), scratch(spark, "scale"), 3**k, 81, files=64)
    points = []
    blocks_ = s.blocks()
    size = store.disk_bytes(spark, f"{s.path}/tiles")
    ones = spark.range(3**k).select(F.col("id").alias("nid"), F.lit(1.0).alias("val"))
    vector = semiring.write_vector(ones)
    for tasks in (1, 2, 4, 8):

        class Limited(store.Store):
            def blocks(self, *a, tasks=tasks, **kw):
                return blocks_.coalesce(tasks)

        g = Graph(None, 3**k, None, Limited(spark, s.path, s.manifest))
        took = min(seconds(lambda g=g: semiring.tile_mxv(g, vector, semiring.PLUS_TIMES, True)) for _ in range(2))
        points.append((tasks, 7**k, size, took))
    df = spark.createDataFrame(points, "tasks int, edges bigint, bytes bigint, seconds double")
    one = df.where("tasks = 1").select(F.col("seconds").alias("one"))
    return df.crossJoin(F.broadcast(one)).withColumn("speed_up", F.col("one") / F.col("seconds")).drop("one")  # one row


@query
def w7_edge_scaling(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of one PageRank round over growing Kronecker graphs on this session's cores. bench.py --scaling repeats it on 1, 2 and 4."""
    points = []
    for k in (4, 5, 6, 7):
        e = cut(synth.kron(spark, k))
        s = store.write(e, scratch(spark, "scale"), 3**k, 3 ** max(2, k - 2), files=9)
        points.append((k, 7**k, seconds(lambda s=s, k=k: gq.pagerank(Graph(None, 3**k, None, s), max_iter=1))))
    return spark.createDataFrame(points, "power int, edges bigint, seconds double")


class Counted(Graph):
    """A graph that notes which files the steps of its queries select, from a listing of the store and the manifest."""

    def edges(self, kind: str = "global", nodes: list[int] | None = None, places: dict | None = None) -> DataFrame:
        if self.store is None:
            self.trace += self.table.inputFiles()
        else:
            every = kind == "global" or nodes is None and places is None or not self.selection
            grids = set(select.grids(self.store.manifest, "global" if every else kind, nodes, places))
            self.trace += [f for f, at in self.store.listing() if at in grids]
        return super().edges(kind, nodes, places)


TARGETED = (("1-step", lambda g, v: t.neighbors(g, v, "both")), ("2-step", lambda g, v: t.k_neighbors(g, v, 2, "both")), ("egonet", lambda g, v: t.egonet(g, v)))


def _targeted(spark: SparkSession, e: DataFrame, ordering: str, width: int, nodes: int = 10) -> DataFrame:
    """Mean files (of all steps, each once) and seconds of targeted queries over `nodes` nodes drawn by hash. Stores are built before."""
    points = []
    for s, _, g, m in store.builds(e, [(s, None) for s in (*SCHEMES, "CCB+GS")], width, 9, ordering):
        ids = [r[0] for r in m.orderBy(F.md5(F.col("ext").cast("string"))).limit(nodes).select("nid").collect()]
        for name, run in TARGETED:
            files = took = 0.0
            for v in ids:
                watched = Counted(g.table, g.n, g.node_table, g.store, g.selection, [])
                took += seconds(lambda v=v, run=run, g=watched: run(g, v))
                files += len(set(watched.trace))
            points.append((s, name, files / len(ids), took / len(ids)))
    df = spark.createDataFrame(points, "scheme string, query string, files double, seconds double")
    raw = df.where("scheme = 'RAW'").select("query", F.col("seconds").alias("raw_seconds"))
    return df.join(raw, "query").withColumn("speed_up", F.col("raw_seconds") / F.col("seconds")).drop("raw_seconds")


@query
def w8_targeted_flow(spark: SparkSession, d: str) -> DataFrame:
    """Mean seconds and files of targeted queries on the flow graph under all schemes."""
    return _targeted(spark, cut(graphs.user_flow(spark, d)), "shingle", 16)


@query
def w8_targeted_supply(spark: SparkSession, d: str) -> DataFrame:
    """The same on the supply graph."""
    return _targeted(spark, cut(graphs.supply(spark, d)), "shingle", 512)


@query
def w9_targeted_web(spark: SparkSession, d: str) -> DataFrame:
    """The same on the web graph."""
    return _targeted(spark, cut(graphs.web_links_text(spark, d).withColumn("weight", F.lit(1.0))), "lexicographic", 64)


@query
def w10_worked_matrix(spark: SparkSession, d: str) -> DataFrame:
    """The 3 x 3 example: bits by each measure."""
    e = spark.createDataFrame([(0, 0), (1, 0), (2, 1), (2, 2)], "src bigint, dst bigint").withColumn("weight", F.lit(1.0))
    return cost.per_block(blocks.tile(e, 3, 3)).select("m", "raw_bits", F.round("raw_bits_real", 2).alias("raw_bits_real"), F.round("entropy_bits", 2).alias("entropy_bits"), "gamma_bits", "gamma_bits_paper")


@query
def w11_grids(spark: SparkSession, d: str) -> DataFrame:
    """Grids of 6 x 6 blocks in 2 x 2 grids that each kind of query on a node of the second block selects."""
    m = {"width": 10, "width_dst": 10, "rows_per_grid": 2, "cols_per_grid": 2, "grid_rows": 3, "grid_cols": 3}
    rows = [(kind, [f"G{3 * r + c + 1}" for r, c in select.grids(m, kind, [15])]) for kind in ("in", "out", "both", "global")]
    return spark.createDataFrame(rows, "kind string, grids array<string>")


@query
def w12_cliques(spark: SparkSession, d: str) -> DataFrame:
    """Two cliques and a bridge, nodes grouped by clique or interleaved."""
    pairs = [(a, b) for s in (0, 4) for a in range(s, s + 4) for b in range(s, s + 4) if a != b] + [(3, 4)]
    rows = []
    for name, place in (("grouped", lambda v: v), ("interleaved", lambda v: v // 2 + v % 2 * 4)):
        e = spark.createDataFrame([(place(a), place(b)) for a, b in pairs], "src bigint, dst bigint").withColumn("weight", F.lit(1.0))
        rows.append(cost.estimates(blocks.tile(e, 8, 4)).select(F.lit(name).alias("order"), "blocks", "edges", "gamma_bits", F.round("entropy_bits", 3).alias("entropy_bits"), "raw_bits"))
    return union(rows)


@query
def codec_seconds(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of encoding and of decoding with each codec."""
    e = cut(synth.kron(spark, 6))
    points = []
    for codec in ("raw", "zip", "gamma"):
        start = time.time()
        s = store.write(e, scratch(spark, "cpu"), 729, 81, codec, files=9)
        wrote = time.time() - start
        points.append((codec, wrote, timed(s.edges())))
    return spark.createDataFrame(points, "codec string, encode_seconds double, decode_seconds double")
