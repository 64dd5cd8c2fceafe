"""The tile store: block rows in a grid-partitioned Parquet table, with a manifest; and the raw edge file as the plain baseline."""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import codecs
from ..iterate import cut, drop, scratch, tasks_for
from ..model import Graph
from ..operators import order
from ..plans import select

#: (clustered order, codec, placement, grid selection); None: the plain edge file
SCHEMES = {"RAW": None, "NNB": (False, "raw", "grid", False), "NCB": (False, "gamma", "grid", False), "CCB": (True, "gamma", "grid", False), "CCB+GS": (True, "gamma", "grid", True)}


class Store:
    def __init__(self, spark: SparkSession, path: str, manifest: dict):
        self.spark, self.path, self.manifest = spark, path, manifest

    def blocks(self, kind: str = "global", nodes: list[int] | None = None, places: dict | None = None) -> DataFrame:
        """Block rows of the grids that a query of this kind needs, over listed nodes or over places (see select.places)."""
        df = self.spark.read.schema(codecs.BLOCK).parquet(f"{self.path}/tiles")
        if kind != "global" and (nodes is not None or places is not None):
            grids, rows = select.predicate(self.manifest, kind, nodes, places)
            df = df.where(grids)
            df = df if rows is None else df.where(rows)
        return df

    def edges(self, kind: str = "global", nodes: list[int] | None = None, places: dict | None = None) -> DataFrame:
        """Edges of the selected blocks; with listed nodes only those that the query can use, filtered where they are decoded."""
        only = (kind, nodes) if kind != "global" and nodes is not None else None
        return codecs.decode(self.blocks(kind, nodes, places), self.manifest["width"], self.manifest["width_dst"], only)

    def listing(self) -> list[tuple[str, tuple[int, int]]]:
        """(file, (gr, gc)) of the tile files."""
        at = re.compile(r"gr=(\d+)/gc=(\d+)/")
        return [(f, (int(m[1]), int(m[2]))) for f in self.spark.read.schema(codecs.BLOCK).parquet(f"{self.path}/tiles").inputFiles() if (m := at.search(f))]

    def files(self, kind: str = "global", nodes: list[int] | None = None) -> DataFrame:
        """(file, blocks, bytes) that a query reads."""
        size = F.length("payload") + F.coalesce(F.length("weights"), F.lit(0))
        df = self.spark.read.schema(codecs.BLOCK).parquet(f"{self.path}/tiles")
        if kind != "global" and nodes is not None:
            df = df.where(select.predicate(self.manifest, kind, nodes)[0])
        return df.groupBy(F.input_file_name().alias("file")).agg(F.count("*").alias("blocks"), F.sum(size).alias("bytes"))


GRID_BYTES = 256 << 20
#: Payload and weights are compressed by the codecs: pages aren't again, and no dictionary stores equal blocks of a file once, which
#: would make a self-similar graph look smaller than its code.
PARQUET = {"compression": "none", "parquet.enable.dictionary#payload": "false", "parquet.enable.dictionary#weights": "false"}


def write(edges: DataFrame, path: str, n: int, width: int = 1 << 16, codec: str = "gamma", place: str = "grid", files: int | None = None, width_dst: int | None = None, max_edges_per_tile: int = codecs.MOST_EDGES, max_records_per_file: int = 0, extra: dict | None = None, m: int | None = None) -> Store:
    """Encode and write edges (dense ids): a single shuffle by ranges of grid and block. files: number of grids, by default one for GRID_BYTES of edges at 4
    bytes each (a square number for the grid placement). Payload and weights are compressed already, so the pages aren't again. The manifest
    gets blocks, edges, payload bits and the lowest weight from the columns beside the payload. m: number of edges where it is known, to
    make tasks by it."""
    spark = edges.sparkSession
    wd = width_dst or width
    if files is None:
        files = max(1, math.isqrt(edges.count() * 4 // GRID_BYTES)) ** 2
    k, kd = -(-n // width), -(-n // wd)
    side = max(k, kd)
    rows_per = {"grid": -(-side // max(1, math.isqrt(files))), "horizontal": -(-side // files), "vertical": side}[place]
    cols_per = {"grid": rows_per, "horizontal": side, "vertical": -(-side // files)}[place]
    coded = codecs.encode_edges(edges, n, width, wd, rows_per, cols_per, codec, most=max_edges_per_tile, tasks=m and tasks_for(spark, m))
    coded.write.partitionBy("gr", "gc").options(**PARQUET).option("maxRecordsPerFile", max_records_per_file).parquet(f"{path}/tiles")
    manifest = {"n": n, "width": width, "width_dst": wd, "codec": codec, "place": place, "rows_per_grid": rows_per, "cols_per_grid": cols_per, "grid_rows": -(-k // rows_per), "grid_cols": -(-kd // cols_per), **totals(spark, path), **(extra or {})}
    save(spark, path, manifest)
    return Store(spark, path, manifest)


def totals(spark: SparkSession, path: str) -> dict:
    held = spark.read.schema(codecs.BLOCK).parquet(f"{path}/tiles").agg(F.count("*"), F.coalesce(F.sum("m"), F.lit(0)), F.coalesce(F.sum("bits"), F.lit(0)), F.min("lowest")).first()
    return dict(zip(("blocks", "m", "bits", "lowest"), held))


def save(spark: SparkSession, path: str, manifest: dict) -> None:
    import json

    drop(spark, f"{path}/manifest")
    spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.text(f"{path}/manifest")


def disk_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of all data files below a path, footers included."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).listFiles(hadoop, True)
    total = 0
    while files.hasNext():
        f = files.next()
        total += 0 if f.getPath().getName().startswith(("_", ".")) else f.getLen()
    return total


def open(spark: SparkSession, path: str) -> Store:  # noqa: A001
    import json

    return Store(spark, path, json.loads(spark.read.text(f"{path}/manifest").first()[0]))


def write_raw(edges: DataFrame, path: str) -> DataFrame:
    """The plain edge file: a line an edge, with the weight if any isn't 1. Returns its edges."""
    spark = edges.sparkSession
    plain = edges.where("weight <> 1").isEmpty()
    edges.select("src", "dst", *([] if plain else ["weight"])).write.option("sep", "\t").csv(path)
    read = spark.read.schema("src bigint, dst bigint" + ", weight double" * (not plain)).option("sep", "\t").csv(path)
    return read.withColumn("weight", F.lit(1.0)) if plain else read


def number(edges: DataFrame, scheme: str, ordering: str = "shingle", seed: int = 1, clustered: DataFrame | None = None) -> tuple[DataFrame, DataFrame, int]:
    """(edges with dense ids, node map, nodes) in the order of a scheme: that of the clustered schemes, or a permutation by hash."""
    if not clusters(scheme):
        node_map = order.shuffled(edges, seed)
        use = edges
    else:
        use = clustered if clustered is not None else edges
        node_map = order.ORDERINGS[ordering](use)
    node_map = cut(node_map)
    return order.relabel(use, node_map), node_map, node_map.count()


def clusters(scheme: str) -> bool:
    return bool(SCHEMES[scheme] and SCHEMES[scheme][0])


def build(edges: DataFrame, scheme: str, path: str | None = None, width: int = 64, files: int = 9, ordering: str = "shingle", codec: str | None = None, seed: int = 1, clustered: DataFrame | None = None, numbered: tuple[DataFrame, DataFrame, int] | None = None) -> tuple[Graph, DataFrame]:
    """(graph, node map) of raw edges (src, dst of any id type) under a storage scheme. ordering: that of the clustered schemes; clustered:
    other edges to take for them (generated graphs pair a uniform and a clustered one); numbered: what number() gives, where it is known."""
    path = path or scratch(edges.sparkSession, "store")
    preset = SCHEMES[scheme]
    e, node_map, n = numbered or number(edges, scheme, ordering, seed, clustered)
    if preset is None:
        g = Graph(write_raw(e, f"{path}/edges"), n, node_map)
        g.raw_path = f"{path}/edges"
        return g, node_map
    store = write(e, path, n, width, codec or preset[1], preset[2], files, extra={"scheme": scheme, "ordering": ordering if preset[0] else "shuffled"})
    return Graph(None, n, node_map, store, selection=preset[3]), node_map


def builds(edges: DataFrame, schemes: list[tuple[str, str | None]], width: int = 64, files: int = 9, ordering: str = "shingle", clustered: DataFrame | None = None) -> Iterator[tuple[str, str | None, Graph, DataFrame]]:
    """(scheme, codec, graph, node map) of one graph under several (scheme, codec). Nodes are ordered and edges numbered once for all plain schemes
    and once for all clustered ones; schemes that differ in the selection alone share their tiles."""
    known: dict[bool, tuple[DataFrame, DataFrame, int]] = {}
    made: dict[tuple, Store] = {}
    for scheme, codec in schemes:
        order_of = clusters(scheme)
        if order_of not in known:
            e, node_map, n = number(edges, scheme, ordering, clustered=clustered)
            known[order_of] = cut(e), node_map, n
        preset = SCHEMES[scheme]
        key = preset and (*preset[:3], codec)
        if key in made:
            yield scheme, codec, Graph(None, known[order_of][2], known[order_of][1], made[key], selection=preset[3]), known[order_of][1]
            continue
        g, node_map = build(edges, scheme, width=width, files=files, ordering=ordering, codec=codec, clustered=clustered, numbered=known[order_of])
        if preset:
            made[key] = g.store
        yield scheme, codec, g, node_map
