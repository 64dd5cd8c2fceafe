"""The graph handle: an edge table, or a tile store behind the same interface."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EDGE = "src bigint, dst bigint, weight double"


@dataclass
class Graph:
    """Edges (src, dst, weight) with ids from 0 to n - 1, or any longs where no block is made of them. nodes: a table nid, if isolated nodes count."""

    table: DataFrame | None = None
    n: int | None = None
    node_table: DataFrame | None = None
    store: object = None
    selection: bool = True
    trace: list = field(default_factory=list)
    raw_path: str | None = None  # of a plain edge file

    def edges(self, kind: str = "global", nodes: list[int] | None = None, places: dict | None = None) -> DataFrame:
        """Edges that a query of this kind over these nodes, or places, may need: all of a raw table, the selected grids of a store."""
        if self.store is None:
            return self.table
        if kind == "global" or nodes is None and places is None or not self.selection:
            return self.store.edges()
        return self.store.edges(kind, nodes, places)

    def nodes(self) -> DataFrame:
        if self.node_table is not None:
            return self.node_table.select(F.col("nid").cast("long").alias("nid"))
        e = self.edges()
        return e.select(F.explode(F.array("src", "dst")).alias("nid")).distinct()

    @property
    def stored(self) -> bool:
        return self.store is not None and self.selection


def undirected(edges: DataFrame) -> DataFrame:
    """Distinct (u, v) both ways without loops."""
    e = edges.where("src <> dst").select(F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v")), F.struct(F.col("dst").alias("u"), F.col("src").alias("v")))).alias("x"))
    return e.select("x.u", "x.v").distinct()


def member(column: str | Column, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges whose column is in nodes (nid). Spark broadcasts nodes if its measured size allows, else both sides are shuffled by the node."""
    return edges.join(nodes.select(F.col("nid").alias("_m")), F.col(column) == F.col("_m") if isinstance(column, str) else column == F.col("_m"), "left_semi")
