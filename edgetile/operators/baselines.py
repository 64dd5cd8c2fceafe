"""Baselines: adjacency lists, a materialised incidence matrix, an explicit line graph, and plain-SQL brute force for tests."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..iterate import cut
from ..model import Graph
from .order import dense_ids


def adjacency_list(edges: DataFrame) -> DataFrame:
    """(src, nbrs): one row a node, which a hub makes long; in-neighbours need all rows."""
    return edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("nbrs"))


def adjacency_in(lists: DataFrame, v: int) -> DataFrame:
    return lists.where(F.array_contains("nbrs", v)).select(F.col("src").alias("nid"))


def materialized_incidence(edges: DataFrame) -> DataFrame:
    """(eid, nid): sequential edge numbers, two rows an edge, written out - twice the storage."""
    numbered = dense_ids(edges.select("src", "dst"), ["src", "dst"], "eid")
    return cut(numbered.select("eid", F.explode(F.array("src", "dst")).alias("nid")))


def induced_by_incidence(edges: DataFrame, incidence: DataFrame, nodes: DataFrame) -> DataFrame:
    hit = incidence.join(nodes.select(F.col("nid").alias("_q")).distinct(), F.col("nid") == F.col("_q"), "left_semi").groupBy("eid").count().where("count = 2").select("eid")
    return dense_ids(edges.select("src", "dst"), ["src", "dst"], "eid").join(hit, "eid").select("src", "dst")


def line_graph(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(edges of the line graph, numbered edges): e leads to f where e ends at the start of f. For tests: the size is the sum of in x out."""
    numbered = cut(dense_ids(edges.select("src", "dst"), ["src", "dst"], "eid"))
    a, b = numbered.toDF("s1", "d1", "e1"), numbered.toDF("s2", "d2", "e2")
    return a.join(b, F.col("d1") == F.col("s2")).select(F.col("e1").alias("src"), F.col("e2").alias("dst"), F.lit(1.0).alias("weight")), numbered


def linerank_explicit(g: Graph, damping: float = 0.85, max_iter: int = 10) -> DataFrame:
    from .global_queries import pagerank

    lines, numbered = line_graph(g.edges())
    rank = pagerank(Graph(lines, node_table=numbered.select(F.col("eid").alias("nid"))), damping, max_iter=max_iter)
    at = numbered.select("eid", F.explode(F.array_distinct(F.array("src", "dst"))).alias("node"))
    return at.join(rank, F.col("eid") == F.col("nid")).groupBy(F.col("node").alias("nid")).agg(F.sum("rank").alias("rank"))
