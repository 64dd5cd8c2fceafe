"""Queries on the incidence matrix answered from the adjacency matrix: an edge stands for its two incidence entries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import member


def mxv(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(src, dst, hits): how many of an edge's two entries meet the node set, for all edges. Needs edges without duplicates."""
    cells = edges.select("src", "dst", F.explode(F.array("src", "dst")).alias("nid"))
    q = nodes.select(F.col("nid").alias("_q"), F.lit(1).alias("one")).distinct()
    return cells.join(q, F.col("nid") == F.col("_q"), "left").groupBy("src", "dst").agg(F.coalesce(F.sum("one"), F.lit(0)).cast("int").alias("hits"))


def count_to_two(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges of the induced subgraph by the count, with their weight; only entries that meet the set are shuffled."""
    q = nodes.select(F.col("nid").alias("_q")).distinct()
    cells = edges.select("src", "dst", "weight", F.explode(F.array("src", "dst")).alias("nid")).join(q, F.col("nid") == F.col("_q"), "left_semi")
    return cells.groupBy("src", "dst").agg(F.count("*").alias("hits"), F.max("weight").alias("weight")).where("hits = 2").select("src", "dst", "weight")


def semijoin(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """The same by two semi-joins: no shuffle of edges where the node set is small enough for a broadcast."""
    return member("dst", nodes, member("src", nodes, edges))
