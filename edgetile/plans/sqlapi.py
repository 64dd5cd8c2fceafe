"""SQL surface: views over a graph, and the targeted queries as parameterised SQL and table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..model import Graph


def register(spark: SparkSession, g: Graph, prefix: str = "") -> None:
    """Views {prefix}edges, {prefix}nodes, {prefix}incidence."""
    e = g.edges()
    e.createOrReplaceTempView(f"{prefix}edges")
    g.nodes().createOrReplaceTempView(f"{prefix}nodes")
    spark.sql(f"SELECT named_struct('src', src, 'dst', dst) AS eid, end AS nid FROM {prefix}edges LATERAL VIEW explode(array(src, dst)) x AS end").createOrReplaceTempView(f"{prefix}incidence")


def neighbors(spark: SparkSession, v: int, direction: str = "out", edges: str = "edges") -> DataFrame:
    far, near = ("dst", "src") if direction == "out" else ("src", "dst")
    return spark.sql(f"SELECT DISTINCT {far} AS nid FROM {edges} WHERE {near} = :v AND {far} <> :v", args={"v": v})


def k_step_exact(spark: SparkSession, v: int, k: int, edges: str = "edges") -> DataFrame:
    """Starts of walks of exactly k edges to v: k scans, k - 1 joins."""
    joins = " ".join(f"JOIN {edges} e{i} ON e{i}.dst = e{i - 1}.src" for i in range(2, k + 1))
    return spark.sql(f"SELECT DISTINCT e{k}.src AS nid FROM {edges} e1 {joins} WHERE e1.dst = :v", args={"v": v})


def induced(spark: SparkSession, nodes: str, edges: str = "edges") -> DataFrame:
    return spark.sql(f"SELECT src, dst, weight FROM {edges} WHERE src IN (SELECT nid FROM {nodes}) AND dst IN (SELECT nid FROM {nodes})")


def distance_step(spark: SparkSession, vector: str, edges: str = "edges") -> DataFrame:
    """One min-plus product towards the target: vector(nid, dist)."""
    return spark.sql(f"SELECT src AS nid, min(weight + dist) AS dist FROM {edges} JOIN {vector} ON dst = nid GROUP BY src")


@udtf(returnType="src bigint, dst bigint")
class DecodeBlock:
    """decode_block(codec, payload, m, l_p, l_q, first_src, first_dst): the edges of one block."""

    def eval(self, codec: str, payload: bytes, m: int, l_p: int, l_q: int, first_src: int, first_dst: int):
        from edgetile.functions.codecs import decode_one

        for off in decode_one(codec, bytes(payload), m, l_p, l_q).tolist():
            yield first_src + off % l_p, first_dst + off // l_p


@udtf(returnType="gr bigint, gc bigint")
class GridsFor:
    """grids_for(kind, node, manifest as JSON): the grids of a query on one node."""

    def eval(self, kind: str, node: int, manifest: str):
        import json

        from edgetile.plans.select import grids

        yield from grids(json.loads(manifest), kind, [node])


def register_functions(spark: SparkSession) -> None:
    from ..shipping import ship

    ship(spark)
    spark.udtf.register("decode_block", DecodeBlock)
    spark.udtf.register("grids_for", GridsFor)
