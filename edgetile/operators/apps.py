"""Applications of the queries: browsing, ranking, communities, anomalies, layouts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from . import global_queries as gq
from . import targeted as t


def component_sizes(g: Graph) -> DataFrame:
    """(size, components, nodes, share): histogram of component sizes."""
    s = gq.components(g).groupBy("label").agg(F.count("*").alias("size"))
    h = s.groupBy("size").agg(F.count("*").alias("components"), F.sum("size").alias("nodes"))
    total = s.agg(F.sum("size").alias("all"))
    return h.crossJoin(F.broadcast(total)).select("size", "components", "nodes", (F.col("nodes") / F.col("all")).alias("share"))  # one row


def radius_profile(g: Graph, **kw) -> DataFrame:
    return gq.radius_exact(g, **kw).groupBy("radius").agg(F.count("*").alias("nodes"))


def top_ranked(g: Graph, k: int = 10, **kw) -> DataFrame:
    return gq.pagerank(g, **kw).orderBy(F.desc("rank"), "nid").limit(k)


def top_edges(g: Graph, k: int = 10, **kw) -> DataFrame:
    """Nodes by the rank of their edges."""
    return gq.linerank(g, **kw).orderBy(F.desc("rank"), "nid").limit(k)


def rwr_diversity(g: Graph, nodes: list[int], max_iter: int = 10) -> DataFrame:
    """(qid, entropy, variance, size): spread of the walk scores, seeded at a node, over the nodes of its egonet. Both ends rank as unusual."""
    seeds = t.node_frame(g, nodes).select(F.col("nid").cast("string").alias("qid"), "nid")
    score = gq.rwr(g, seeds, max_iter=max_iter)
    near = t.batch_neighbors(g, seeds, "both").union(seeds).distinct()
    s = near.join(score, ["qid", "nid"], "left").select("qid", F.coalesce("score", F.lit(0.0)).alias("s"))
    total = s.groupBy("qid").agg(F.sum("s").alias("all"))
    p = s.join(total, "qid").select("qid", (F.col("s") / F.col("all")).alias("p"))
    return p.groupBy("qid").agg(F.sum(F.when(F.col("p") > 0, -F.col("p") * F.log2("p")).otherwise(0.0)).alias("entropy"), F.var_pop("p").alias("variance"), F.count("*").alias("size"))


def edge_diversity(g: Graph, edges: list[tuple[int, int]], max_iter: int = 10) -> DataFrame:
    """As rwr_diversity for edges: the walk starts at both ends, over the union of their neighbours."""
    spark = t._spark(g)
    seeds = spark.createDataFrame([(f"{a}-{b}", int(v)) for a, b in edges for v in (a, b)], "qid string, nid bigint")
    score = gq.rwr(g, seeds, max_iter=max_iter)
    near = t.batch_neighbors(g, seeds, "both").union(seeds).distinct()
    s = near.join(score, ["qid", "nid"], "left").select("qid", F.coalesce("score", F.lit(0.0)).alias("s"))
    p = s.join(s.groupBy("qid").agg(F.sum("s").alias("all")), "qid").select("qid", (F.col("s") / F.col("all")).alias("p"))
    return p.groupBy("qid").agg(F.sum(F.when(F.col("p") > 0, -F.col("p") * F.log2("p")).otherwise(0.0)).alias("entropy"), F.var_pop("p").alias("variance"))


def subgraph_view(g: Graph, nodes, attributes: DataFrame | None = None) -> DataFrame:
    e = t.induced_subgraph(g, nodes)
    if attributes is None:
        return e
    a = attributes.withColumnsRenamed({c: f"src_{c}" for c in attributes.columns})
    b = attributes.withColumnsRenamed({c: f"dst_{c}" for c in attributes.columns})
    return e.join(a, F.col("src") == F.col("src_nid"), "left").join(b, F.col("dst") == F.col("dst_nid"), "left")


def browse(g: Graph, v: int, k: int = 2, limit: int = 20, direction: str = "both") -> DataFrame:
    """(step, nid, degree): ring by ring around v, the `limit` best connected of each ring (a report)."""
    from pyspark.sql import Window

    rings = t.k_neighbors(g, v, k, direction)
    d = rings.join(gq.degrees(g, "both"), "nid", "left")
    return d.withColumn("r", F.row_number().over(Window.partitionBy("step").orderBy(F.desc("degree"), "nid"))).where(F.col("r") <= limit).select("step", "nid", "degree")


def ego_features(g: Graph, nodes: list[int] | DataFrame) -> DataFrame:
    """(qid, nodes, edges, weight, edges_per_node, weight_per_node, residual): egonets of many nodes in one pass; residual: distance from the
    log-log regression line of edges on nodes."""
    q = t.node_frame(g, nodes).select(F.col("nid").cast("string").alias("qid"), "nid")
    near = t.batch_neighbors(g, q, "both").union(q).distinct()
    e = g.edges()
    a = e.join(near.withColumnsRenamed({"nid": "_s"}), F.col("src") == F.col("_s"))
    inside = a.join(near.select(F.col("qid").alias("_q"), F.col("nid").alias("_d")), (F.col("qid") == F.col("_q")) & (F.col("dst") == F.col("_d")))
    f = inside.groupBy("qid").agg(F.count("*").alias("edges"), F.sum("weight").alias("weight"))
    n = near.groupBy("qid").agg(F.count("*").alias("nodes"))
    f = n.join(f, "qid", "left").select("qid", "nodes", F.coalesce("edges", F.lit(0)).alias("edges"), F.coalesce("weight", F.lit(0.0)).alias("weight"))
    line = f.where("edges > 0").agg(F.regr_slope(F.log("edges"), F.log("nodes")).alias("b"), F.regr_intercept(F.log("edges"), F.log("nodes")).alias("a"))
    f = f.crossJoin(F.broadcast(line))  # one row
    return f.select("qid", "nodes", "edges", "weight", (F.col("edges") / F.col("nodes")).alias("edges_per_node"), (F.col("weight") / F.col("nodes")).alias("weight_per_node"), F.when(F.col("edges") > 0, F.log("edges") - (F.col("a") + F.col("b") * F.log("nodes"))).alias("residual"))


def core_layout(g: Graph) -> DataFrame:
    """(nid, core, component)."""
    return t.core_numbers(g).join(gq.components(g).withColumnRenamed("label", "component"), "nid")


def isolation(g: Graph, sets: DataFrame) -> DataFrame:
    """(qid, inside, outside, outside_weight, ratio) of node sets (qid, nid): edges within, and edges to everything else."""
    e = g.edges()
    s = sets.distinct()
    out = e.join(s.select("qid", F.col("nid").alias("_s")), F.col("src") == F.col("_s")).select("qid", "src", "dst", "weight")
    into = e.join(s.select("qid", F.col("nid").alias("_s")), F.col("dst") == F.col("_s")).select("qid", "src", "dst", "weight")
    hits = out.union(into).groupBy("qid", "src", "dst").agg(F.count("*").alias("h"), F.max("weight").alias("w"))
    loops = F.col("src") == F.col("dst")
    one = (F.col("h") == 1) & ~loops
    r = hits.groupBy("qid").agg(F.sum(F.when(one, 0).otherwise(1)).alias("inside"), F.sum(F.when(one, 1).otherwise(0)).alias("outside"), F.sum(F.when(one, F.col("w")).otherwise(0.0)).alias("outside_weight"))
    return r.withColumn("ratio", F.col("outside") / F.greatest(F.col("inside"), F.lit(1)))


def distance_rings(g: Graph, v: int, k: int = 3) -> DataFrame:
    return t.sssp(g, v, k, unit=True).groupBy(F.col("dist").cast("int").alias("ring")).agg(F.count("*").alias("nodes"))
