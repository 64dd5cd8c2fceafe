"""Targeted queries: neighbours, induced subgraphs, egonets, K-cores, cross-edges, bounded distances."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..iterate import cut
from ..model import Graph, undirected
from ..plans import select
from . import incidence
from .global_queries import components


def _spark(g: Graph) -> SparkSession:
    return g.store.spark if g.store is not None else g.table.sparkSession


def node_frame(g: Graph, nodes) -> DataFrame:
    if isinstance(nodes, DataFrame):
        return nodes.select(F.col("nid").cast("long").alias("nid"))
    if len(nodes) == 1:
        return _spark(g).range(int(nodes[0]), int(nodes[0]) + 1).toDF("nid")  # no Python worker for one row
    return _spark(g).createDataFrame([(int(v),) for v in nodes], "nid bigint")


def _places(g: Graph, nodes: DataFrame) -> dict | None:
    """Where the nodes are in the store's grid, for selection."""
    return select.places(g.store.manifest, nodes) if g.stored else None


def neighbors(g: Graph, v: int, direction: str = "out", include_self: bool = False) -> DataFrame:
    """(nid): 1-step neighbours. No join: a filter on the end, in one reading, and the selected grids of a store."""
    src, dst = F.col("src"), F.col("dst")
    other = {"out": F.when(src == v, dst), "in": F.when(dst == v, src)}.get(direction, F.when(src == v, dst).when(dst == v, src))
    found = g.edges(direction, [v]).where({"out": src == v, "in": dst == v}.get(direction, (src == v) | (dst == v))).select(other.alias("nid")).distinct()
    return found if include_self else found.where(F.col("nid") != v)


def _step(g: Graph, frontier: DataFrame, direction: str, batch: bool = False) -> DataFrame:
    """Distinct (qid,) nid one step from the frontier."""
    keys = ["qid"] if batch else []
    e = g.edges({"both": "both"}.get(direction, direction), places=_places(g, frontier))
    ways = [F.struct(F.col(near).alias("near"), F.col(far).alias("far")) for near, far, name in (("src", "dst", "out"), ("dst", "src", "in")) if direction in (name, "both")]
    steps = e.select(F.explode(F.array(*ways)).alias("x")).select("x.near", "x.far")  # the edges are read once for both ways
    return steps.join(frontier.withColumnRenamed("nid", "_f"), F.col("near") == F.col("_f")).select(*keys, F.col("far").alias("nid")).distinct()


def k_neighbors(g: Graph, v, k: int, direction: str = "in", mode: str = "within", include_self: bool = False) -> DataFrame:
    """(nid, step). within: visited nodes with their first step; exact: ends of walks of exactly k edges; last_two: the literal reading, which can
    lose nodes nearer than k - 1 and is here for comparison."""
    one = isinstance(v, int)  # its first step is a filter, without joins and shuffles of the edges
    start = node_frame(g, [v] if one else v)
    frontier, visited = start, start.withColumn("step", F.lit(0))
    before = start
    for s in range(1, k + 1):
        nxt = neighbors(g, v, direction, include_self=mode != "within") if one and s == 1 else _step(g, frontier, direction)
        if mode == "within":
            nxt = nxt if one and s == 1 else nxt.join(visited, "nid", "left_anti")
            if s < k:  # the last step is read by nobody but the result
                nxt = cut(nxt)
                if nxt.isEmpty():
                    break
            visited = visited.union(nxt.withColumn("step", F.lit(s)))
        else:
            before, nxt = frontier, cut(nxt)
        frontier = nxt
    if mode == "exact":
        result = frontier.withColumn("step", F.lit(k))
    elif mode == "last_two":
        result = frontier.withColumn("step", F.lit(k)).union(before.withColumn("step", F.lit(k - 1))).groupBy("nid").agg(F.max("step").alias("step"))
    else:
        result = visited
    if include_self:
        return result
    return result.where(F.col("nid") != v) if one else result.join(start, "nid", "left_anti")


def induced_subgraph(g: Graph, nodes, method: str = "semijoin") -> DataFrame:
    """(src, dst, weight) with both ends in the set."""
    q = node_frame(g, nodes)
    e = g.edges("induced", places=_places(g, q))
    return {"semijoin": incidence.semijoin, "count": incidence.count_to_two}[method](e, q)


def egonet(g: Graph, v: int, k: int = 1, direction: str = "both", method: str = "semijoin") -> DataFrame:
    """The subgraph induced by v and its within-k neighbours. A store is read twice: the grids of v, then rows x columns of the node set."""
    if k == 1:
        near = neighbors(g, v, direction).union(node_frame(g, [v]))
    else:
        near = k_neighbors(g, v, k, direction, include_self=True).select("nid")
    return induced_subgraph(g, cut(near), method)


def k_core(g: Graph, k: int, method: str = "peel", max_rounds: int = 1000) -> DataFrame:
    """(nid, component). Degree: distinct neighbours. single_pass filters by degree once; peel repeats until every degree is at least k."""
    both = cut(undirected(g.edges()))
    if k <= 0:
        return components(both.select(F.col("u").alias("src"), F.col("v").alias("dst")), g.nodes()).withColumnRenamed("label", "component")
    rounds = 0
    while True:
        good = both.groupBy("u").agg(F.count("*").alias("d")).where(F.col("d") >= k).select(F.col("u").alias("_k"))
        nodes = good
        kept = cut(both.join(good, F.col("u") == F.col("_k"), "left_semi").join(good, F.col("v") == F.col("_k"), "left_semi"))
        rounds += 1
        if method == "single_pass":
            break
        if kept.count() == both.count() or rounds >= max_rounds:
            nodes = kept.select(F.col("u").alias("_k")).distinct()
            break
        both = kept
    return components(kept.select(F.col("u").alias("src"), F.col("v").alias("dst")), nodes.select(F.col("_k").alias("nid"))).withColumnRenamed("label", "component")


def core_numbers(g: Graph) -> DataFrame:
    """(nid, core): the largest K whose core keeps the node, peeling upwards with what is left."""
    both = cut(undirected(g.edges()))
    parts = [g.nodes().join(both.select(F.col("u").alias("nid")).distinct(), "nid", "left_anti").withColumn("core", F.lit(0))]
    k = 1
    size = both.count()
    while size:
        low = both.groupBy("u").agg(F.count("*").alias("d"))
        good = low.where(F.col("d") > k).select(F.col("u").alias("_k"))
        kept = cut(both.join(good, F.col("u") == F.col("_k"), "left_semi").join(good, F.col("v") == F.col("_k"), "left_semi"))
        gone = both.select("u").distinct().join(kept.select("u").distinct(), "u", "left_anti")
        parts.append(cut(gone.select(F.col("u").alias("nid"), F.lit(k).alias("core"))))
        left = kept.count()
        if left == size:
            # nobody fell: the smallest degree says how far k can go at once
            k = kept.groupBy("u").count().agg(F.min("count")).first()[0]
        else:
            both, size = kept, left
            if left:
                least = kept.groupBy("u").count().agg(F.min("count")).first()[0]
                k = k if least <= k else least
    return reduce(DataFrame.union, parts)


def cross_edges(g: Graph, v1, v2, method: str = "direct") -> DataFrame:
    """Edges between two disjoint node sets, either way. difference: three induced edge sets; direct: one pass."""
    a, b = node_frame(g, v1), node_frame(g, v2)
    if not a.join(b, "nid", "left_semi").isEmpty():
        raise ValueError("the node sets overlap")
    if method == "difference":
        whole, one, two = (induced_subgraph(g, x).select("src", "dst", "weight") for x in (a.union(b), a, b))
        return whole.join(one, ["src", "dst"], "left_anti").join(two, ["src", "dst"], "left_anti")
    e = incidence.semijoin(g.edges("induced", places=_places(g, a.union(b))), a.union(b))
    side = a.withColumn("s", F.lit(1)).union(b.withColumn("s", F.lit(2))).distinct()
    marked = e.join(side.select(F.col("nid").alias("_a"), F.col("s").alias("sa")), F.col("src") == F.col("_a")).join(side.select(F.col("nid").alias("_b"), F.col("s").alias("sb")), F.col("dst") == F.col("_b"))
    return marked.where("sa <> sb").select("src", "dst", "weight")


def lowest_weight(g: Graph) -> float:
    """Of a store from its manifest, without a scan."""
    low = g.store.manifest["lowest"] if g.store is not None and "lowest" in g.store.manifest else g.edges().agg(F.min("weight")).first()[0]
    return 0.0 if low is None else low


def sssp(g: Graph, source, max_len: int, direction: str = "from", keep: bool = True, unit: bool = False) -> DataFrame:
    """(nid, dist) within max_len edges, or (qid, nid, dist) if source is a table (qid, nid). direction from: distances from the source; to:
    distances to it. keep=False is the literal recursion, which forgets shorter paths."""
    batch = isinstance(source, DataFrame)
    keys = ["qid"] if batch else []
    start = source.select("qid", "nid") if batch else node_frame(g, [source])
    near, far = ("src", "dst") if direction == "from" else ("dst", "src")
    dist = start.withColumn("dist", F.lit(0.0))
    frontier = dist
    if not unit and lowest_weight(g) < 0:
        raise ValueError("negative weights")
    for _ in range(max_len):
        e = g.edges("out" if direction == "from" else "in", places=_places(g, frontier))
        w = F.lit(1.0) if unit else F.col("weight")
        reached = e.join(frontier.withColumnRenamed("nid", "_f"), F.col(near) == F.col("_f")).groupBy(*keys, F.col(far).alias("nid")).agg(F.min(w + F.col("dist")).alias("dist"))
        if not keep:
            dist = frontier = cut(reached)
            continue
        old = dist.withColumnRenamed("dist", "old")
        merged = cut(reached.join(old, [*keys, "nid"], "full_outer"))
        frontier = merged.where("dist is not null and (old is null or dist < old)").drop("old")
        if frontier.isEmpty():
            break
        dist = merged.select(*keys, "nid", F.least("dist", "old").alias("dist"))
    return dist.select(*keys, "nid", "dist")


def batch_neighbors(g: Graph, queries: DataFrame, direction: str = "out") -> DataFrame:
    """(qid, nid) for a table (qid, nid) of query nodes: one scan for all."""
    got = _step(g, queries.select("qid", "nid"), direction, batch=True)
    return got.join(queries.select("qid", "nid"), ["qid", "nid"], "left_anti")
