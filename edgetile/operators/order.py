"""Node orderings and dense numbering."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..iterate import cut
from ..sources.synth import md5_int


def ends(edges: DataFrame) -> DataFrame:
    """(ext): distinct ends of edges of any id type."""
    return edges.select(F.explode(F.array("src", "dst")).alias("ext")).distinct()


def dense_ids(df: DataFrame, sort: list[str | Column], name: str = "nid") -> DataFrame:
    """df with numbers 0..n-1 in the order of `sort`: one range shuffle, then the counts of the partitions (a few numbers) reach the driver."""
    numbered = cut(df.repartitionByRange(*[F.col(c) if isinstance(c, str) else c for c in sort]).sortWithinPartitions(*sort).withColumn("_m", F.monotonically_increasing_id()))
    counts = sorted((r[0], r[1]) for r in numbered.groupBy(F.shiftright("_m", 33).alias("p")).count().collect())
    offsets, total = [], 0
    for p, c in counts:
        offsets.append((p, total))
        total += c
    start = numbered.sparkSession.createDataFrame(offsets or [(0, 0)], "_p bigint, _o bigint")
    placed = numbered.join(F.broadcast(start), F.shiftright("_m", 33) == F.col("_p"))  # one row a partition
    return placed.withColumn(name, F.col("_o") + F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))).drop("_m", "_p", "_o")


def identity(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    return dense_ids(nodes if nodes is not None else ends(edges), ["ext"])


def shuffled(edges: DataFrame, seed: int = 1, nodes: DataFrame | None = None) -> DataFrame:
    """A permutation by hash: the control without clustering."""
    n = (nodes if nodes is not None else ends(edges)).withColumn("_k", F.md5(F.concat_ws(",", F.lit(str(seed)), F.col("ext").cast("string"))))
    return dense_ids(n, ["_k", "ext"]).drop("_k")


def lexicographic(edges: DataFrame, key: Column | None = None) -> DataFrame:
    """By a text attribute such as the URL, ties by id."""
    n = ends(edges).withColumn("_k", (key if key is not None else F.col("ext")).cast("string"))
    return dense_ids(n, ["_k", "ext"]).drop("_k")


def by_attribute(edges: DataFrame, attributes: DataFrame, columns: list[str]) -> DataFrame:
    """Nodes sorted by attribute columns (a table with ext), then id; nodes without a row come first."""
    n = ends(edges).join(attributes.select("ext", *[F.col(c).alias(f"_{c}") for c in columns]), "ext", "left")
    return dense_ids(n, [*[f"_{c}" for c in columns], "ext"]).select("ext", "nid")


def by_degree(edges: DataFrame, end: str = "src") -> DataFrame:
    """The nodes of one end only, best connected first: rows and columns of a bipartite graph are ordered and cut each by themselves."""
    return dense_ids(edges.groupBy(F.col(end).alias("ext")).agg((-F.count("*")).alias("_d")), ["_d", "ext"]).select("ext", "nid")


def shingle(edges: DataFrame, num_hashes: int = 2, seed: int = 1) -> DataFrame:
    """Min-hashes of the out-neighbour sets as sort key; nodes without out-edges use their in-neighbours."""
    mins = [F.min(F.md5(F.concat_ws(",", F.lit(f"{seed}:{j}"), F.col("u").cast("string")))).alias(f"s{j}") for j in range(num_hashes)]
    names = [f"s{j}" for j in range(num_hashes)]
    out = edges.select(F.col("src").alias("ext"), F.col("dst").alias("u")).groupBy("ext").agg(*mins)
    into = edges.select(F.col("dst").alias("ext"), F.col("src").alias("u")).join(out, "ext", "left_anti").groupBy("ext").agg(*mins)
    return dense_ids(out.union(into), [*names, "ext"]).drop(*names)


def community(edges: DataFrame, rounds: int = 5) -> DataFrame:
    """Majority labels among neighbours, ties to the smaller; sorted by label, falling degree, id."""
    both = cut(edges.select(F.col("src").alias("u"), F.col("dst").alias("v")).union(edges.select("dst", "src")).where("u <> v").distinct())
    label = ends(edges).select(F.col("ext").alias("v"), F.col("ext").alias("l"))
    for _ in range(rounds):
        votes = both.join(label, "v").groupBy("u", "l").agg(F.count("*").alias("c"))
        new = votes.groupBy(F.col("u").alias("v")).agg(F.min(F.struct(-F.col("c"), F.col("l"))).getField("l").alias("n"))
        label = cut(label.join(new, "v", "left").select("v", F.coalesce("n", "l").alias("l")))
    degree = both.groupBy("u").count().select(F.col("u").alias("v"), (-F.col("count")).alias("d"))
    n = label.join(degree, "v", "left").select(F.col("v").alias("ext"), "l", F.coalesce("d", F.lit(0)).alias("d"))
    return dense_ids(n, ["l", "d", "ext"]).select("ext", "nid")


def hub_peel(edges: DataFrame, frac: float = 0.02, max_rounds: int = 10) -> DataFrame:
    """Hubs to the front, what they leave outside the giant component to the back, again within the giant component."""
    from .global_queries import star_components

    rest = cut(edges.select(F.col("src").alias("u"), F.col("dst").alias("v")).union(edges.select("dst", "src")).where("u <> v").distinct())
    everyone = cut(ends(edges))
    n = everyone.count()
    take = max(1, int(frac * n + 0.999999))
    left = everyone
    parts = []
    for k in range(max_rounds):
        size = left.count()
        if size <= take:
            break
        degree = left.join(rest.groupBy(F.col("u").alias("ext")).count(), "ext", "left").select("ext", F.coalesce("count", F.lit(0)).alias("d"))
        # the best `take` by a numbering in that order: no single task sorts a share of all nodes
        hubs = cut(dense_ids(degree.withColumn("_d", -F.col("d")), ["_d", "ext"], "_n").where(F.col("_n") < take).select("ext", "d"))
        parts.append(hubs.select("ext", F.lit(k).cast("long").alias("a"), (-F.col("d")).alias("b"), F.lit(0).cast("long").alias("c")))
        gone = hubs.select("ext")
        rest = cut(rest.join(gone, rest.u == gone.ext, "left_anti").join(gone, rest.v == gone.ext, "left_anti"))
        left = left.join(gone, "ext", "left_anti")
        comp = cut(star_components(rest.select(F.col("u").alias("src"), F.col("v").alias("dst")), left.select(F.col("ext").alias("nid"))))
        sizes = cut(comp.groupBy("label").agg(F.count("*").alias("s")))
        giant = sizes.orderBy(F.desc("s"), "label").limit(1)
        spokes = comp.join(giant.select("label"), "label", "left_anti").join(sizes, "label")
        parts.append(spokes.select(F.col("nid").alias("ext"), F.lit(2 * max_rounds - k).cast("long").alias("a"), (-F.col("s")).alias("b"), F.col("label").alias("c")))
        left = cut(comp.join(giant.select("label"), "label", "left_semi").select(F.col("nid").alias("ext")))
        rest = rest.join(left, rest.u == left.ext, "left_semi")
        rest = cut(rest.join(left, rest.v == left.ext, "left_semi"))
    parts.append(left.select("ext", F.lit(max_rounds).cast("long").alias("a"), F.lit(0).cast("long").alias("b"), F.lit(0).cast("long").alias("c")))
    table = parts[0]
    for p in parts[1:]:
        table = table.union(p)
    return dense_ids(table, ["a", "b", "c", "ext"]).select("ext", "nid")


def relabel(edges: DataFrame, node_map: DataFrame, dst_map: DataFrame | None = None) -> DataFrame:
    """Edges with both ends as nid: two equi-joins (broadcast by Spark where the map's size allows). dst_map: another order for the columns."""
    w = ["weight"] if "weight" in edges.columns else []
    s = edges.join(node_map.select(F.col("ext").alias("src"), F.col("nid").alias("_s")), "src")
    d = s.join((dst_map if dst_map is not None else node_map).select(F.col("ext").alias("dst"), F.col("nid").alias("_d")), "dst")
    return d.select(F.col("_s").alias("src"), F.col("_d").alias("dst"), *([F.col("weight")] if w else [F.lit(1.0).alias("weight")]))


def restore(df: DataFrame, node_map: DataFrame, column: str) -> DataFrame:
    """A nid column back to the outer id."""
    return df.join(node_map.select(F.col("ext").alias("_e"), F.col("nid").alias("_n")), F.col(column) == F.col("_n")).withColumn(column, F.col("_e")).drop("_e", "_n")


ORDERINGS: dict[str, Callable] = {"identity": identity, "shuffled": shuffled, "lexicographic": lexicographic, "attribute": by_attribute, "shingle": shingle, "hub_peel": hub_peel, "community": community}

__all__ = [*(f.__name__ for f in ORDERINGS.values()), "ORDERINGS", "dense_ids", "ends", "md5_int", "relabel", "restore"]
