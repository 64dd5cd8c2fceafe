"""Global queries: degrees, PageRank, random walk with restart, radius, components, rank of nodes through the line graph.

On a tile store every round is a product on the compressed tiles (semiring.tile_mxv): tiles stay where they are, and what is shuffled
is the vector and partial results, both of the size of the nodes. On an edge table a round is a join with the edges."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..iterate import cut, drop, fixpoint, scratch
from ..model import Graph
from . import reach
from . import semiring as sr
from ..sources.synth import md5_int


def _cost(weighted: bool) -> Column:
    return F.col("weight") if weighted else F.lit(1.0)


def degrees(g: Graph, direction: str = "out", weighted: bool = False) -> DataFrame:
    """(nid, degree): edges out, in, or both; nodes of degree 0 only with a node table."""
    if g.store is not None and not (weighted and direction != "out"):
        p = sr.profile(g)
        d = p.select("nid", {"out": F.col("weight") if weighted else F.col("out"), "in": F.col("into"), "both": F.col("out") + F.col("into")}[direction].alias("degree")).where("degree > 0")
        return d if g.node_table is None else g.nodes().join(d, "nid", "left").select("nid", F.coalesce("degree", F.lit(0)).alias("degree"))
    e = g.edges()
    parts = {"out": [("src",)], "in": [("dst",)], "both": [("src",), ("dst",)]}[direction]
    ends = e.select(F.explode(F.array(*[F.col(p[0]) for p in parts])).alias("nid"), _cost(weighted).alias("w"))
    d = ends.groupBy("nid").agg((F.sum("w") if weighted else F.count("*")).alias("degree"))
    if g.node_table is not None:
        d = g.nodes().join(d, "nid", "left").select("nid", F.coalesce("degree", F.lit(0)).alias("degree"))
    return d


def degree_distribution(g: Graph, direction: str = "out") -> DataFrame:
    return degrees(g, direction).groupBy("degree").agg(F.count("*").alias("nodes"))


def _transitions(g: Graph, weighted: bool) -> DataFrame:
    """(src, dst, t): share of the source's rank that an edge carries. Cut once and read by every round."""
    e = g.edges().select("src", "dst", _cost(weighted).alias("w"))
    total = e.groupBy("src").agg(F.sum("w").alias("total"))
    return cut(e.join(total, "src").select("src", "dst", (F.col("w") / F.col("total")).alias("t")))


def pagerank(g: Graph, damping: float = 0.85, tol: float | None = None, max_iter: int = 10, dangling: str = "uniform", weighted: bool = False) -> DataFrame:
    """(nid, rank). dangling: uniform spreads the rank of nodes without out-edges over all, drop loses it."""
    if g.store is not None:
        return _tile_pagerank(g, damping, tol, max_iter, dangling, weighted)
    t = _transitions(g, weighted)
    nodes = cut(g.nodes().join(t.groupBy(F.col("src").alias("nid")).agg(F.lit(False).alias("_has")), "nid", "left").select("nid", F.col("_has").isNull().alias("sink")))
    n = nodes.count()
    if not n:
        return nodes.select("nid", F.lit(0.0).alias("rank"))

    def step(r: DataFrame, _: int) -> DataFrame:
        moved = t.join(r, t.src == r.nid).groupBy(F.col("dst").alias("nid")).agg(F.sum(F.col("t") * F.col("rank")).alias("in"))
        base = nodes.join(moved, "nid", "left")
        value = F.lit((1 - damping) / n) + damping * F.coalesce("in", F.lit(0.0))
        if dangling == "uniform":
            lost = r.join(nodes.where("sink").select("nid"), "nid", "left_semi").agg(F.coalesce(F.sum("rank"), F.lit(0.0)).alias("lost"))
            base = base.crossJoin(F.broadcast(lost))  # one row
            value = value + damping * F.col("lost") / n
        return base.select("nid", value.alias("rank"))

    def change(a: DataFrame, b: DataFrame) -> float:
        return a.join(b.withColumnRenamed("rank", "new"), "nid").agg(F.sum(F.abs(F.col("rank") - F.col("new")))).first()[0] or 0.0

    return fixpoint(step, nodes.select("nid", F.lit(1.0 / n).alias("rank")), change if tol is not None else None, tol or 0.0, max_iter, checkpoint_every=2)


def _profile(g: Graph, weighted: bool) -> DataFrame:
    """(nid, out): what leaves each node, null for nothing; all nodes of the node table, else those with an edge. Written."""
    p = sr.profile(g).select("nid", F.when(F.col("out") > 0, F.col("weight") if weighted else F.col("out").cast("double")).alias("out"))
    return cut(p if g.node_table is None else g.nodes().join(p, "nid", "left"))


def _tile_pagerank(g: Graph, damping: float, tol: float | None, max_iter: int, dangling: str, weighted: bool) -> DataFrame:
    spark = g.store.spark
    nodes = _profile(g, weighted)
    n = nodes.count()
    share = (F.col("rank") / F.col("out")).alias("share")
    state, path = sr.write_vector(nodes.select("nid", "out", F.lit(1.0 / n if n else 0.0).alias("rank")).select("*", share))
    for _ in range(max_iter if n else 0):
        moved = sr.tile_mxv(g, (state, path), sr.PLUS_TIMES, True, unit=not weighted, columns=("share",)).select("nid", F.col("share").alias("in"))
        base = state.select("nid", "out").join(moved, "nid", "left")
        value = F.lit((1 - damping) / n) + damping * F.coalesce("in", F.lit(0.0))
        if dangling == "uniform":
            lost = state.where("out IS NULL").agg(F.coalesce(F.sum("rank"), F.lit(0.0)).alias("lost"))
            base = base.crossJoin(F.broadcast(lost))  # one row
            value = value + damping * F.col("lost") / n
        new, new_path = sr.write_vector(base.select("nid", "out", value.alias("rank")).select("*", share))
        near = tol is not None and (state.select("nid", F.col("rank").alias("old")).join(new, "nid").agg(F.sum(F.abs(F.col("rank") - F.col("old")))).first()[0] or 0.0) <= tol
        drop(spark, path)
        state, path = new, new_path
        if near:
            break
    return state.select("nid", "rank")


def rwr(g: Graph, seeds: DataFrame, restart: float = 0.15, max_iter: int = 10, weighted: bool = False) -> DataFrame:
    """(qid, nid, score) for seeds (qid, nid): walks that return to a seed of their query with probability `restart`, and from sinks."""
    tiles = g.store is not None and seeds.schema["qid"].dataType.typeName() in ("byte", "short", "integer", "long")
    if tiles:
        out = _profile(g, weighted).where("out IS NOT NULL")
        alive = out.select("nid")
    else:
        t = _transitions(g, weighted)
        alive = t.select(F.col("src").alias("nid")).distinct()
    size = seeds.groupBy("qid").agg(F.count("*").alias("c"))
    home = cut(seeds.distinct().join(size, "qid").select("qid", "nid", (1.0 / F.col("c")).alias("home")))
    c = 1 - restart

    def walked(r: DataFrame) -> DataFrame:
        if tiles:
            x = r.join(out, "nid").select(F.col("qid").cast("long").alias("qid"), "nid", (F.col("score") / F.col("out")).alias("in"))
            return sr.tile_mxv(g, x, sr.PLUS_TIMES, True, unit=not weighted, columns=("in",), batch=True)
        return r.join(t, r.nid == t.src).groupBy("qid", F.col("dst").alias("nid")).agg(F.sum(F.col("score") * F.col("t")).alias("in"))

    def step(r: DataFrame, _: int) -> DataFrame:
        moved = walked(r)
        lost = r.join(alive, "nid", "left_anti").groupBy("qid").agg(F.sum("score").alias("lost"))
        back = home.join(lost, "qid", "left").select("qid", "nid", ((F.lit(restart) + c * F.coalesce("lost", F.lit(0.0))) * F.col("home")).alias("s"))
        return moved.select("qid", "nid", (c * F.col("in")).alias("s")).union(back).groupBy("qid", "nid").agg(F.sum("s").alias("score"))

    return fixpoint(step, home.select("qid", "nid", F.col("home").alias("score")), max_iter=max_iter, checkpoint_every=1)


def _steps(edges: DataFrame, direction: str) -> DataFrame:
    """(u, v): from u one reaches v."""
    out = edges.select(F.col("src").alias("u"), F.col("dst").alias("v"))
    back = edges.select(F.col("dst").alias("u"), F.col("src").alias("v"))
    return {"out": out, "in": back, "both": out.union(back)}[direction].where("u <> v").distinct()


def radius_exact(g: Graph, quantile: float = 0.9, direction: str = "out") -> DataFrame:
    """(nid, radius): the first h with at least quantile of the nodes that are ever reached; 0 for a node that reaches none. All-source BFS on graphs of any
    size (see reach): time follows the number of pairs of a node and a node that it reaches; for components too large for a task, rounds the longest distance."""
    per = reach.counts(g.nodes(), cut(_steps(g.edges(), direction)))
    w = Window.partitionBy("a").orderBy("h")
    total = Window.partitionBy("a")
    cum = per.select("a", "h", F.sum("c").over(w).alias("n"), F.sum("c").over(total).alias("all"))
    return cum.where(F.col("n") >= quantile * F.col("all")).groupBy(F.col("a").alias("nid")).agg(F.min("h").alias("radius"))


def diameter(radii: DataFrame) -> DataFrame:
    return radii.agg(F.max("radius").alias("diameter"))


def effective_diameter(g: Graph, direction: str = "out", quantile: float = 0.9) -> DataFrame:
    """One row: the interpolated number of steps within which `quantile` of the connected pairs lie."""
    nodes = cut(g.nodes())
    step = cut(_steps(g.edges(), direction))
    seen = cut(nodes.select(F.col("nid").alias("a"), F.col("nid").alias("b")))
    frontier, counts, h = seen, [], 0
    while True:
        h += 1
        new = cut(frontier.join(step, F.col("b") == F.col("u")).select("a", F.col("v").alias("b")).distinct().join(seen, ["a", "b"], "left_anti"))
        c = new.count()
        if not c:
            break
        counts.append(c)
        seen = cut(seen.union(new))
        frontier = new
    total, run, value = sum(counts), 0, 0.0
    for k, c in enumerate(counts, 1):
        if run + c >= quantile * total:
            value = k - 1 + (quantile * total - run) / c
            break
        run += c
    return nodes.sparkSession.createDataFrame([(float(value), total)], "effective_diameter double, pairs bigint")


def sketch_masks(nodes: DataFrame, masks: int) -> DataFrame:
    """(nid, m0, m1, ...): one bit a mask, at a geometric position taken from md5(mask, node)."""
    def bit(j: int) -> Column:
        x = md5_int(str(j), F.col("nid"), digits=15)
        zeros = F.length(F.regexp_extract(F.reverse(F.lpad(F.bin(x), 60, "0")), "^0*", 0))
        return F.call_function("shiftleft", F.lit(1).cast("long"), zeros.cast("int")).alias(f"m{j}")

    return nodes.select("nid", *[bit(j) for j in range(masks)])


def _near(g: Graph, names: list[str], direction: str, step: DataFrame | None) -> Callable[[DataFrame], DataFrame]:
    """A round: masks of the nodes one step ahead, ORed; over step (u, v) or the tiles of a store."""
    if step is not None:
        return lambda state: step.join(state, F.col("v") == F.col("nid")).groupBy(F.col("u").alias("nid")).agg(*[F.bit_or(m).alias(m) for m in names])
    ways = {"out": [False], "in": [True], "both": [False, True]}[direction]

    def near(state: DataFrame) -> DataFrame:
        vector = sr.write_vector(state)
        parts = [sr.tile_mxv(g, vector, sr.BIT_OR, way, columns=tuple(names)) for way in ways]
        return parts[0] if len(parts) == 1 else parts[0].union(parts[1]).groupBy("nid").agg(*[F.bit_or(m).alias(m) for m in names])

    return near


def _sketched(state: DataFrame, near: Callable[[DataFrame], DataFrame], every: bool = True, max_rounds: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(nid, h, s): estimated number of nodes within h steps, for each round in which any mask changed (every=False: of the nodes whose masks changed); and the
    last (nid, reach). Rounds go on until no mask changes. Their rows are written, so that the plan stays as long as one round."""
    spark = state.sparkSession
    folder = scratch(spark, "sketched")
    names = [c for c in state.columns if c != "nid"]
    low = lambda m: F.length(F.regexp_extract(F.reverse(F.bin(m)), "^1*", 0))
    size = lambda: F.pow(F.lit(2.0), sum((low(F.col(m)) for m in names), F.lit(0)) / len(names)) / 0.77351

    def written(df: DataFrame, h: int) -> DataFrame:
        df.select("nid", F.lit(h).alias("h"), size().alias("s")).write.parquet(f"{folder}/{h}")
        return df

    path = scratch(spark, "masks")
    state.write.parquet(path)
    state = written(spark.read.schema(state.schema).parquet(path), 0)
    h = 0
    while max_rounds is None or h < max_rounds:
        h += 1
        met = near(state).select("nid", *[F.col(m).alias(f"x{m}") for m in names])
        ored = [F.col(m).bitwiseOR(F.coalesce(f"x{m}", F.lit(0).cast("long"))) for m in names]
        moved = reduce(lambda a, b: a | b, (x != F.col(m) for x, m in zip(ored, names))).alias("moved")
        new = state.join(met, "nid", "left").select("nid", *[x.alias(m) for x, m in zip(ored, names)], moved)
        new_path = scratch(spark, "masks")
        new.write.parquet(new_path)
        new = spark.read.schema(new.schema).parquet(new_path)
        if new.where("moved").isEmpty():
            drop(spark, new_path)
            break
        written(new if every else new.where("moved"), h)
        drop(spark, path)
        state, path = new.select("nid", *names), new_path
    return spark.read.schema("nid bigint, h int, s double").parquet(f"{folder}/*"), state.select("nid", size().alias("reach"))


def _masked(g: Graph, masks: int) -> DataFrame:
    return sketch_masks(g.nodes() if g.store is None or g.node_table is not None else sr.profile(g).select("nid"), masks)


def radius_sketch(g: Graph, masks: int = 32, quantile: float = 0.9, direction: str = "out", max_rounds: int | None = None) -> DataFrame:
    """(nid, radius, reach): as radius_exact with neighbourhood sizes estimated from bit masks that a round ORs along the edges, until no mask changes
    or for max_rounds. Without that limit, components of an edge table that fit a task are searched in arrays (see reach)."""
    def rounds(state: DataFrame, step: DataFrame | None) -> DataFrame:
        rows, last = _sketched(state, _near(g, [f"m{j}" for j in range(masks)], direction, step), False, max_rounds)
        return rows.join(last, "nid").where(F.col("s") >= quantile * F.col("reach")).groupBy("nid").agg(F.min("h").alias("radius"), F.first("reach").alias("reach"))

    state = _masked(g, masks)
    if g.store is not None:
        return rounds(state, None)
    step = cut(_steps(g.edges(), direction))
    return rounds(state, step) if max_rounds is not None else reach.sketch(cut(state), step, quantile, rounds)


def effective_diameter_sketch(g: Graph, masks: int = 32, direction: str = "out", quantile: float = 0.9, max_rounds: int | None = None) -> DataFrame:
    """One row (effective_diameter, pairs), both estimated: the interpolated h at which `quantile` of the connected pairs are within h steps. The sums of
    the rounds alone reach the driver."""
    near = _near(g, [f"m{j}" for j in range(masks)], direction, cut(_steps(g.edges(), direction)) if g.store is None else None)
    rows, _ = _sketched(_masked(g, masks), near, max_rounds=max_rounds)
    own = rows.where("h = 0").agg(F.sum("s")).first()[0] or 0.0
    within = [max(0.0, r["s"] - own) for r in rows.groupBy("h").agg(F.sum("s").alias("s")).orderBy("h").collect()]
    total, value = within[-1] if within else 0.0, 0.0
    for k in range(1, len(within)):
        if within[k] >= quantile * total:
            value = k - 1 + (quantile * total - within[k - 1]) / max(within[k] - within[k - 1], 1e-300)
            break
    return g.nodes().sparkSession.createDataFrame([(float(value), float(total))], "effective_diameter double, pairs double")


def radius_hll(g: Graph, quantile: float = 0.9, direction: str = "out", lg_k: int = 12, max_rounds: int = 256) -> DataFrame:
    """(nid, radius, reach) with HyperLogLog sketches in place of bit masks."""
    step = cut(_steps(g.edges(), direction))
    state = cut(g.nodes().groupBy("nid").agg(F.hll_sketch_agg("nid", lg_k).alias("s")))
    history = [state.select("nid", F.lit(0).alias("h"), F.hll_sketch_estimate("s").alias("c"))]
    total = None
    for h in range(1, max_rounds + 1):
        near = step.join(state, F.col("v") == F.col("nid")).select(F.col("u").alias("nid"), "s")
        new = cut(near.union(state).groupBy("nid").agg(F.hll_union_agg("s", False).alias("s")))
        counted = new.select("nid", F.lit(h).alias("h"), F.hll_sketch_estimate("s").alias("c"))
        now = counted.agg(F.sum("c")).first()[0]
        if now == total:
            break
        total = now
        history.append(counted)
        state = new
    rows = history[0]
    for x in history[1:]:
        rows = rows.union(x)
    last = state.select("nid", F.hll_sketch_estimate("s").alias("reach"))
    return rows.join(last, "nid").where(F.col("c") >= quantile * F.col("reach")).groupBy("nid").agg(F.min("h").alias("radius"), F.first("reach").alias("reach"))


def star_components(edges: DataFrame, nodes: DataFrame | None = None, max_rounds: int = 60) -> DataFrame:
    """(nid, label), label the smallest id: large-star and small-star in alternation, logarithmically many rounds."""
    stars = cut(edges.where("src <> dst").select(F.greatest("src", "dst").alias("u"), F.least("src", "dst").alias("v")).distinct())
    before = None
    for _ in range(max_rounds):
        both = stars.union(stars.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        stars = cut(small.union(least.select("u", F.col("m").alias("v"))).distinct())
        state = tuple(stars.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first())
        if state == before:
            break
        before = state
    else:
        raise RuntimeError("components did not converge")
    if nodes is None:
        nodes = edges.select(F.explode(F.array("src", "dst")).alias("nid")).distinct()
    return nodes.join(stars.select(F.col("u").alias("nid"), F.col("v").alias("label")), "nid", "left").select("nid", F.coalesce("label", "nid").alias("label"))


def propagate_components(edges: DataFrame, nodes: DataFrame | None = None, max_rounds: int = 10_000) -> DataFrame:
    """(nid, label) by passing on the smallest label until nothing changes: as many rounds as the diameter."""
    step = cut(_steps(edges, "both"))
    if nodes is None:
        nodes = edges.select(F.explode(F.array("src", "dst")).alias("nid")).distinct()
    label = cut(nodes.select("nid", F.col("nid").alias("label")))
    active = label
    for _ in range(max_rounds):
        low = active.join(step, F.col("nid") == F.col("u")).groupBy(F.col("v").alias("nid")).agg(F.min("label").alias("low"))
        new = cut(label.join(low, "nid", "left").select("nid", F.least("label", F.coalesce("low", "label")).alias("label"), (F.col("low") < F.col("label")).alias("moved")))
        active = new.where("moved").select("nid", "label")
        label = new.select("nid", "label")
        if active.isEmpty():
            break
    return label


def tile_components(g: Graph, max_rounds: int = 200) -> DataFrame:
    """(nid, label), label the smallest id, by min-label products on the tiles: nodes point at parents, a round takes the least grandparent among the
    neighbours, hooks it under the old parent and halves all paths, so that few rounds are needed. Ends when no grandparent changes."""
    nodes = sr.profile(g).select("nid") if g.node_table is None else g.nodes()
    state, path = sr.write_vector(nodes.select("nid", F.col("nid").alias("parent"), F.col("nid").alias("top")))
    spark = g.store.spark
    for _ in range(max_rounds):
        met = sr.tile_mxv(g, (state, path), sr.MIN_LABEL, False, columns=("top",)).union(sr.tile_mxv(g, (state, path), sr.MIN_LABEL, True, columns=("top",)))
        seen = cut(state.join(met.groupBy("nid").agg(F.min("top").alias("met")), "nid", "left"))
        hook = seen.where("met IS NOT NULL").groupBy(F.col("parent").alias("nid")).agg(F.min("met").alias("hook"))
        low = F.least("parent", "top", F.coalesce("met", "top"), F.coalesce("hook", "top"))
        new = cut(seen.join(hook, "nid", "left").select("nid", low.alias("parent"), F.col("top").alias("old")))
        above = new.select(F.col("nid").alias("_p"), F.col("parent").alias("top"))
        drop(spark, path)
        state, path = sr.write_vector(new.join(above, F.col("parent") == F.col("_p")).select("nid", "parent", "top", "old"))
        if state.where("top <> old").isEmpty():
            return state.select("nid", F.col("top").alias("label"))
        state = state.drop("old")
    raise RuntimeError("components did not converge")


def components(edges: DataFrame | Graph, nodes: DataFrame | None = None, method: str = "star") -> DataFrame:
    if isinstance(edges, Graph):
        if edges.store is not None and method == "star":
            return tile_components(edges)
        nodes = edges.nodes() if nodes is None else nodes
        edges = edges.edges()
    return {"star": star_components, "propagate": propagate_components}[method](edges, nodes)


def linerank(g: Graph, damping: float = 0.85, max_iter: int = 10) -> DataFrame:
    """(nid, rank): PageRank of the edges of the line graph without building it, summed over the edges at a node. A round: inflow of each node
    from the edges that end there, then each edge takes its source's inflow over the source's out-degree."""
    nodes = cut(sr.profile(g).select("nid", "out", "loops"))
    m = nodes.agg(F.coalesce(F.sum("out"), F.lit(0))).first()[0]
    if not m:
        return g.nodes().select("nid", F.lit(0.0).alias("rank"))
    # an edge's score depends on its source only, so the state is one value a source: score of each of its edges
    edges = None if g.store is not None else g.edges().select("src", "dst")

    def inflow(s: DataFrame) -> DataFrame:
        if edges is None:
            return sr.tile_mxv(g, s, sr.PLUS_TIMES, True, unit=True, columns=("score",)).select("nid", F.col("score").alias("in"))
        return edges.join(s.withColumnRenamed("nid", "src"), "src").groupBy(F.col("dst").alias("nid")).agg(F.sum("score").alias("in"))

    def step(s: DataFrame, _: int) -> DataFrame:
        flow = nodes.join(inflow(s), "nid", "left").select("nid", "out", F.coalesce("in", F.lit(0.0)).alias("in"))
        flow = cut(flow)
        lost = flow.where("out = 0").agg(F.coalesce(F.sum("in"), F.lit(0.0)).alias("lost"))
        value = F.lit((1 - damping) / m) + damping * F.col("in") / F.col("out") + damping * F.col("lost") / m
        return flow.where("out > 0").crossJoin(F.broadcast(lost)).select("nid", value.alias("score"))  # one row

    score = fixpoint(step, nodes.where("out > 0").select("nid", F.lit(1.0 / m).alias("score")), max_iter=max_iter, checkpoint_every=1)
    every = nodes.join(score, "nid", "left").join(inflow(score), "nid", "left")
    own = (F.col("out") - F.col("loops")) * F.coalesce("score", F.lit(0.0))  # a loop's score comes in with the inflow
    return every.select("nid", (own + F.coalesce("in", F.lit(0.0))).alias("rank"))
