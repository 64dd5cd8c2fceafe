"""Worked examples and hand-made graphs with known answers, on raw edges and on the store."""

import pytest
from pyspark.sql import functions as F

from edgetile import workloads
from edgetile.functions import codecs
from edgetile.iterate import cut, scratch
from edgetile.model import Graph
from edgetile.operators import apps, baselines, blocks, cost, incidence, order, reach, semiring
from edgetile.operators import global_queries as gq
from edgetile.operators import targeted as t
from edgetile.plans import planner, select
from edgetile.sources import ingest, store, synth


def graph(spark, pairs, nodes=None):
    rows = [(a, b, float(w[0]) if w else 1.0) for a, b, *w in pairs]
    e = spark.createDataFrame(rows, "src bigint, dst bigint, weight double")
    n = spark.createDataFrame([(v,) for v in nodes], "nid bigint") if nodes is not None else None
    return Graph(e, node_table=n)


def ids(df, *columns):
    return {tuple(r) if len(columns) > 1 else r[0] for r in df.select(*columns).collect()}


PATH = [(1, 2), (2, 3), (3, 4)]
STAR = [(0, i) for i in range(1, 6)]
TAIL = [(1, 2), (2, 3), (3, 1), (3, 4), (4, 5)]
WDIST = [(1, 2, 5), (1, 3, 1), (3, 2, 1), (2, 4, 1)]


def test_worked_example_measures(spark, sf):
    r = workloads.w10_worked_matrix(spark, sf).first()
    assert (r.m, r.raw_bits, r.raw_bits_real, r.entropy_bits, r.gamma_bits, r.gamma_bits_paper) == (4, 16, 12.68, 8.92, 10, 12)


def test_cliques(spark, sf):
    got = {r["order"]: (r.blocks, r.gamma_bits, r.entropy_bits, r.raw_bits) for r in workloads.w12_cliques(spark, sf).collect()}
    assert got == {"grouped": (3, 41, 31.358, 100), "interleaved": (4, 61, 57.780, 100)}


def test_grid_selection(spark, sf):
    got = {r.kind: r.grids for r in workloads.w11_grids(spark, sf).collect()}
    assert got["in"] == ["G1", "G4", "G7"] and got["out"] == ["G1", "G2", "G3"] and len(got["both"]) == 5 and len(got["global"]) == 9


def test_files_by_placement(spark):
    full = spark.range(36).select(F.floor(F.col("id") / 6).alias("p"), (F.col("id") % 6).alias("q"))
    expected = {"vertical": (6, 1, 6, 6), "horizontal": (6, 6, 1, 6), "grid": (9, 3, 3, 5)}
    for name, files in (("vertical", 6), ("horizontal", 6), ("grid", 9)):
        gr, gc = blocks.placement(name, 6, files)
        placed = full.select(gr.alias("gr"), gc.alias("gc"))
        a, b = {"vertical": (6, 1), "horizontal": (1, 6), "grid": (2, 2)}[name]
        m = {"width": 1, "width_dst": 1, "rows_per_grid": a, "cols_per_grid": b, "grid_rows": 6 // a, "grid_cols": 6 // b}
        assert tuple(cost.files_touched(placed, m, k, [1]) for k in ("global", "in", "out", "both")) == expected[name]


def test_k_neighbors_modes(spark):
    g = graph(spark, PATH)
    assert ids(t.k_neighbors(g, 4, 3, "in"), "nid") == {1, 2, 3}
    assert ids(t.k_neighbors(g, 4, 3, "in", "exact"), "nid") == {1}
    assert ids(t.k_neighbors(g, 4, 3, "in", "last_two"), "nid") == {1, 2}
    assert ids(t.k_neighbors(g, 99, 3, "in"), "nid") == set()


def test_radius_of_a_path(spark):
    g = graph(spark, PATH)
    r = dict(ids(gq.radius_exact(g, 1.0, "in"), "nid", "radius"))
    assert r == {4: 3, 3: 2, 2: 1, 1: 0}
    assert ids(gq.diameter(gq.radius_exact(graph(spark, [(1, 2), (2, 3), (3, 1)]), 1.0)), "diameter") == {2}


def test_k_core(spark):
    assert ids(t.k_core(graph(spark, STAR), 2, "single_pass"), "nid") == {0}
    assert ids(t.k_core(graph(spark, STAR), 2), "nid") == set()
    assert ids(t.k_core(graph(spark, TAIL), 2, "single_pass"), "nid") == {1, 2, 3, 4}
    assert ids(t.k_core(graph(spark, TAIL), 2), "nid") == {1, 2, 3}
    assert dict(ids(t.core_numbers(graph(spark, TAIL)), "nid", "core")) == {1: 2, 2: 2, 3: 2, 4: 1, 5: 1}
    assert len(ids(t.k_core(graph(spark, TAIL), 0), "nid")) == 5


def test_egonet_needs_two_selections(spark):
    e = graph(spark, [(1, 2), (1, 3), (2, 3), (3, 4)])
    s = store.write(e.table, scratch(spark, "ego"), 5, 1, files=25)
    g = Graph(None, 5, None, s)
    assert ids(t.egonet(g, 1), "src", "dst") == {(1, 2), (1, 3), (2, 3)} == ids(t.egonet(e, 1, method="count"), "src", "dst")
    one_phase = incidence.semijoin(s.edges("both", [1]), t.node_frame(g, [1, 2, 3]))
    assert (2, 3) not in ids(one_phase, "src", "dst")


def test_parallel_edges(spark):
    e = spark.createDataFrame([(1, 1), (1, 2), (1, 2), (2, 3)], "src bigint, dst bigint").withColumn("weight", F.lit(1.0))
    q = spark.createDataFrame([(1,), (2,)], "nid bigint")
    hits = {(r.src, r.dst): r.hits for r in incidence.mxv(e, q).collect()}
    assert hits[1, 2] == 4  # the count alone would lose the edge
    clean = ingest.edges(e)
    assert {(r.src, r.dst): r.hits for r in incidence.mxv(clean, q).collect()} == {(1, 1): 2, (1, 2): 2, (2, 3): 1}
    assert ids(incidence.count_to_two(clean, q), "src", "dst") == {(1, 1), (1, 2)} == ids(incidence.semijoin(clean, q), "src", "dst")
    assert ids(baselines.induced_by_incidence(clean, baselines.materialized_incidence(clean), q), "src", "dst") == {(1, 1), (1, 2)}


def test_distances(spark):
    g = graph(spark, WDIST)
    want = {1: {1: 0, 2: 5, 3: 1}, 2: {1: 0, 2: 2, 3: 1, 4: 6}, 3: {1: 0, 2: 2, 3: 1, 4: 3}}
    for k, d in want.items():
        assert dict(ids(t.sssp(g, 1, k), "nid", "dist")) == d
    assert dict(ids(t.sssp(g, 1, 2, keep=False), "nid", "dist")) == {2: 2, 4: 6}
    assert dict(ids(t.sssp(g, 4, 3, "to"), "nid", "dist")) == {4: 0, 2: 1, 3: 2, 1: 3}
    with pytest.raises(ValueError):
        t.sssp(graph(spark, [(1, 2, -1)]), 1, 2)


def test_cross_edges(spark):
    g = graph(spark, [(1, 2), (1, 3), (4, 2), (3, 4), (4, 5)])
    for m in ("difference", "direct"):
        assert ids(t.cross_edges(g, [1, 2], [3, 4], m), "src", "dst") == {(1, 3), (4, 2)}
    with pytest.raises(ValueError):
        t.cross_edges(g, [1, 2], [2, 3])


def test_ranks(spark):
    g = graph(spark, [(1, 2), (2, 3), (3, 1)])
    assert all(abs(r.rank - 1 / 3) < 1e-12 for r in gq.pagerank(g).collect())
    assert len({round(r.rank, 12) for r in gq.linerank(g).collect()}) == 1
    sink = graph(spark, [(1, 2)])
    assert abs(sum(r.rank for r in gq.pagerank(sink).collect()) - 1) < 1e-12
    assert sum(r.rank for r in gq.pagerank(sink, dangling="drop").collect()) < 1
    tol = gq.pagerank(g, tol=1e-9, max_iter=50)
    assert abs(sum(r.rank for r in tol.collect()) - 1) < 1e-9


def test_linerank_is_pagerank_of_the_line_graph(spark):
    g = graph(spark, [(1, 2), (2, 3), (3, 1), (3, 3), (1, 4), (4, 5), (2, 5)])
    a, b = ({r.nid: r.rank for r in f(g).collect()} for f in (gq.linerank, baselines.linerank_explicit))
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-12 for k in a)


def test_empty_single_isolated(spark):
    empty = graph(spark, [])
    assert gq.pagerank(empty).count() == gq.components(empty).count() == t.k_core(empty, 2).count() == gq.linerank(empty).count() == t.egonet(empty, 1).count() == 0
    loop = graph(spark, [(7, 7)])
    assert ids(gq.components(loop), "nid", "label") == {(7, 7)}
    assert ids(t.egonet(loop, 7), "src", "dst") == {(7, 7)}
    lonely = graph(spark, [(1, 2)], nodes=[1, 2, 3])
    assert (3, 3) in ids(gq.components(lonely), "nid", "label")
    assert {r.nid for r in gq.pagerank(lonely).collect()} == {1, 2, 3}
    assert (3, 0) in ids(gq.degrees(lonely), "nid", "degree")


def test_components_methods_agree(spark):
    g = graph(spark, [(i, i + 1) for i in range(20) if i != 9] + [(30, 31), (31, 32)])
    assert ids(gq.components(g), "nid", "label") == ids(gq.components(g, method="propagate"), "nid", "label")


@pytest.mark.parametrize("codec", ["raw", "zip", "gamma", "auto"])
def test_store_gives_the_edges_back(spark, codec):
    k = synth.kron(spark, 3)
    for place in ("grid", "vertical", "horizontal"):
        s = store.write(k.withColumn("weight", F.col("src") + 0.5), scratch(spark, "s"), 27, 4, codec, place, files=9, width_dst=5)
        back = store.open(spark, s.path).edges()
        assert {tuple(r) for r in back.collect()} == {(r.src, r.dst, r.src + 0.5) for r in k.collect()}


def test_answers_do_not_depend_on_the_scheme(spark, sf):
    from edgetile.sources import graphs

    e = graphs.user_flow(spark, sf)
    seen = set()
    for scheme in store.SCHEMES:
        for ordering in ("identity", "shingle"):
            g, m = store.build(e, scheme, width=4, ordering=ordering)
            v = m.where("ext = 3").first().nid
            seen.add(frozenset(ids(order.restore(t.neighbors(g, v, "both"), m, "nid"), "nid")))
    assert len(seen) == 1


def test_plan_prunes_files(spark):
    s = store.write(synth.kron(spark, 4), scratch(spark, "p"), 81, 9, files=9)
    assert s.files().count() > s.files("in", [40]).count() == len({(r, c) for r, c in select.grids(s.manifest, "in", [40])} & {(r.gr, r.gc) for r in s.blocks().select("gr", "gc").distinct().collect()})
    text = s.blocks("in", [40])._jdf.queryExecution().toString()
    assert "PartitionFilters: [" in text and "gc#" in text.split("PartitionFilters: [")[1].split("]")[0]
    p = planner.compile_query(Graph(None, 81, None, s), "neighbors", v=40, direction="in")
    assert "of 9 grids" in p.explain() and p.run().count() == t.neighbors(Graph(synth.kron(spark, 4)), 40, "in").count()


def test_block_product(spark):
    k = synth.kron(spark, 3)
    s = store.write(k, scratch(spark, "b"), 27, 4, files=4)
    v = spark.createDataFrame([(i, float(i)) for i in range(1, 27, 3)], "nid bigint, val double")
    for tr in (False, True):
        a = {(r.nid, r.val) for r in semiring.block_mxv(Graph(None, 27, None, s), v, tr).collect()}
        assert a == {(r.nid, r.val) for r in semiring.mxv(k, v, semiring.PLUS_TIMES, tr).collect()}


def test_generators(spark):
    assert synth.kron(spark, 2).count() == 49 and synth.kron(spark, 2).distinct().count() == 49
    import numpy as np

    m = np.zeros((3, 3), int)
    for r, c in synth.SEED:
        m[r, c] = 1
    assert {(r.src, r.dst) for r in synth.kron(spark, 2).collect()} == set(zip(*map(list, np.nonzero(np.kron(m, m)))))
    u = synth.uniform(spark, 50, 300)
    assert u.count() == u.select("src", "dst").distinct().count() == 300


def test_tile_split_and_skew(spark):
    hub = spark.range(100_000).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), F.lit(1.0).alias("weight"))
    tiles = blocks.tile(hub, 100_000, 100_000, max_edges_per_tile=1_000_000_000)
    gr, gc = blocks.grid(1)
    assert codecs.encode(tiles.withColumns({"gr": gr, "gc": gc}), "gamma").count() == 10
    assert cost.skew(tiles).first().max_edges == 100_000


def test_validation(spark):
    raw = spark.createDataFrame([("1", "2", "1"), (None, "2", "1"), ("a", "2", "1"), ("-1", "2", "1"), ("1", "2", "x")], "src string, dst string, weight string")
    good, bad = ingest.validate(raw)
    assert good.count() == 1 and sorted(r.reason for r in bad.collect()) == ["end is no integer", "negative end", "null end", "weight is no number"]


def test_orderings_cover_all_nodes(spark):
    g = graph(spark, TAIL)
    for name in ("identity", "shuffled", "lexicographic", "shingle", "hub_peel", "community"):
        m = order.ORDERINGS[name](g.table)
        assert sorted(r.nid for r in m.collect()) == list(range(5)), name


def test_sketches(spark):
    g = graph(spark, [(i, i + 1) for i in range(10)])
    exact = gq.radius_exact(g)
    for sketch in (gq.radius_sketch(g, 64), gq.radius_hll(g)):
        assert cost.radius_error(exact, sketch).first().mean_absolute_error < 2.5


def test_apps(spark):
    g = graph(spark, TAIL)
    assert apps.core_layout(g).count() == 5
    sets = spark.createDataFrame([("a", 1), ("a", 2), ("a", 3)], "qid string, nid bigint")
    r = apps.isolation(g, sets).first()
    assert (r.inside, r.outside) == (3, 1)
    assert apps.ego_features(g, [3]).first().edges == 4


def test_storage_shape(spark, sf):
    """Clustered and compressed is smallest on the web graph; kron < permuted < uniform."""
    r = {x.graph: x.gamma_bits for x in workloads.w3_structure(spark, sf).collect()}
    assert r["kron"] == 34447 and r["kron"] < r["kron_permuted"] and r["kron"] < r["uniform"]
    d = [x.gamma_bits_per_edge for x in workloads.w2_density(spark, sf).orderBy("density").collect()]
    assert d == sorted(d, reverse=True)


# ---------------------------------------------------------------- tiles stay where they are
def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_no_exchange_carries_a_tile(spark, tmp_path):
    s = store.write(synth.kron(spark, 4), str(tmp_path / "s"), 81, 9, files=9)
    g = Graph(None, 81, None, s)
    v = spark.range(81).select(F.col("id").alias("nid"), F.lit(1.0).alias("val"))
    for plan in (_plan(semiring.tile_mxv(g, v)), _plan(semiring.profile(g))):
        exchanges = [line for line in plan.splitlines() if "Exchange" in line]
        assert len(exchanges) == 1 and "hashpartitioning(nid" in exchanges[0]
        below = plan[plan.index("Exchange") :]
        assert "MapInArrow" in below and "payload" not in exchanges[0]


def test_products_on_tiles_equal_those_on_edges(spark, tmp_path):
    r = __import__("random").Random(3)
    rows = [(r.randrange(60), r.randrange(60), float(r.randint(1, 9)) if r.random() < 0.5 else 0.5) for _ in range(400)]
    e = spark.createDataFrame([(*k, w) for k, w in sorted({(a, b): w for a, b, w in rows}.items())], "src bigint, dst bigint, weight double")
    s = store.write(e, str(tmp_path / "s"), 60, 7, files=9, max_edges_per_tile=3)
    assert s.blocks().groupBy("p", "q", "chunk").count().where("count > 1").isEmpty() and s.blocks().agg(F.max("m")).first()[0] == 3
    g = Graph(None, 60, None, s)
    assert ids(s.edges(), "src", "dst", "weight") == ids(e, "src", "dst", "weight")
    v = spark.createDataFrame([(q, n, float(n % 7 + q)) for q in (1, 2) for n in range(0, 60, 2)], "qid bigint, nid bigint, val double")
    for ring in (semiring.PLUS_TIMES, semiring.MIN_PLUS, semiring.MIN_LABEL):
        for way in (False, True):
            a = {(x.qid, x.nid): round(x.val, 9) for x in semiring.tile_mxv(g, v, ring, way, batch=True).collect()}
            b = {(x.qid, x.nid): round(x.val, 9) for x in semiring.mxv(e, v, ring, way).collect()}
            assert a == b
    empty = semiring.tile_mxv(g, v.where("nid < 0").drop("qid"))
    assert empty.count() == 0
    with pytest.raises(ValueError):
        semiring.tile_mxv(g, v.drop("qid"), semiring.Semiring(lambda w, x: w * x, F.max, lambda a, b: b, 0.0))


def test_components_on_tiles(spark, tmp_path):
    r = __import__("random").Random(8)
    pairs = {(a, a + 1) for a in range(0, 60) if a % 13} | {(r.randrange(100, 160), r.randrange(100, 160)) for _ in range(25)} | {(170, 170)}
    e = spark.createDataFrame(sorted(pairs), "src bigint, dst bigint").withColumn("weight", F.lit(1.0))
    s = store.write(e, str(tmp_path / "s"), 200, 16, files=4)
    assert ids(gq.components(Graph(None, 200, None, s)), "nid", "label") == ids(gq.components(Graph(e)), "nid", "label")
    nodes = spark.range(200).withColumnRenamed("id", "nid")
    assert ids(gq.components(Graph(None, 200, nodes, s)), "nid", "label") == ids(gq.components(Graph(e, node_table=nodes)), "nid", "label")


def test_selection_names_no_nodes(spark, tmp_path):
    """A set of many nodes becomes grid rows and columns; few blocks are named, many are not."""
    s = store.write(synth.kron(spark, 5), str(tmp_path / "s"), 243, 3, files=9)
    at = select.places(s.manifest, spark.range(0, 81).withColumnRenamed("id", "nid"))
    assert at["gr"] == [0] and at["gc"] == [0] and at["p"] == list(range(27))
    plan = _plan(s.blocks("induced", places=at))
    assert "PartitionFilters" in plan and len(s.edges("induced", places=at).collect()) == 7**4
    at = select.places(s.manifest | {"width": 1, "width_dst": 1, "rows_per_grid": 81, "cols_per_grid": 81}, spark.range(0, 5000).withColumnRenamed("id", "nid"))
    assert at["p"] is None and at["q"] is None and len(at["gr"]) == 62
    assert select.predicate(s.manifest, "out", at=at)[1] is None


def test_edges_are_filtered_in_the_decoder(spark, tmp_path):
    s = store.write(synth.kron(spark, 3), str(tmp_path / "s"), 27, 27, files=1)
    assert {r.src for r in s.edges("out", [4]).collect()} == {4}
    assert all(4 in (r.src, r.dst) for r in s.edges("both", [4]).collect())


def test_equal_blocks_are_stored_each(spark, tmp_path):
    """The blocks of a Kronecker graph are alike: the files hold every one, so bytes on disk are never below those of the codes."""
    s = store.write(synth.kron(spark, 7), str(tmp_path / "s"), 3**7, 729, files=1)
    assert s.blocks().count() == 7 and s.blocks().select("payload").distinct().count() == 1
    r = cost.stored(Graph(None, 3**7, None, s)).first()
    assert r.meta_bytes > 0 and r.file_bytes > r.payload_bytes


def chains(spark):
    """10,001 paths of three nodes."""
    s = spark.range(10_001).select((F.col("id") * 3).alias("src")).select(F.explode(F.array("src", F.col("src") + 1)).alias("src"))
    return Graph(s.select("src", (F.col("src") + 1).alias("dst"), F.lit(1.0).alias("weight")))


def test_exact_diameter_of_many_nodes(spark):
    assert ids(gq.diameter(gq.radius_exact(chains(spark), 1.0)), "diameter") == {2}


def test_reach_of_large_and_small_components(spark):
    """A path of 70 nodes (more than a word of targets), a cycle and a fork: by arrays and by joins alike."""
    pairs = [(i, i + 1) for i in range(69)] + [(100, 101), (101, 102), (102, 100)] + [(200, 201), (200, 202)]
    nodes, step = graph(spark, pairs).nodes(), spark.createDataFrame(pairs, "u bigint, v bigint")
    want = {(i, h, 1) for i in range(70) for h in range(70 - i)} | {(i, h, 1) for i in (100, 101, 102) for h in range(3)} | {(200, 0, 1), (201, 0, 1), (202, 0, 1), (200, 1, 2)}
    assert ids(reach.counts(nodes, step), "a", "h", "c") == want
    star = pairs[69:]
    assert ids(reach.counts(graph(spark, star).nodes(), spark.createDataFrame(star, "u bigint, v bigint"), most_edges=2), "a", "h", "c") == {x for x in want if x[0] >= 100}


def test_exact_radii_of_many_nodes(spark):
    r = gq.radius_exact(chains(spark), 1.0)
    assert ids(r.groupBy((F.col("nid") % 3).alias("k"), "radius").count(), "k", "radius", "count") == {(0, 2, 10_001), (1, 1, 10_001), (2, 0, 10_001)}


def test_sketch_error_of_many_nodes(spark):
    exact = gq.radius_exact(chains(spark))
    assert tuple(cost.radius_error(exact, exact).first()) == (30_003, 0.0, 0.0)


def test_radius_profile_of_many_nodes(spark):
    assert ids(apps.radius_profile(chains(spark), quantile=1.0), "radius", "nodes") == {(2, 10_001), (1, 10_001), (0, 10_001)}


def scans(df):
    return df._jdf.queryExecution().executedPlan().toString().count("FileScan")


def test_targeted_steps_read_edges_once(spark):
    """Both directions in one reading of the edges; the rows as before, loops and double edges included."""
    g = Graph(cut(graph(spark, [*PATH, (2, 2), (3, 2), (4, 5)]).table))
    near = t.neighbors(g, 2, "both", include_self=True)
    assert scans(near) == 1 and ids(near, "nid") == {1, 2, 3}
    two = t.k_neighbors(g, 2, 2, "both", include_self=True)
    assert ids(two, "nid", "step") == {(2, 0), (1, 1), (3, 1), (4, 2)}
    assert scans(t._step(g, t.node_frame(g, [2]), "both")) == 1


def test_schemes_share_orders_and_tiles(spark):
    e = synth.kron(spark, 3)
    made = list(store.builds(e, [("RAW", None), ("NNB", None), ("CCB", None), ("CCB+GS", None), ("CCB", "zip")], 9, 9, "identity"))
    assert made[2][2].store is made[3][2].store and made[3][2].selection and not made[2][2].selection
    for s, codec, g, m in made:
        want, known = store.build(e, s, width=9, ordering="identity", codec=codec)
        assert ids(g.edges(), "src", "dst") == ids(want.edges(), "src", "dst") and ids(m, "ext", "nid") == ids(known, "ext", "nid")
        assert g.store is None or g.store.manifest["codec"] == want.store.manifest["codec"]


def orders_made(spark, monkeypatch, name):
    """How often a workload over one small graph orders its nodes, and its rows."""
    made = []
    number = store.number
    monkeypatch.setattr(store, "number", lambda *a, **kw: made.append(1) or number(*a, **kw))
    monkeypatch.setattr(workloads, "inputs", lambda spark, d: {"kron": (synth.kron(spark, 3), None, "identity", 9)})
    return workloads.QUERIES[name](spark, "").collect(), len(made)


def test_codecs_share_an_order(spark, monkeypatch):
    rows, made = orders_made(spark, monkeypatch, "w1_codecs")
    assert {(r.codec, r.edges) for r in rows} == {(c, 343) for c in ("raw", "zip", "gamma", "auto")} and made == 1


def test_storage_shares_orders(spark, monkeypatch):
    rows, made = orders_made(spark, monkeypatch, "w1_storage")
    assert {(r.scheme, r.edges) for r in rows} == {(s, 343) for s in workloads.SCHEMES} and made == 2


def test_pagerank_workload_shares_orders(spark, monkeypatch):
    rows, made = orders_made(spark, monkeypatch, "w5_pagerank")
    assert {r.scheme for r in rows} == set(workloads.SCHEMES) and made == 2


def test_sketched_radii_of_a_long_chain(spark):
    """More steps than the 256 rounds that sketches once stopped at, against the masks ORed by hand; and the same by joins."""
    edges = [(k, k + 1) for k in range(399)] + [(1_000, 1_001), (1_001, 1_002), (1_002, 1_000)]
    g = Graph(graph(spark, edges).table, None, spark.createDataFrame([(v,) for v in [*range(400), 1_000, 1_001, 1_002, 5_000]], "nid bigint"))
    mask = {r[0]: r[1:] for r in gq.sketch_masks(g.nodes(), 16).collect()}
    ahead = {k: list(range(k, 400)) for k in range(400)} | {5_000: [5_000]} | {1_000 + k: [1_000 + (k + j) % 3 for j in range(3)] for k in range(3)}
    want = {}
    for v, met in ahead.items():
        bits, sizes = [0] * 16, []
        for w in met:
            bits = [a | b for a, b in zip(bits, mask[w])]
            sizes.append(2 ** (sum((~b & b + 1).bit_length() - 1 for b in bits) / 16) / 0.77351)
        want[v] = next(h for h, s in enumerate(sizes) if s >= 0.9 * sizes[-1]), round(sizes[-1], 6)
    got = {r.nid: (r.radius, round(r.reach, 6)) for r in gq.radius_sketch(g, 16).collect()}
    assert got == want and max(h for h, _ in got.values()) > 256


def test_sketched_radii_by_joins(spark):
    g = graph(spark, [(k, k + 1) for k in range(6)] + [(10, 11), (11, 12), (12, 10), (12, 5)])
    want = ids(gq.radius_sketch(g, 8), "nid", "radius", "reach")
    assert ids(gq.radius_sketch(g, 8, max_rounds=20), "nid", "radius", "reach") == want and len(want) == 10
    state, step = gq.sketch_masks(g.nodes(), 8), g.edges().select(F.col("src").alias("u"), F.col("dst").alias("v"))
    nothing = spark.createDataFrame([], "nid bigint, radius int, reach double")
    left = lambda nodes, edges: nothing if edges.count() == 10 and nodes.count() == 10 else None
    assert reach.sketch(state, step, 0.9, left, most_nodes=3).count() == 0


def test_targeted_queries_join_no_more_than_they_need(spark):
    """The first step from a node is a filter, and the ends of an induced subgraph are looked up without sorting out repeated nodes."""
    g = graph(spark, TAIL + [(3, 3)])
    near = t.k_neighbors(g, 3, 1, "both", include_self=True)
    assert "Join" not in near._jdf.queryExecution().executedPlan().toString() and ids(near, "nid", "step") == {(3, 0), (1, 1), (2, 1), (4, 1)}
    assert ids(t.k_neighbors(g, 3, 2, "out", "exact", include_self=True), "nid") == {1, 2, 3, 4, 5}
    twice = t.induced_subgraph(g, spark.createDataFrame([(1,), (3,), (3,)], "nid bigint"))
    assert "Aggregate" not in twice._jdf.queryExecution().executedPlan().toString()
    assert sorted(tuple(r) for r in twice.select("src", "dst").collect()) == [(3, 1), (3, 3)]
    assert ids(t.egonet(g, 5), "src", "dst") == {(4, 5)}


def test_a_store_is_written_from_two_numbers_an_edge(spark, tmp_path):
    """The shuffle of a store carries a cell number and a weight; its rows are those of the tiles, for all placements, and where cells outnumber 63 bits."""
    r = __import__("random").Random(5)
    rows = sorted({(r.randrange(61), r.randrange(61)): float(r.randint(1, 3)) for _ in range(500)}.items())
    e = spark.createDataFrame([(*k, w) for k, w in rows], "src bigint, dst bigint, weight double")
    for rows_per, cols_per in ((3, 3), (2, 9), (9, 2)):
        coded = codecs.encode_edges(e, 61, 7, 8, rows_per, cols_per, "raw", most=5)
        exchange = [x for x in coded._jdf.queryExecution().executedPlan().toString().splitlines() if "Exchange" in x]
        assert len(exchange) == 1 and "rangepartitioning(shiftright(cell" in exchange[0]
        place = {"gr": F.floor(F.col("p") / rows_per).cast("long"), "gc": F.floor(F.col("q") / cols_per).cast("long")}
        plain = codecs.encode(blocks.tile(e, 61, 7, 61, 8).withColumns(place), "raw", most=5)
        columns = [x.split()[0] for x in codecs.BLOCK.split(", ")]
        assert ids(coded, *columns) == ids(plain, *columns)
    far = spark.createDataFrame([(1 << 33, 5, 2.0), (7, (1 << 33) + 1, 1.0)], "src bigint, dst bigint, weight double")
    assert ids(store.write(far, str(tmp_path / "far"), (1 << 33) + 2, 1 << 20).edges(), "src", "dst", "weight") == ids(far, "src", "dst", "weight")
    assert ids(store.write(e, str(tmp_path / "s"), 61, 7, m=len(rows)).edges(), "src", "dst", "weight") == ids(e, "src", "dst", "weight")


def test_prefixes_have_their_own_ids(spark, sf):
    """Each prefix as it is numbered by itself, from one hash of an edge and one reading of the nodes."""
    from edgetile.sources import graphs

    e = cut(graphs.supply(spark, sf).where("src < 4000"))
    for (got, n), share in zip(workloads.prefixes(e, (0.25, 0.5, 1.0)), (0.25, 0.5, 1.0)):
        part = e.where(synth.md5_int("prefix", F.col("src"), F.col("dst")) < int(share * 16**8))
        want = order.relabel(part, order.identity(part))
        assert ids(got, "src", "dst", "weight") == ids(want, "src", "dst", "weight") and got.count() == part.count()
        assert n == want.agg(F.max(F.greatest("src", "dst"))).first()[0] + 1


def test_supply_pairs_are_aggregated_after_their_shuffle(spark, sf, monkeypatch):
    """No first aggregation of pairs that are nearly all different, no broadcast of a table that grows, and tasks by the number of rows."""
    from edgetile import iterate
    from edgetile.sources import graphs

    monkeypatch.setattr(iterate, "TASK_ROWS", 100)
    e = graphs.supply(spark, sf)
    plan = e._jdf.queryExecution().executedPlan().toString()
    assert "Broadcast" not in plan and "REPARTITION_BY_NUM" in plan and plan.count("hashpartitioning(src") == 2
    rows = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    assert iterate.tasks_for(spark, rows) == -(-rows // 100) and iterate.tasks_for(spark, 10) is None
