"""Queries on the tile store without decoding it to a table, streams as batch-equal queries, and exact rows of the small experiments; each with SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import catalogue as c
from .catalogue import _FLOWN, _VECN, L, flow_store, picks, query, sql
from .iterate import cut, scratch
from .model import Graph
from .operators import apps, blocks, semiring
from .operators import global_queries as gq
from .sources import graphs, store
from .streaming import feed


# ---------------------------------------------------------------- the product on tiles
def _mxv_tiles(ring, transpose=False, integer=False):
    def run(spark, d):
        g, e = flow_store(spark, d)
        v = c.frame(spark, c.pick(e, 10), 1.0)
        if integer:
            v = v.withColumn("val", F.col("val").cast("long"))
        return semiring.block_mxv(g, v, transpose, ring)

    return run


for _name, _ring, _reduce, _t, _int in (
    ("plus_times", semiring.PLUS_TIMES, "sum(weight * val)", False, False), ("transposed", semiring.PLUS_TIMES, "sum(weight * val)", True, False), ("min_plus", semiring.MIN_PLUS, "min(weight + val)", False, False),
    ("or_and", semiring.OR_AND, "1e0", False, False), ("min_label", semiring.MIN_LABEL, "min(val)", False, False), ("bit_or", semiring.BIT_OR, "bit_or(CAST(val AS BIGINT))", False, True),
):
    _near, _far = ("src", "dst") if _t else ("dst", "src")
    _ring_run = _mxv_tiles(_ring, _t, _int)
    if _name == "or_and":
        _ring_run = lambda spark, d, f=_ring_run: f(spark, d).withColumn("val", F.lit(1.0))
    query(sql("flow", more=_FLOWN + ", " + _VECN, body=f"SELECT {_far} AS nid, {_reduce} AS val FROM fe JOIN v ON nid = {_near} GROUP BY {_far}"), f"mxv_tiles_{_name}")(_ring_run)


@query(sql("flow", more=_FLOWN, body="""SELECT nid, CAST(sum(o) AS BIGINT) AS out, CAST(sum(i) AS BIGINT) AS into, sum(w) AS weight, CAST(sum(l) AS BIGINT) AS loops FROM (
    SELECT src AS nid, 1 AS o, 0 AS i, weight AS w, CASE WHEN src = dst THEN 1 ELSE 0 END AS l FROM fe UNION ALL SELECT dst, 0, 1, 0, 0 FROM fe) GROUP BY nid"""))
def profile_ccb(spark, d):
    return semiring.profile(flow_store(spark, d)[0])


@query(sql("flow", more=_FLOWN, body="SELECT degree, count(*) AS nodes FROM (SELECT nid, count(*) AS degree FROM (SELECT src AS nid FROM fe UNION ALL SELECT dst FROM fe) GROUP BY nid) GROUP BY degree"))
def degree_distribution_ccb(spark, d):
    return gq.degree_distribution(flow_store(spark, d)[0], "both")


# ---------------------------------------------------------------- global queries on tiles
def web_store(spark, d) -> Graph:
    e, m = c.web(spark, d)
    n = m.count()
    return Graph(None, n, None, store.write(e, scratch(spark, "web"), n, L, files=9))


@query(sql("web", more=c._pr("web"), body=c._R))
def pagerank_web_ccb(spark, d):
    return c._rank(gq.pagerank(web_store(spark, d)))


@query(sql("web", more=c._pr("web", drop=True), body=c._R))
def pagerank_drop_ccb(spark, d):
    return c._rank(gq.pagerank(web_store(spark, d), dangling="drop"))


@query(sql("flow", more=_FLOWN + ", " + c._pr("fe", True), body=c._R))
def pagerank_weighted_ccb(spark, d):
    return c._rank(gq.pagerank(flow_store(spark, d)[0], weighted=True))


def _rwr_sql() -> str:
    text = c._rwr(3, False)
    return text.replace("CAST(nid AS VARCHAR) AS qid", "nid AS qid").replace(" flow ", " fe ").replace("FROM flow)", "FROM fe)").replace("FROM flow UNION", "FROM fe UNION")


@query(sql("flow", more=_FLOWN + ", " + _rwr_sql().replace("FROM flow", "FROM fe"), body="SELECT qid, nid, round(r, 9) AS score FROM r10"))
def rwr_ccb(spark, d):
    g, e = flow_store(spark, d)
    seeds = spark.createDataFrame([(v, v) for v in c.pick(e, 3)], "qid bigint, nid bigint")
    return gq.rwr(g, seeds).withColumn("score", F.round("score", 9))


@query(sql("flow", more=_FLOWN + ", " + c._lr("fe"), body=c._LR))
def linerank_ccb(spark, d):
    return c._rank(gq.linerank(flow_store(spark, d)[0]))


@query(sql("web", more=c._cc("web"), body=c._CC))
def components_web_ccb(spark, d):
    return gq.components(web_store(spark, d))


# ---------------------------------------------------------------- sketched radius, exact rows
MASKS, ROUNDS = 8, 12  # at most 12 rounds change a mask in the given tables


def _sketch_sql(e: str, every: bool = False) -> str:
    z = lambda x: f"(CASE WHEN {x} = 0 THEN 60 ELSE length(bin({x})) - length(rtrim(bin({x}), '0')) END)"
    h = lambda j: f"CAST('0x' || substr(md5('{j},' || CAST(nid AS VARCHAR)), 1, 15) AS BIGINT)"
    low = " + ".join(f"(length(bin(m{j})) - length(rtrim(bin(m{j}), '1')))" for j in range(MASKS))
    parts = ["s0 AS MATERIALIZED (SELECT nid, " + ", ".join(f"CAST(1 AS BIGINT) << {z(h(j))} AS m{j}" for j in range(MASKS)) + f" FROM (SELECT src AS nid FROM {e} UNION SELECT dst FROM {e}))"]
    near = ", ".join(f"bit_or(m{j}) AS x{j}" for j in range(MASKS))
    for k in range(ROUNDS):
        parts.append(f"s{k + 1} AS MATERIALIZED (SELECT s.nid, " + ", ".join(f"m{j} | coalesce(x{j}, 0) AS m{j}" for j in range(MASKS)) + f" FROM s{k} s LEFT JOIN (SELECT src, {near} FROM {e} JOIN s{k} ON dst = nid GROUP BY src) n ON n.src = s.nid)")
    size = f"pow(2e0, ({low}) / CAST({MASKS} AS DOUBLE)) / 0.77351e0"
    parts.append("hs AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT nid, {k} AS h, {size} AS s FROM s{k}" for k in range(ROUNDS + 1)) + ")")
    return ", ".join(parts)


_RADIUS = f"SELECT nid, CAST(min(h) AS INTEGER) AS radius, round(any_value(reach), 6) AS reach FROM (SELECT hs.*, max(CASE WHEN h = {ROUNDS} THEN s END) OVER (PARTITION BY nid) AS reach FROM hs) WHERE s >= 0.9e0 * reach GROUP BY nid"


def _radius(df):
    return df.select("nid", "radius", F.round("reach", 6).alias("reach"))


@query(sql("flow", more=_sketch_sql("flow"), body=_RADIUS))
def radius_fm(spark, d):
    return _radius(gq.radius_sketch(Graph(cut(graphs.user_flow(spark, d))), MASKS))


@query(sql("flow", more=_FLOWN + ", " + _sketch_sql("fe"), body=_RADIUS))
def radius_fm_ccb(spark, d):
    return _radius(gq.radius_sketch(flow_store(spark, d)[0], MASKS))


@query(sql("flow", more=_FLOWN + ", " + _sketch_sql("fe") + """, tt AS MATERIALIZED (SELECT h, sum(s) - (SELECT sum(s) FROM hs WHERE h = 0) AS s FROM hs GROUP BY h),
    st AS (SELECT h, s, lag(s) OVER (ORDER BY h) AS b, max(s) OVER () AS t FROM tt)""", body="SELECT round(h - 1 + (0.9e0 * t - b) / (s - b), 6) AS effective_diameter, round(t, 6) AS pairs FROM st WHERE h > 0 AND s >= 0.9e0 * t ORDER BY h LIMIT 1"))
def diameter_sketch_ccb(spark, d):
    r = gq.effective_diameter_sketch(flow_store(spark, d)[0], MASKS)
    return r.select(F.round("effective_diameter", 6).alias("effective_diameter"), F.round("pairs", 6).alias("pairs"))


# ---------------------------------------------------------------- deterministic queries that had no SQL
_COS = "list_dot_product(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) / (sqrt(list_dot_product(CAST(a.embedding AS DOUBLE[]), CAST(a.embedding AS DOUBLE[]))) * sqrt(list_dot_product(CAST(b.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[]))))"


@query(f"SELECT src, dst, round(weight, 6) AS weight FROM (SELECT a.vec_id AS src, b.vec_id AS dst, {_COS} AS weight FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id < b.vec_id) WHERE weight > 0.3")
def edges_vec_near(spark, d):
    return graphs.vec_near(spark, d).withColumn("weight", F.round("weight", 6))


def _edge_diversity_sql() -> str:
    pairs = "pk AS MATERIALIZED (SELECT nid, row_number() OVER (ORDER BY md5(CAST(nid AS VARCHAR))) - 1 AS k FROM q), en AS (SELECT a.nid AS a, b.nid AS b FROM pk a JOIN pk b ON b.k = a.k + 1 AND a.k % 2 = 0)"
    text = c._rwr(4, False).split(", sd AS MATERIALIZED", 1)
    rest = text[1].split(", hm AS MATERIALIZED", 1)[1]
    return f"{text[0]}, {pairs}, sd AS MATERIALIZED (SELECT a || '-' || b AS qid, unnest([a, b]) AS nid FROM en), hm AS MATERIALIZED{rest}"


@query(sql("flow", more=_edge_diversity_sql() + """, near AS (SELECT qid, nid FROM sd UNION SELECT qid, dst FROM flow JOIN sd ON src = nid UNION SELECT qid, src FROM flow JOIN sd ON dst = nid),
    sc AS (SELECT near.qid, coalesce(r, 0) / sum(coalesce(r, 0)) OVER (PARTITION BY near.qid) AS p FROM near LEFT JOIN r10 ON near.qid = r10.qid AND near.nid = r10.nid)""",
    body="SELECT qid, round(sum(CASE WHEN p > 0 THEN -p * log2(p) ELSE 0 END), 9) AS entropy, round(var_pop(p), 9) AS variance FROM sc GROUP BY qid"))
def rwr_edge_diversity(spark, d):
    e = cut(graphs.user_flow(spark, d))
    v = c.pick(e, 4)
    r = apps.edge_diversity(Graph(e), [(v[0], v[1]), (v[2], v[3])])
    return r.select("qid", F.round("entropy", 9).alias("entropy"), F.round("variance", 9).alias("variance"))


@query(sql("chain", more=c._cores("chain", 2, 9) + ", " + c._cc("chain"), body="SELECT nid, core, label AS component FROM (SELECT nid, CAST(max(core) AS INTEGER) AS core FROM (SELECT * FROM kk1 UNION ALL SELECT * FROM kk2) GROUP BY nid) JOIN (SELECT nid, min(b) AS label FROM re GROUP BY nid) USING (nid)"))
def core_layout(spark, d):
    return apps.core_layout(Graph(cut(graphs.turn_chain(spark, d))))


@query(sql("share", more=picks("share", 40, "q"), body="SELECT src, dst, weight, n1.source AS src_source, n2.source AS dst_source FROM share JOIN documents n1 ON n1.doc_id = src JOIN documents n2 ON n2.doc_id = dst WHERE src IN (SELECT nid FROM q) AND dst IN (SELECT nid FROM q)"))
def subgraph_view(spark, d):
    """The induced subgraph of some documents with their sources, for display."""
    e = cut(graphs.doc_share(spark, d))
    a = graphs.load(spark, d, "documents").select(F.col("doc_id").alias("nid"), "source")
    return apps.subgraph_view(Graph(e), c.frame(spark, c.pick(e, 40)), a).select("src", "dst", "weight", "src_source", "dst_source")


# ---------------------------------------------------------------- two-way clustering: columns ordered by themselves
def _two_way() -> str:
    lp, lq = "least(16, (SELECT count(*) FROM rm) - p * 16)", "least(16, (SELECT count(*) FROM cm) - q * 16)"
    return f"""rm AS MATERIALIZED (SELECT src AS ext, row_number() OVER (ORDER BY d DESC, src) - 1 AS nid FROM (SELECT src, count(*) AS d FROM ps GROUP BY src)),
    cm AS MATERIALIZED (SELECT dst AS ext, row_number() OVER (ORDER BY d DESC, dst) - 1 AS nid FROM (SELECT dst, count(*) AS d FROM ps GROUP BY dst)),
    tl AS MATERIALIZED (SELECT rm.nid // 16 AS p, cm.nid // 16 AS q FROM ps JOIN rm ON rm.ext = src JOIN cm ON cm.ext = dst)"""


@query(sql("ps", more=_two_way(), body="SELECT p, q, count(*) AS m FROM tl GROUP BY p, q"))
def tiles_two_way(spark, d):
    """A bipartite graph with rows and columns numbered apart, each by its own degree, and rectangular blocks."""
    return two_way_tiles(spark, d).groupBy("p", "q").agg(F.count("*").alias("m"))


def two_way_tiles(spark, d):
    from .operators import order

    e = cut(graphs.part_supp(spark, d))
    rows, columns = ({"n": m.count(), "map": m} for m in (cut(order.by_degree(e, end)) for end in ("src", "dst")))
    return blocks.tile(order.relabel(e, rows["map"], columns["map"]), rows["n"], 16, columns["n"], 16)


# ---------------------------------------------------------------- streams over what is there now
@query("SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS edges FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    r = feed.drain(feed.tumbling(feed.events(spark, d)), "complete")
    return r.select(F.col("window.start").cast("timestamp_ntz").alias("hour"), "event_type", "edges")


@query("""WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
    s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, min(ts) AS start, count(*) AS events FROM s GROUP BY user_id, k""")
def stream_sessions(spark, d):
    r = feed.drain(feed.sessions(feed.events(spark, d)), "complete")
    return r.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "events")


@query("SELECT user_id * 8 + 5 AS src, count(*) AS degree FROM events GROUP BY user_id")
def stream_degree(spark, d):
    return feed.drain(feed.degree(feed.edges(spark, d)), "complete")


@query("SELECT DISTINCT event_id, user_id, event_type FROM events")
def stream_dedup(spark, d):
    return feed.drain(feed.dedup(feed.events(spark, d).select("event_id", "ts", "user_id", "event_type"))).select("event_id", "user_id", "event_type")


@query("SELECT event_id, user_id * 8 + 5 AS src, dense_rank() OVER (ORDER BY user_id) - 1 AS src_nid FROM events")
def stream_enrich(spark, d):
    from .operators import order

    e = graphs.load(spark, d, "events").select((F.col("user_id") * 8 + 5).alias("src"), (F.col("user_id") * 8 + 5).alias("dst"))
    return feed.drain(feed.enrich(feed.edges(spark, d), cut(order.identity(e)))).select("event_id", "src", "src_nid")


_TYPE = "CAST('0x' || substr(md5(event_type), 1, 8) AS BIGINT) % 16 * 8 + 6"


@query(sql("geo", body=f"SELECT src, dst, max(weight) AS weight FROM (SELECT * FROM geo UNION ALL SELECT user_id * 8 + 5, {_TYPE}, 2e0 FROM events) GROUP BY src, dst"))
def stream_upkeep(spark, d):
    """A store of the places, kept up to date from the event feed and compacted: base and deltas together."""
    base = cut(graphs.geo_tree(spark, d))
    n = max(base.agg(F.max(F.greatest("src", "dst"))).first()[0], graphs.load(spark, d, "events").agg(F.max("user_id")).first()[0] * 8 + 5, 16 * 8 + 6) + 1
    path = scratch(spark, "upkeep")
    store.write(base, path, n, 1 << 10, files=9)
    e = feed.events(spark, d)
    bucket = F.pmod(F.conv(F.substring(F.md5("event_type"), 1, 8), 16, 10).cast("long"), F.lit(16)) * 8 + 6
    stream = e.select((F.col("user_id") * 8 + 5).alias("src"), bucket.alias("dst"), F.lit(2.0).alias("weight"))
    feed.maintain(stream, path, scratch(spark, "upkeep-state")).awaitTermination()
    return feed.compact(spark, path)


# ---------------------------------------------------------------- exact rows of the small experiments
def _est(tl: str, named: str, columns: str) -> str:
    return f"SELECT {named} AS graph, {columns} FROM ({c._EST.format(g='x', tl=tl)})"


def _tiles(e: str, width: int, n: int | str, name: str) -> str:
    return c._named(c._tile_sql(e, width, str(n)), name)


def _w2() -> str:
    parts, bodies = [], []
    for k, share in enumerate((0.01, 0.03, 0.1, 0.3, 0.5)):
        parts.append(f"b{k} AS MATERIALIZED (SELECT i // 243 AS src, i % 243 AS dst FROM range(59049) x(i) WHERE CAST('0x' || substr(md5('bern,' || CAST(i AS VARCHAR)), 1, 8) AS BIGINT) < {int(share * 16**8)})")
        parts.append(_tiles(f"b{k}", 27, 243, f"t{k}"))
        bodies.append(f"SELECT CAST({share} AS DOUBLE) AS density, edges, round(gamma_bits / edges, 4) AS gamma_bits_per_edge, round(entropy_bits / edges, 4) AS entropy_bits_per_edge, round(raw_bits / edges, 4) AS raw_bits_per_edge FROM ({c._EST.format(g='x', tl=f't{k}')})")
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(bodies)


def _w3() -> str:
    parts = [
        c.CTE["kron"], f"er AS MATERIALIZED ({c._er_sql()})", "pm AS MATERIALIZED (SELECT ext, row_number() OVER (ORDER BY md5('1,' || CAST(ext AS VARCHAR)), ext) - 1 AS nid FROM (SELECT src AS ext FROM kron UNION SELECT dst FROM kron))",
        "kp AS MATERIALIZED (SELECT a.nid AS src, b.nid AS dst FROM kron JOIN pm a ON a.ext = src JOIN pm b ON b.ext = dst)", _tiles("kron", 27, 243, "t1"), _tiles("kp", 27, 243, "t2"), _tiles("er", 27, 243, "t3"),
    ]
    columns = "blocks, edges, gamma_bits, round(entropy_bits, 3) AS entropy_bits, raw_bits"
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(_est(t, f"'{g}'", columns) for t, g in (("t1", "kron"), ("t2", "kron_permuted"), ("t3", "uniform")))


def _w12() -> str:
    pairs = [(a, b) for s in (0, 4) for a in range(s, s + 4) for b in range(s, s + 4) if a != b] + [(3, 4)]
    parts, bodies = [], []
    for k, (name, place) in enumerate((("grouped", lambda v: v), ("interleaved", lambda v: v // 2 + v % 2 * 4))):
        parts.append(f"e{k} AS MATERIALIZED (SELECT * FROM (VALUES {', '.join(str((place(a), place(b))) for a, b in pairs)}) v(src, dst))")
        parts.append(_tiles(f"e{k}", 4, 8, f"t{k}"))
        bodies.append(f"""SELECT '{name}' AS "order", blocks, edges, gamma_bits, round(entropy_bits, 3) AS entropy_bits, raw_bits FROM ({c._EST.format(g='x', tl=f't{k}')})""")
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(bodies)


c.SQL |= {
    "w2_density": _w2(),
    "w3_structure": _w3(),
    "w10_worked_matrix": "SELECT * FROM (VALUES (4, 16, 12.68e0, 8.92e0, 10, 12)) v(m, raw_bits, raw_bits_real, entropy_bits, gamma_bits, gamma_bits_paper)",
    "w11_grids": "SELECT * FROM (VALUES ('in', ['G1', 'G4', 'G7']), ('out', ['G1', 'G2', 'G3']), ('both', ['G1', 'G2', 'G3', 'G4', 'G7']), ('global', ['G1', 'G2', 'G3', 'G4', 'G5', 'G6', 'G7', 'G8', 'G9'])) v(kind, grids)",
    "w12_cliques": _w12(),
}


def _payload_sql() -> str:
    parts = ["ws AS MATERIALIZED (SELECT ext, row_number() OVER (ORDER BY md5('1,' || ext), ext) - 1 AS nid FROM web_map)", "we AS MATERIALIZED (SELECT a.nid AS src, b.nid AS dst FROM web_text e JOIN ws a ON a.ext = e.src JOIN ws b ON b.ext = e.dst)",
             _tiles("we", L, c._WN, "t1"), _tiles("web", L, c._WN, "t2")]
    rows = (("NNB", "t1", "raw_bits"), ("NCB", "t1", "gamma_bits"), ("CCB", "t2", "gamma_bits"))
    return sql("web", more=", ".join(parts), body=" UNION ALL ".join(f"SELECT '{s}' AS scheme, blocks, edges, {bits} AS bits FROM ({c._EST.format(g='x', tl=t)})" for s, t, bits in rows))


@query(_payload_sql())
def w1_payload_bits(spark, d):
    """Blocks, edges and payload bits of the stored web graph under the block schemes, as the stores' manifests have them."""
    e = cut(graphs.web_links_text(spark, d).withColumn("weight", F.lit(1.0)))
    rows = []
    for s in ("NNB", "NCB", "CCB"):
        m = store.build(e, s, width=L, ordering="lexicographic")[0].store.manifest
        rows.append((s, m["blocks"], m["m"], m["bits"]))
    return spark.createDataFrame(rows, "scheme string, blocks bigint, edges bigint, bits bigint")
