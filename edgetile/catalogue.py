"""Named queries over the given tables, one per method, variant, baseline or operator, and the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import codecs
from .iterate import cut, scratch
from .model import Graph, undirected
from .operators import apps, baselines, blocks, cost, incidence, order, semiring
from .operators import global_queries as gq
from .operators import targeted as t
from .plans import planner, sqlapi
from .sources import graphs, ingest, store, synth

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
L = 64  # block width of the small graphs
KRON, KRON_L, ER_N = 5, 27, 243


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            SQL[key] = sql
        return f

    return add


# ---------------------------------------------------------------- graphs as SQL
_SITE = "lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1))"
CTE = {
    "web_text": f"""web_text AS MATERIALIZED (SELECT DISTINCT h || p0 AS src, h || p AS dst FROM (SELECT {_SITE} AS h, regexp_extract(url, '^[a-zA-Z]+://[^/?#]+([^?#]*)', 1) AS p0,
        unnest(regexp_extract_all(html, 'href="(/[^"?#]*)', 1)) AS p FROM pages))""",
    "web_map": "web_map AS MATERIALIZED (SELECT ext, row_number() OVER (ORDER BY ext) - 1 AS nid FROM (SELECT src AS ext FROM web_text UNION SELECT dst FROM web_text))",
    "web": "web AS MATERIALIZED (SELECT a.nid AS src, b.nid AS dst, 1e0 AS weight FROM web_text e JOIN web_map a ON a.ext = e.src JOIN web_map b ON b.ext = e.dst)",
    "flow": """flow AS MATERIALIZED (SELECT src, dst, CAST(count(*) AS DOUBLE) AS weight FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY date_trunc('hour', ts) ORDER BY ts, event_id) AS dst
        FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY ALL)""",
    "geo": """geo AS MATERIALIZED (SELECT s_suppkey * 8 + 2 AS src, CAST(s_nationkey AS BIGINT) * 8 + 3 AS dst, 1e0 AS weight FROM supplier UNION ALL SELECT c_custkey * 8, CAST(c_nationkey AS BIGINT) * 8 + 3, 1e0 FROM customer
        UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 8 + 3, CAST(n_regionkey AS BIGINT) * 8 + 4, 1e0 FROM nation)""",
    "supply": """supply AS MATERIALIZED (SELECT o_custkey * 8 AS src, l_partkey * 8 + 1 AS dst, sum(l_quantity) AS weight FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY ALL
        UNION ALL SELECT l_partkey * 8 + 1, l_suppkey * 8 + 2, sum(l_quantity) FROM lineitem GROUP BY ALL)""",
    "ps": "ps AS MATERIALIZED (SELECT DISTINCT l_partkey * 8 + 1 AS src, l_suppkey * 8 + 2 AS dst, 1e0 AS weight FROM lineitem)",
    "share": """share AS MATERIALIZED (WITH l AS (SELECT DISTINCT doc_id, md5(l) AS h FROM (SELECT doc_id, trim(l, ' ') AS l FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents)) WHERE length(l) >= 20),
        k AS (SELECT h FROM l GROUP BY h HAVING count(*) BETWEEN 2 AND 20) SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst, 1e0 AS weight FROM l a JOIN k USING (h) JOIN l b USING (h) WHERE a.doc_id < b.doc_id)""",
    "chain": """chain AS MATERIALIZED (SELECT a.conv_id * 1048576 + a.turn AS src, a.conv_id * 1048576 + a.turn + 1 AS dst, 1e0 AS weight FROM (SELECT DISTINCT conv_id, turn FROM conversations) a
        JOIN (SELECT DISTINCT conv_id, turn FROM conversations) b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1)""",
    "kron": "kron AS MATERIALIZED (SELECT CAST("
    + " + ".join(f"[0,0,1,1,1,2,2][(i // {7**d}) % 7 + 1] * {3**d}" for d in range(KRON))
    + " AS BIGINT) AS src, CAST("
    + " + ".join(f"[0,1,0,1,2,1,2][(i // {7**d}) % 7 + 1] * {3**d}" for d in range(KRON))
    + f" AS BIGINT) AS dst, 1e0 AS weight FROM range({7**KRON}) x(i))",
}
_NEEDS = {"web": ("web_text", "web_map", "web"), "web_map": ("web_text", "web_map")}


def sql(*names: str, body: str, more: str = "") -> str:
    """WITH the graphs named, further CTEs and a body."""
    parts: list[str] = []
    for n in names:
        for x in _NEEDS.get(n, (n,)):
            if CTE[x] not in parts:
                parts.append(CTE[x])
    return "WITH RECURSIVE " + ", ".join([*parts, *([more] if more else [])]) + " " + body


def picks(e: str, k: int, name: str = "q") -> str:
    return f"{name} AS MATERIALIZED (SELECT nid FROM (SELECT src AS nid FROM {e} UNION SELECT dst FROM {e}) ORDER BY md5(CAST(nid AS VARCHAR)) LIMIT {k})"


def pick(edges: DataFrame, k: int) -> list[int]:
    """The k nodes with the smallest md5 of their id: the query nodes."""
    n = edges.select(F.explode(F.array("src", "dst")).alias("nid")).distinct()
    return [r[0] for r in n.orderBy(F.md5(F.col("nid").cast("string"))).limit(k).collect()]


def web(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """(numbered edges, node map) in the order of the URLs."""
    e = cut(graphs.web_links_text(spark, d))
    m = cut(order.lexicographic(e))
    return order.relabel(e, m), m


def frame(spark: SparkSession, nodes: list[int], value: float | None = None) -> DataFrame:
    if value is None:
        return spark.createDataFrame([(v,) for v in nodes], "nid bigint")
    return spark.createDataFrame([(v, value * (i + 1)) for i, v in enumerate(nodes)], "nid bigint, val double")


# ---------------------------------------------------------------- edges
for _name, _make, _cte, _all in (
    ("edges_flow", graphs.user_flow, "flow", "*"), ("edges_supply", graphs.supply, "supply", "*"), ("edges_part_supp", graphs.part_supp, "ps", "*"),
    ("edges_doc_share", graphs.doc_share, "share", "*"), ("edges_turn_chain", graphs.turn_chain, "chain", "*"), ("edges_geo", graphs.geo_tree, "geo", "*"),
):
    query(sql(_cte, body=f"SELECT * FROM {_cte}"), _name)(_make)

query(sql("web_text", body="SELECT * FROM web_text"), "edges_web")(graphs.web_links_text)
query(sql("kron", body="SELECT * FROM kron"), "edges_kron")(lambda spark, d: synth.kron(spark, KRON))


def _er_sql() -> str:
    import math

    draws = int(-ER_N * ER_N * math.log1p(-(7**KRON) / (ER_N * ER_N)) * 1.3) + 20
    h = lambda i: f"CAST('0x' || substr(md5('er,' || CAST({i} AS VARCHAR)), 1, 8) AS BIGINT) % {ER_N}"
    return f"SELECT src, dst, 1e0 AS weight FROM (SELECT src, dst, min(i) AS i FROM (SELECT i, {h('2*i')} AS src, {h('2*i+1')} AS dst FROM range({draws}) x(i)) GROUP BY src, dst ORDER BY i LIMIT {7**KRON})"


query(_er_sql(), "edges_er")(lambda spark, d: synth.uniform(spark, ER_N, 7**KRON))


@query(sql("flow", body="SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS nbrs FROM flow GROUP BY src"))
def adjacency_list_flow(spark, d):
    return baselines.adjacency_list(graphs.user_flow(spark, d)).select("src", F.array_join(F.transform("nbrs", lambda x: x.cast("string")), ",").alias("nbrs"))


@query(sql("flow", body="SELECT DISTINCT src AS nid FROM flow WHERE dst = (SELECT nid FROM q)", more=picks("flow", 1)))
def adjacency_list_in(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return baselines.adjacency_in(baselines.adjacency_list(e), pick(e, 1)[0])


# ---------------------------------------------------------------- orderings
_ENDS = "(SELECT src AS ext FROM flow UNION SELECT dst FROM flow)"


@query(sql("flow", body=f"SELECT ext, row_number() OVER (ORDER BY ext) - 1 AS nid FROM {_ENDS}"))
def order_identity(spark, d):
    return order.identity(graphs.user_flow(spark, d))


@query(sql("flow", body=f"SELECT ext, row_number() OVER (ORDER BY md5('1,' || CAST(ext AS VARCHAR)), ext) - 1 AS nid FROM {_ENDS}"))
def order_shuffled(spark, d):
    return order.shuffled(graphs.user_flow(spark, d), 1)


@query(sql("web_map", body="SELECT * FROM web_map"))
def order_lexicographic(spark, d):
    return order.lexicographic(graphs.web_links_text(spark, d))


@query(sql("geo", body="SELECT ext, row_number() OVER (ORDER BY c_nationkey NULLS FIRST, c_mktsegment NULLS FIRST, ext) - 1 AS nid FROM (SELECT src AS ext FROM geo UNION SELECT dst FROM geo) LEFT JOIN customer ON ext = c_custkey * 8"))
def order_attribute(spark, d):
    a = graphs.load(spark, d, "customer").select((F.col("c_custkey") * 8).alias("ext"), "c_nationkey", "c_mktsegment")
    return order.by_attribute(graphs.geo_tree(spark, d), a, ["c_nationkey", "c_mktsegment"])


_SH = "min(md5('1:0,' || CAST({u} AS VARCHAR))) AS s0, min(md5('1:1,' || CAST({u} AS VARCHAR))) AS s1"


@query(sql("web", body=f"""SELECT ext, row_number() OVER (ORDER BY s0, s1, ext) - 1 AS nid FROM (SELECT src AS ext, {_SH.format(u="dst")} FROM web GROUP BY src
    UNION ALL SELECT dst, {_SH.format(u="src")} FROM web WHERE dst NOT IN (SELECT src FROM web) GROUP BY dst)"""))  # fmt: skip
def order_shingle(spark, d):
    return order.shingle(web(spark, d)[0])


@query()
def order_hub_peel(spark, d):
    return order.hub_peel(graphs.doc_share(spark, d))


@query()
def order_community(spark, d):
    return order.community(graphs.doc_share(spark, d))


# ---------------------------------------------------------------- blocks, codecs, measures
def _tile_sql(e: str, width: int, n: str) -> str:
    lp = f"least({width}, {n} - (src // {width}) * {width})"
    return f"tl AS MATERIALIZED (SELECT src // {width} AS p, dst // {width} AS q, CAST({lp} AS INTEGER) AS l_p, CAST(least({width}, {n} - (dst // {width}) * {width}) AS INTEGER) AS l_q, (dst % {width}) * {lp} + src % {width} AS off FROM {e})"


_WN = "(SELECT count(*) FROM web_map)"


def web_tiles(spark, d):
    e, m = web(spark, d)
    return blocks.tile(e, m.count(), L)


@query(sql("web", more=_tile_sql("web", L, _WN), body="SELECT p, q, l_p, l_q, count(*) AS m FROM tl GROUP BY ALL"))
def tiles_web(spark, d):
    return web_tiles(spark, d).groupBy("p", "q", "l_p", "l_q").agg(F.count("*").alias("m"))


@query(sql("web", more=_tile_sql("web", L, _WN), body=f"""SELECT CAST(least(floor(x * 10), 9) AS INTEGER) AS decile, count(*) AS blocks, CAST(sum(m) AS BIGINT) AS edges, round(count(*) / any_value(k), 9) AS share
    FROM (SELECT m / (l_p * l_q) AS x, m, CAST(ceil({_WN} / {L}.0) AS DOUBLE) ** 2 AS k FROM (SELECT p, q, l_p, l_q, count(*) AS m FROM tl GROUP BY ALL)) GROUP BY 1"""))  # fmt: skip
def tile_density(spark, d):
    e, m = web(spark, d)
    n = m.count()
    return cost.density_profile(blocks.tile(e, n, L), (-(-n // L)) ** 2).withColumn("share", F.round("share", 9))


@query(sql("web", more=_tile_sql("web", L, _WN), body="SELECT p, q, off, off - coalesce(lag(off) OVER (PARTITION BY p, q ORDER BY off), -1) AS gap FROM tl"))
def tile_gaps(spark, d):
    return cost.gaps(web_tiles(spark, d)).select("p", "q", "off", "gap")


_BITS = "length(bin(gap))"
_EST = """SELECT '{g}' AS graph, count(*) AS blocks, CAST(sum(m) AS BIGINT) AS edges, CAST(sum(2 * m * CASE WHEN s <= 2 THEN 1 ELSE length(bin(s - 1)) END) AS BIGINT) AS raw_bits,
    round(sum(CASE WHEN x >= 1 THEN 0 ELSE l_p * l_q * (-x * log2(x) - (1 - x) * log2(1 - x)) END), 6) AS entropy_bits, CAST(sum(g) AS BIGINT) AS gamma_bits, CAST(count(*) * 64 AS BIGINT) AS meta_bits
    FROM (SELECT p, q, l_p, l_q, greatest(l_p, l_q) AS s, count(*) AS m, count(*) / (l_p * l_q) AS x, sum(2 * length(bin(gap)) - 1) AS g
    FROM (SELECT *, off - coalesce(lag(off) OVER (PARTITION BY p, q ORDER BY off), -1) AS gap FROM {tl}) GROUP BY p, q, l_p, l_q)"""


def _named(text: str, name: str) -> str:
    return text.replace("tl AS", f"{name} AS", 1)


@query(sql("web", "flow", "kron", more=", ".join([_named(_tile_sql("web", L, _WN), "t1"), f"fm AS MATERIALIZED (SELECT ext, row_number() OVER (ORDER BY ext) - 1 AS nid FROM {_ENDS})",
    "fe AS MATERIALIZED (SELECT a.nid AS src, b.nid AS dst FROM flow JOIN fm a ON a.ext = src JOIN fm b ON b.ext = dst)", _named(_tile_sql("fe", L, "(SELECT count(*) FROM fm)"), "t2"), _named(_tile_sql("kron", KRON_L, str(3**KRON)), "t3")]),
    body=" UNION ALL ".join(_EST.format(g=g, tl=x) for g, x in (("web", "t1"), ("flow", "t2"), ("kron", "t3")))))
def storage_estimates(spark, d):
    e = cut(graphs.user_flow(spark, d))
    m = cut(order.identity(e))
    parts = (("web", web_tiles(spark, d)), ("flow", blocks.tile(order.relabel(e, m), m.count(), L)), ("kron", blocks.tile(synth.kron(spark, KRON), 3**KRON, KRON_L)))
    rows = None
    for name, tiles in parts:
        r = cost.estimates(tiles).select(F.lit(name).alias("graph"), "blocks", "edges", "raw_bits", F.round("entropy_bits", 6).alias("entropy_bits"), "gamma_bits", F.col("meta_bits").cast("long").alias("meta_bits"))
        rows = r if rows is None else rows.union(r)
    return rows


def _roundtrip(codec: str):
    def run(spark, d):
        e, m = web(spark, d)
        n = m.count()
        gr, gc = blocks.grid(4)
        tiles = blocks.tile(e, n, L).withColumns({"gr": gr, "gc": gc})
        return codecs.decode(codecs.encode(tiles, codec), L)

    return run


for _c in ("raw", "zip", "gamma", "auto"):
    query(sql("web", body="SELECT * FROM web"), f"codec_roundtrip_{_c}")(_roundtrip(_c))


@query(sql("kron", more=_tile_sql("kron", KRON_L, str(3**KRON)), body="SELECT CAST(sum(2 * length(bin(gap)) - 1) AS BIGINT) AS bits, count(*) AS edges FROM (SELECT off - coalesce(lag(off) OVER (PARTITION BY p, q ORDER BY off), -1) AS gap FROM tl)"))
def gamma_payload_bits(spark, d):
    gr, gc = blocks.grid(3)
    b = codecs.encode(blocks.tile(synth.kron(spark, KRON), 3**KRON, KRON_L).withColumns({"gr": gr, "gc": gc}), "gamma")
    return b.agg(F.sum("bits").alias("bits"), F.sum("m").alias("edges"))


@query(sql("kron", more=_tile_sql("kron", KRON_L, str(3**KRON)), body="SELECT max(m) AS max_edges, round(avg(m), 9) AS mean_edges, round(max(m) / avg(m), 9) AS ratio FROM (SELECT count(*) AS m FROM tl GROUP BY p, q)"))
def tile_skew(spark, d):
    return cost.skew(blocks.tile(synth.kron(spark, KRON), 3**KRON, KRON_L)).select("max_edges", F.round("mean_edges", 9).alias("mean_edges"), F.round("ratio", 9).alias("ratio"))


@query(sql("kron", more=_tile_sql("kron", KRON_L, str(3**KRON)), body="SELECT p, q, off // 200 AS chunk, count(*) AS m FROM tl GROUP BY ALL"))
def tile_split(spark, d):
    return blocks.tile(synth.kron(spark, KRON), 3**KRON, KRON_L, max_edges_per_tile=200).groupBy("p", "q", "chunk").agg(F.count("*").alias("m"))


FILES, FL = 9, 16  # placements of the flow graph: width 16


def _flow_numbered(spark, d):
    e = cut(graphs.user_flow(spark, d))
    m = cut(order.identity(e))
    return cut(order.relabel(e, m)), m.count()


_FLOWN = f"fm AS MATERIALIZED (SELECT ext, row_number() OVER (ORDER BY ext) - 1 AS nid FROM {_ENDS}), fe AS MATERIALIZED (SELECT a.nid AS src, b.nid AS dst, weight FROM flow JOIN fm a ON a.ext = src JOIN fm b ON b.ext = dst), sz AS (SELECT CAST(ceil(count(*) / {FL}.0) AS BIGINT) AS k FROM fm)"
_PER = {"vertical": ("0", f"q // CAST(ceil(k / {FILES}.0) AS BIGINT)"), "horizontal": (f"p // CAST(ceil(k / {FILES}.0) AS BIGINT)", "0"), "grid": ("p // CAST(ceil(k / 3.0) AS BIGINT)", "q // CAST(ceil(k / 3.0) AS BIGINT)")}


def _placed(name: str) -> str:
    r, c = _PER[name]
    return f"SELECT CAST({r} AS BIGINT) AS gr, CAST({c} AS BIGINT) AS gc, p, q FROM (SELECT src // {FL} AS p, dst // {FL} AS q FROM fe), sz"


def _place(name: str):
    def run(spark, d):
        e, n = _flow_numbered(spark, d)
        gr, gc = blocks.placement(name, -(-n // FL), FILES)
        tiles = blocks.tile(e, n, FL).withColumns({"gr": gr, "gc": gc})
        return tiles.groupBy("gr", "gc").agg(F.count("*").alias("edges"), F.count_distinct("p", "q").alias("tiles"))

    return run


for _c in _PER:
    query(sql("flow", more=_FLOWN, body=f"SELECT gr, gc, count(*) AS edges, count(DISTINCT (p, q)) AS tiles FROM ({_placed(_c)}) GROUP BY gr, gc"), f"place_{_c}")(_place(_c))

_TOUCH = {"global": "true", "in": "gc = vc", "out": "gr = vr", "both": "gc = vc OR gr = vr"}


def _touch_sql() -> str:
    parts = []
    for name, (r, c) in _PER.items():
        v = f"(SELECT CAST({r} AS BIGINT) AS vr, CAST({c} AS BIGINT) AS vc FROM (SELECT nid // {FL} AS p, nid // {FL} AS q FROM q1), sz)"
        for kind, cond in _TOUCH.items():
            parts.append(f"SELECT '{name}' AS place, '{kind}' AS kind, CAST(count(*) AS INTEGER) AS files FROM (SELECT DISTINCT gr, gc FROM ({_placed(name)})), {v} WHERE {cond}")
    return " UNION ALL ".join(parts)


@query(sql("flow", more=_FLOWN + ", " + picks("fe", 1, "q1"), body=_touch_sql()))
def files_touched(spark, d):
    e, n = _flow_numbered(spark, d)
    v = pick(e, 1)
    k = -(-n // FL)
    rows = []
    for name in _PER:
        gr, gc = blocks.placement(name, k, FILES)
        placed = cut(blocks.tile(e, n, FL).withColumns({"gr": gr, "gc": gc}).select("gr", "gc").distinct())
        a = {"vertical": k, "horizontal": -(-k // FILES), "grid": -(-k // 3)}[name]
        b = {"vertical": -(-k // FILES), "horizontal": k, "grid": -(-k // 3)}[name]
        manifest = {"width": FL, "width_dst": FL, "rows_per_grid": a, "cols_per_grid": b, "grid_rows": -(-k // a), "grid_cols": -(-k // b)}
        rows += [(name, kind, cost.files_touched(placed, manifest, kind, v)) for kind in _TOUCH]
    return spark.createDataFrame(rows, "place string, kind string, files int")


# ---------------------------------------------------------------- the primitive
_VEC = picks("flow", 10) + ", v AS MATERIALIZED (SELECT nid, CAST(row_number() OVER (ORDER BY md5(CAST(nid AS VARCHAR))) AS DOUBLE) AS val FROM q)"


def _mxv(ring, transpose=False, integer=False):
    def run(spark, d):
        e = cut(graphs.user_flow(spark, d))
        v = frame(spark, pick(e, 10), 1.0)
        if integer:
            v = v.withColumn("val", F.col("val").cast("long"))
        return semiring.mxv(e, v, ring, transpose)

    return run


query(sql("flow", more=_VEC, body="SELECT src AS nid, sum(weight * val) AS val FROM flow JOIN v ON nid = dst GROUP BY src"), "mxv_plus_times")(_mxv(semiring.PLUS_TIMES))
query(sql("flow", more=_VEC, body="SELECT dst AS nid, sum(weight * val) AS val FROM flow JOIN v ON nid = src GROUP BY dst"), "mxv_transposed")(_mxv(semiring.PLUS_TIMES, True))
query(sql("flow", more=_VEC, body="SELECT src AS nid, min(weight + val) AS val FROM flow JOIN v ON nid = dst GROUP BY src"), "mxv_min_plus")(_mxv(semiring.MIN_PLUS))
query(sql("flow", more=_VEC, body="SELECT DISTINCT src AS nid, 1e0 AS val FROM flow WHERE dst IN (SELECT nid FROM v)"), "mxv_or_and")(_mxv(semiring.OR_AND))
query(sql("flow", more=_VEC, body="SELECT src AS nid, min(val) AS val FROM flow JOIN v ON nid = dst GROUP BY src"), "mxv_min_label")(_mxv(semiring.MIN_LABEL))
query(sql("flow", more=_VEC, body="SELECT src AS nid, bit_or(CAST(val AS BIGINT)) AS val FROM flow JOIN v ON nid = dst GROUP BY src"), "mxv_bit_or")(_mxv(semiring.BIT_OR, integer=True))


@query(sql("flow", more=_VEC, body="SELECT src AS nid, max(weight * val) AS val FROM flow JOIN v ON nid = dst GROUP BY src"))
def mxv_user_semiring(spark, d):
    return _mxv(semiring.Semiring(lambda w, v: w * v, F.max, lambda old, new: F.greatest(old, new), 0.0))(spark, d)


def flow_store(spark, d, scheme="CCB+GS", **kw):
    """(graph, numbered query nodes k -> nid map) of the flow graph in a store, in the order of its ids."""
    e, n = _flow_numbered(spark, d)
    s = store.write(e, scratch(spark, "flow"), n, kw.get("width", FL), kw.get("codec", "gamma"), files=FILES)
    return Graph(None, n, None, s, selection=scheme == "CCB+GS"), e


_VECN = picks("fe", 10) + ", v AS MATERIALIZED (SELECT nid, CAST(row_number() OVER (ORDER BY md5(CAST(nid AS VARCHAR))) AS DOUBLE) AS val FROM q)"


@query(sql("flow", more=_FLOWN + ", " + _VECN, body="SELECT src AS nid, sum(weight * val) AS val FROM fe JOIN v ON nid = dst GROUP BY src"))
def mxv_block(spark, d):
    g, e = flow_store(spark, d)
    return semiring.block_mxv(g, frame(spark, pick(e, 10), 1.0))


@query(sql("flow", more=picks("flow", 10), body="SELECT src, dst, CAST((src IN (SELECT nid FROM q)) AS INTEGER) + CAST((dst IN (SELECT nid FROM q)) AS INTEGER) AS hits FROM flow"))
def incidence_hits(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return incidence.mxv(e, frame(spark, pick(e, 10)))


@query(sql("flow", body="SELECT eid, unnest([src, dst]) AS nid FROM (SELECT src, dst, row_number() OVER (ORDER BY src, dst) - 1 AS eid FROM flow)"))
def incidence_materialized(spark, d):
    return baselines.materialized_incidence(graphs.user_flow(spark, d))


# ---------------------------------------------------------------- global queries
@query(sql("supply", body="SELECT dst AS nid, count(*) AS degree FROM supply GROUP BY dst"))
def degree_in(spark, d):
    return gq.degrees(Graph(graphs.supply(spark, d)), "in")


@query(sql("supply", body="SELECT src AS nid, count(*) AS degree FROM supply GROUP BY src"))
def degree_out(spark, d):
    return gq.degrees(Graph(graphs.supply(spark, d)), "out")


@query(sql("supply", body="SELECT src AS nid, sum(weight) AS degree FROM supply GROUP BY src"))
def degree_weighted(spark, d):
    return gq.degrees(Graph(graphs.supply(spark, d)), "out", weighted=True)


@query(sql("supply", body="SELECT degree, count(*) AS nodes FROM (SELECT count(*) AS degree FROM (SELECT unnest([src, dst]) AS nid FROM supply) GROUP BY nid) GROUP BY degree"))
def degree_distribution(spark, d):
    return gq.degree_distribution(Graph(graphs.supply(spark, d)), "both")


ROUNDS = 10


def _pr(e: str, weighted: bool = False, drop: bool = False) -> str:
    w = "weight" if weighted else "1e0"
    parts = [f"nd AS MATERIALIZED (SELECT src AS nid FROM {e} UNION SELECT dst FROM {e})", "cn AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM nd)", f"tr AS MATERIALIZED (SELECT src, dst, {w} / sum({w}) OVER (PARTITION BY src) AS t FROM {e})", "r0 AS MATERIALIZED (SELECT nid, 1e0 / n AS r FROM nd, cn)"]
    for k in range(ROUNDS):
        lost = "" if drop else f" + 0.85e0 * (SELECT coalesce(sum(r), 0) FROM r{k} WHERE nid NOT IN (SELECT src FROM {e})) / n"
        parts.append(f"r{k + 1} AS MATERIALIZED (SELECT nd.nid, 0.15e0 / n + 0.85e0 * coalesce(s, 0){lost} AS r FROM nd CROSS JOIN cn LEFT JOIN (SELECT dst, sum(t * r) AS s FROM tr JOIN r{k} ON src = nid GROUP BY dst) i ON i.dst = nd.nid)")
    return ", ".join(parts)


_R = "SELECT nid, round(r, 9) AS rank FROM r10"


def _rank(df):
    return df.select("nid", F.round("rank", 9).alias("rank"))


@query(sql("flow", more=_pr("flow"), body=_R))
def pagerank_flow(spark, d):
    return _rank(gq.pagerank(Graph(cut(graphs.user_flow(spark, d)))))


@query(sql("web", more=_pr("web"), body=_R))
def pagerank_web(spark, d):
    return _rank(gq.pagerank(Graph(cut(web(spark, d)[0]))))


@query(sql("web", more=_pr("web", drop=True), body=_R))
def pagerank_drop(spark, d):
    return _rank(gq.pagerank(Graph(cut(web(spark, d)[0])), dangling="drop"))


@query(sql("flow", more=_pr("flow", True), body=_R))
def pagerank_weighted(spark, d):
    return _rank(gq.pagerank(Graph(cut(graphs.user_flow(spark, d))), weighted=True))


@query(sql("flow", more=_FLOWN + ", " + _pr("fe"), body=_R))
def pagerank_ccb(spark, d):
    return _rank(gq.pagerank(flow_store(spark, d)[0]))


@query(sql("supply", more=_pr("supply"), body=_R))
def pagerank_supply(spark, d):
    return _rank(gq.pagerank(Graph(cut(graphs.supply(spark, d)))))


def _rwr(k: int, one: bool) -> str:
    q = "'all'" if one else "CAST(nid AS VARCHAR)"
    parts = [picks("flow", k), f"sd AS MATERIALIZED (SELECT {q} AS qid, nid FROM q)", "hm AS MATERIALIZED (SELECT qid, nid, 1e0 / count(*) OVER (PARTITION BY qid) AS h FROM sd)", "tr AS MATERIALIZED (SELECT src, dst, 1e0 / count(*) OVER (PARTITION BY src) AS t FROM flow)", "r0 AS MATERIALIZED (SELECT qid, nid, h AS r FROM hm)"]
    for i in range(ROUNDS):
        parts.append(f"""r{i + 1} AS MATERIALIZED (SELECT qid, nid, sum(s) AS r FROM (SELECT qid, dst AS nid, 0.85e0 * sum(r * t) AS s FROM r{i} JOIN tr ON src = nid GROUP BY qid, dst
            UNION ALL SELECT hm.qid, hm.nid, (0.15e0 + 0.85e0 * coalesce((SELECT sum(r) FROM r{i} x WHERE x.qid = hm.qid AND x.nid NOT IN (SELECT src FROM flow)), 0)) * h FROM hm) GROUP BY qid, nid)""")
    return ", ".join(parts)


def _seeds(spark, e, k, one=False):
    return spark.createDataFrame([("all" if one else str(v), v) for v in pick(e, k)], "qid string, nid bigint")


@query(sql("flow", more=_rwr(1, False), body="SELECT qid, nid, round(r, 9) AS score FROM r10"))
def rwr_single(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return gq.rwr(Graph(e), _seeds(spark, e, 1)).withColumn("score", F.round("score", 9))


@query(sql("flow", more=_rwr(3, True), body="SELECT qid, nid, round(r, 9) AS score FROM r10"))
def rwr_multi(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return gq.rwr(Graph(e), _seeds(spark, e, 3, True)).withColumn("score", F.round("score", 9))


@query(sql("flow", more=_rwr(3, False) + """, near AS (SELECT CAST(q.nid AS VARCHAR) AS qid, q.nid FROM q UNION SELECT CAST(q.nid AS VARCHAR), dst FROM flow JOIN q ON src = q.nid UNION SELECT CAST(q.nid AS VARCHAR), src FROM flow JOIN q ON dst = q.nid),
    sc AS (SELECT near.qid, coalesce(r, 0) / sum(coalesce(r, 0)) OVER (PARTITION BY near.qid) AS p FROM near LEFT JOIN r10 ON near.qid = r10.qid AND near.nid = r10.nid)""",
    body="SELECT qid, round(sum(CASE WHEN p > 0 THEN -p * log2(p) ELSE 0 END), 9) AS entropy, round(var_pop(p), 9) AS variance, count(*) AS size FROM sc GROUP BY qid"))
def rwr_diversity(spark, d):
    e = cut(graphs.user_flow(spark, d))
    r = apps.rwr_diversity(Graph(e), pick(e, 3))
    return r.select("qid", F.round("entropy", 9).alias("entropy"), F.round("variance", 9).alias("variance"), "size")


_BFS = "bf AS (SELECT DISTINCT nid AS a, nid AS b, 0 AS h FROM (SELECT src AS nid FROM chain UNION SELECT dst FROM chain) UNION SELECT a, dst, h + 1 FROM bf JOIN chain ON b = src), f AS MATERIALIZED (SELECT a, b, min(h) AS h FROM bf GROUP BY a, b)"


@query(sql("chain", more=_BFS, body="""SELECT a AS nid, CAST(min(h) AS INTEGER) AS radius FROM (SELECT a, h, sum(count(*)) OVER (PARTITION BY a ORDER BY h) AS n, sum(count(*)) OVER (PARTITION BY a) AS t FROM f GROUP BY a, h) WHERE n >= 0.9e0 * t GROUP BY a"""))
def radius_exact(spark, d):
    return gq.radius_exact(Graph(cut(graphs.turn_chain(spark, d))))


@query(sql("chain", more=_BFS, body="SELECT CAST(max(h) AS INTEGER) AS diameter FROM f"))
def diameter_exact(spark, d):
    return gq.diameter(gq.radius_exact(Graph(cut(graphs.turn_chain(spark, d))), quantile=1.0))


@query(sql("chain", more=_BFS + ", c AS (SELECT h, count(*) AS c, sum(count(*)) OVER (ORDER BY h) AS n, sum(count(*)) OVER () AS t FROM f WHERE h > 0 GROUP BY h)",
    body="SELECT round(h - 1 + (0.9e0 * t - (n - c)) / c, 9) AS effective_diameter, CAST(t AS BIGINT) AS pairs FROM c WHERE n >= 0.9e0 * t ORDER BY h LIMIT 1"))
def diameter_effective(spark, d):
    return gq.effective_diameter(Graph(cut(graphs.turn_chain(spark, d)))).withColumn("effective_diameter", F.round("effective_diameter", 9))


MASKS, FM_ROUNDS = 8, 3


def _fm() -> str:
    z = lambda x: f"(CASE WHEN {x} = 0 THEN 60 ELSE length(bin({x})) - length(rtrim(bin({x}), '0')) END)"
    h = lambda j: f"CAST('0x' || substr(md5('{j},' || CAST(nid AS VARCHAR)), 1, 15) AS BIGINT)"
    parts = ["s0 AS MATERIALIZED (SELECT nid, " + ", ".join(f"CAST(1 AS BIGINT) << {z(h(j))} AS m{j}" for j in range(MASKS)) + " FROM (SELECT src AS nid FROM flow UNION SELECT dst FROM flow))"]
    for k in range(FM_ROUNDS):
        near = ", ".join(f"bit_or(m{j}) AS x{j}" for j in range(MASKS))
        parts.append(f"s{k + 1} AS MATERIALIZED (SELECT s.nid, " + ", ".join(f"m{j} | coalesce(x{j}, 0) AS m{j}" for j in range(MASKS)) + f" FROM s{k} s LEFT JOIN (SELECT src, {near} FROM flow JOIN s{k} ON dst = nid GROUP BY src) n ON n.src = s.nid)")
    return ", ".join(parts)


@query(sql("flow", more=_fm(), body=f"SELECT * FROM s{FM_ROUNDS}"))
def radius_fm_masks(spark, d):
    e = cut(graphs.user_flow(spark, d))
    v = cut(gq.sketch_masks(Graph(e).nodes(), MASKS))
    names = [f"m{j}" for j in range(MASKS)]
    for _ in range(FM_ROUNDS):
        near = e.join(v, F.col("dst") == F.col("nid")).groupBy(F.col("src").alias("nid")).agg(*[F.bit_or(m).alias(f"x{m}") for m in names])
        v = cut(v.join(near, "nid", "left").select("nid", *[F.col(m).bitwiseOR(F.coalesce(f"x{m}", F.lit(0).cast("long"))).alias(m) for m in names]))
    return v


@query()
def radius_hll(spark, d):
    return gq.radius_hll(Graph(cut(graphs.turn_chain(spark, d))))


@query()
def radius_sketch_error(spark, d):
    g = Graph(cut(graphs.turn_chain(spark, d)))
    return cost.radius_error(cut(gq.radius_exact(g)), cut(gq.radius_sketch(g, masks=32)))


def _cc(e: str) -> str:
    return f"""bo AS MATERIALIZED (SELECT src AS u, dst AS v FROM {e} UNION SELECT dst, src FROM {e}), re AS (SELECT u AS nid, u AS b FROM bo UNION SELECT nid, v FROM re JOIN bo ON u = b)"""


_CC = "SELECT nid, min(b) AS label FROM re GROUP BY nid"


@query(sql("web", more=_cc("web"), body=_CC))
def components_web(spark, d):
    return gq.components(Graph(cut(web(spark, d)[0])))


@query(sql("chain", more=_cc("chain"), body=_CC))
def components_chain(spark, d):
    return gq.components(Graph(cut(graphs.turn_chain(spark, d))), method="propagate")


@query(sql("chain", more=_cc("chain"), body=_CC))
def components_star_method(spark, d):
    return gq.components(Graph(cut(graphs.turn_chain(spark, d))), method="star")


@query(sql("share", more=_cc("share") + f", cs AS ({_CC}), z AS (SELECT label, count(*) AS size FROM cs GROUP BY label)", body="SELECT size, count(*) AS components, CAST(sum(size) AS BIGINT) AS nodes, round(sum(size) / (SELECT sum(size) FROM z), 9) AS share FROM z GROUP BY size"))
def component_sizes(spark, d):
    return apps.component_sizes(Graph(cut(graphs.doc_share(spark, d)))).withColumn("share", F.round("share", 9))


def _lr(e: str) -> str:
    parts = [f"dg AS MATERIALIZED (SELECT src, count(*) AS deg FROM {e} GROUP BY src)", f"mm AS (SELECT CAST(count(*) AS DOUBLE) AS m FROM {e})", f"l0 AS MATERIALIZED (SELECT src, dst, 1e0 / m AS s FROM {e}, mm)"]
    for k in range(ROUNDS):
        parts.append(f"""l{k + 1} AS MATERIALIZED (SELECT e.src, e.dst, 0.15e0 / m + 0.85e0 * coalesce(f.s, 0) / deg + 0.85e0 * (SELECT coalesce(sum(s), 0) FROM l{k} WHERE dst NOT IN (SELECT src FROM dg)) / m AS s
            FROM {e} e JOIN dg ON dg.src = e.src CROSS JOIN mm LEFT JOIN (SELECT dst, sum(s) AS s FROM l{k} GROUP BY dst) f ON f.dst = e.src)""")
    return ", ".join(parts)


_LR = "SELECT nid, round(sum(s), 9) AS rank FROM (SELECT src AS nid, s FROM l10 UNION ALL SELECT dst, s FROM l10 WHERE src <> dst) GROUP BY nid"


@query(sql("flow", more=_lr("flow"), body=_LR))
def linerank_flow(spark, d):
    return _rank(gq.linerank(Graph(cut(graphs.user_flow(spark, d)))))


@query(sql("chain", more=_lr("chain"), body=_LR))
def linerank_explicit(spark, d):
    return _rank(baselines.linerank_explicit(Graph(cut(graphs.turn_chain(spark, d)))))


# ---------------------------------------------------------------- targeted queries
def _nbr(e: str, direction: str) -> str:
    out, into = f"SELECT dst AS nid FROM {e} WHERE src IN (SELECT nid FROM q1)", f"SELECT src FROM {e} WHERE dst IN (SELECT nid FROM q1)"
    both = {"out": out, "in": into.replace("SELECT src", "SELECT src AS nid"), "both": f"{out} UNION {into}"}[direction]
    return f"SELECT DISTINCT nid FROM ({both}) WHERE nid NOT IN (SELECT nid FROM q1)"


def _neighbors(direction):
    def run(spark, d):
        e = cut(graphs.supply(spark, d))
        return t.neighbors(Graph(e), pick(e, 1)[0], direction)

    return run


for _c in ("in", "out", "both"):
    query(sql("supply", more=picks("supply", 1, "q1"), body=_nbr("supply", _c)), f"neighbors_{_c}")(_neighbors(_c))


@query(sql("supply", more=picks("supply", 1, "q1"), body=_nbr("supply", "out")))
def neighbors_sql(spark, d):
    e = cut(graphs.supply(spark, d))
    sqlapi.register(spark, Graph(e), "et_")
    return sqlapi.neighbors(spark, pick(e, 1)[0], "out", "et_edges")


@query(sql("flow", more=_FLOWN + ", " + picks("fe", 1, "q1"), body=_nbr("fe", "both")))
def neighbors_ccb_gs(spark, d):
    g, e = flow_store(spark, d)
    return t.neighbors(g, pick(e, 1)[0], "both")


def _walk(e: str, k: int, near: str = "dst", far: str = "src") -> str:
    parts = ["w0 AS MATERIALIZED (SELECT nid FROM q1)"]
    for i in range(k):
        parts.append(f"w{i + 1} AS MATERIALIZED (SELECT DISTINCT {far} AS nid FROM {e} WHERE {near} IN (SELECT nid FROM w{i}))")
    return ", ".join(parts)


def _within(k: int) -> str:
    rows = " UNION ALL ".join(f"SELECT nid, {i} AS s FROM w{i}" for i in range(k + 1))
    return f"SELECT nid, CAST(min(s) AS INTEGER) AS step FROM ({rows}) GROUP BY nid HAVING nid NOT IN (SELECT nid FROM q1)"


def _supplier(spark, d):
    """A supplier, whose in-neighbourhoods are deep."""
    e = cut(graphs.supply(spark, d))
    return e, e.where("dst % 8 = 2").select("dst").distinct().orderBy(F.md5(F.col("dst").cast("string"))).limit(1).first()[0]


_Q1 = "q1 AS MATERIALIZED (SELECT DISTINCT dst AS nid, md5(CAST(dst AS VARCHAR)) AS h FROM supply WHERE dst % 8 = 2 ORDER BY h LIMIT 1)"


@query(sql("supply", more=_Q1 + ", " + _walk("supply", 2), body=_within(2)))
def k_neighbors_within(spark, d):
    e, v = _supplier(spark, d)
    return t.k_neighbors(Graph(e), v, 2, "in")


@query(sql("supply", more=_Q1 + ", " + _walk("supply", 2), body="SELECT nid, 2 AS step FROM w2 WHERE nid NOT IN (SELECT nid FROM q1)"))
def k_neighbors_exact(spark, d):
    e, v = _supplier(spark, d)
    return t.k_neighbors(Graph(e), v, 2, "in", "exact")


@query(sql("supply", more=_Q1 + ", " + _walk("supply", 2), body="SELECT nid FROM w2"))
def k_neighbors_sql(spark, d):
    e, v = _supplier(spark, d)
    sqlapi.register(spark, Graph(e), "et_")
    return sqlapi.k_step_exact(spark, v, 2, "et_edges")


_QC = "q1 AS MATERIALIZED (SELECT max(dst) AS nid FROM chain)"


@query(sql("chain", more=_QC + ", " + _walk("chain", 3), body="SELECT nid, CAST(max(s) AS INTEGER) AS step FROM (SELECT nid, 3 AS s FROM w3 UNION ALL SELECT nid, 2 FROM w2) GROUP BY nid HAVING nid NOT IN (SELECT nid FROM q1)"))
def k_neighbors_last_two(spark, d):
    e = cut(graphs.turn_chain(spark, d))
    return t.k_neighbors(Graph(e), e.agg(F.max("dst")).first()[0], 3, "in", "last_two")


@query(sql("flow", more=picks("flow", 1, "q1") + ", " + _walk("flow", 2, "src", "dst"), body=_within(2)))
def k_neighbors_out(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return t.k_neighbors(Graph(e), pick(e, 1)[0], 2, "out")


_TOX = "q AS MATERIALIZED (SELECT DISTINCT doc_id AS nid FROM labels WHERE quality = 1)"
_IND = "SELECT src, dst, weight FROM {e} WHERE src IN (SELECT nid FROM q) AND dst IN (SELECT nid FROM q)"


def _good_docs(spark, d):
    return graphs.load(spark, d, "labels").where("quality = 1").select(F.col("doc_id").alias("nid")).distinct()


for _c in ("count", "semijoin"):
    query(sql("share", more=_TOX, body=_IND.format(e="share")), f"induced_{'count2' if _c == 'count' else _c}")(lambda spark, d, m=_c: t.induced_subgraph(Graph(graphs.doc_share(spark, d)), _good_docs(spark, d), m))


@query(sql("share", more=_TOX, body=_IND.format(e="share")))
def induced_sql(spark, d):
    sqlapi.register(spark, Graph(graphs.doc_share(spark, d)), "et_")
    _good_docs(spark, d).createOrReplaceTempView("et_q")
    return sqlapi.induced(spark, "et_q", "et_edges")


@query(sql("share", more=_TOX, body="SELECT src, dst FROM share WHERE src IN (SELECT nid FROM q) AND dst IN (SELECT nid FROM q)"))
def induced_materialized(spark, d):
    e = cut(graphs.doc_share(spark, d))
    return baselines.induced_by_incidence(e, baselines.materialized_incidence(e), _good_docs(spark, d))


@query(sql("flow", more=_FLOWN + ", " + picks("fe", 20), body=_IND.format(e="fe")))
def induced_ccb_gs(spark, d):
    g, e = flow_store(spark, d)
    return t.induced_subgraph(g, pick(e, 20))


_EGO1 = "q AS MATERIALIZED (SELECT nid FROM q1 UNION SELECT dst FROM {e} WHERE src IN (SELECT nid FROM q1) UNION SELECT src FROM {e} WHERE dst IN (SELECT nid FROM q1))"


@query(sql("flow", more=picks("flow", 1, "q1") + ", " + _EGO1.format(e="flow"), body=_IND.format(e="flow")))
def egonet_1(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return t.egonet(Graph(e), pick(e, 1)[0])


@query(sql("flow", more=_FLOWN + ", " + picks("fe", 1, "q1") + ", " + _EGO1.format(e="fe"), body=_IND.format(e="fe")))
def egonet_ccb_gs(spark, d):
    g, e = flow_store(spark, d)
    return t.egonet(g, pick(e, 1)[0], method="count")


_HOT = "q1 AS MATERIALIZED (SELECT src AS nid FROM share GROUP BY src ORDER BY md5(CAST(src AS VARCHAR)) LIMIT 1)"
_BOTH = "bb AS MATERIALIZED (SELECT src, dst FROM share UNION SELECT dst, src FROM share)"


@query(sql("share", more=_HOT + ", " + _BOTH + ", " + _walk("bb", 2) + ", q AS MATERIALIZED (SELECT nid FROM w0 UNION SELECT nid FROM w1 UNION SELECT nid FROM w2)", body=_IND.format(e="share")))
def egonet_2(spark, d):
    e = cut(graphs.doc_share(spark, d))
    v = e.select("src").distinct().orderBy(F.md5(F.col("src").cast("string"))).limit(1).first()[0]
    return t.egonet(Graph(e), v, 2)


@query(sql("flow", more=picks("flow", 10) + """, nr AS MATERIALIZED (SELECT nid AS qid, nid FROM q UNION SELECT q.nid, dst FROM flow JOIN q ON src = q.nid UNION SELECT q.nid, src FROM flow JOIN q ON dst = q.nid),
    f AS MATERIALIZED (SELECT n.qid, nodes, coalesce(edges, 0) AS edges, coalesce(w, 0) AS weight FROM (SELECT qid, count(*) AS nodes FROM nr GROUP BY qid) n LEFT JOIN (SELECT a.qid, count(*) AS edges, sum(weight) AS w FROM flow
    JOIN nr a ON a.nid = src JOIN nr b ON b.nid = dst AND a.qid = b.qid GROUP BY a.qid) x ON x.qid = n.qid)""",
    body="SELECT CAST(qid AS VARCHAR) AS qid, nodes, edges, CAST(weight AS DOUBLE) AS weight, round(edges / nodes, 9) AS edges_per_node, round(weight / nodes, 9) AS weight_per_node FROM f"))
def ego_features(spark, d):
    e = cut(graphs.user_flow(spark, d))
    f = apps.ego_features(Graph(e), pick(e, 10))
    return f.select("qid", "nodes", "edges", "weight", F.round("edges_per_node", 9).alias("edges_per_node"), F.round("weight_per_node", 9).alias("weight_per_node"))


def _core(e: str, k: int, rounds: int) -> str:
    parts = [f"c0 AS MATERIALIZED (SELECT src AS u, dst AS v FROM {e} WHERE src <> dst UNION SELECT dst, src FROM {e} WHERE src <> dst)"]
    for i in range(rounds):
        parts += [f"g{i} AS MATERIALIZED (SELECT u FROM c{i} GROUP BY u HAVING count(*) >= {k})", f"c{i + 1} AS MATERIALIZED (SELECT u, v FROM c{i} WHERE u IN (SELECT u FROM g{i}) AND v IN (SELECT u FROM g{i}))"]
    parts.append(f"re AS (SELECT u AS nid, u AS b FROM g{rounds - 1} UNION SELECT nid, v FROM re JOIN c{rounds} ON u = b)")
    return ", ".join(parts)


_KC = "SELECT nid, min(b) AS component FROM re GROUP BY nid"
query(sql("share", more=_core("share", 6, 1), body=_KC), "kcore_single_pass")(lambda spark, d: t.k_core(Graph(cut(graphs.doc_share(spark, d))), 6, "single_pass"))
query(sql("share", more=_core("share", 6, 12), body=_KC), "kcore_peel")(lambda spark, d: t.k_core(Graph(cut(graphs.doc_share(spark, d))), 6))
query(sql("ps", more=_core("ps", 24, 10), body=_KC), "kcore_part_supp")(lambda spark, d: t.k_core(Graph(cut(graphs.part_supp(spark, d))), 24))


def _cores(e: str, top: int, rounds: int) -> str:
    """Core numbers up to `top` by a chain of peels with warm starts."""
    parts = [f"k0 AS MATERIALIZED (SELECT src AS u, dst AS v FROM {e} UNION SELECT dst, src FROM {e})"]
    last = "k0"
    for k in range(1, top + 1):
        for r in range(rounds):
            name = f"k{k}_{r}"
            parts.append(f"{name} AS MATERIALIZED (SELECT u, v FROM {last} WHERE u IN (SELECT u FROM {last} GROUP BY u HAVING count(*) >= {k}) AND v IN (SELECT u FROM {last} GROUP BY u HAVING count(*) >= {k}))")
            last = name
        parts.append(f"kk{k} AS MATERIALIZED (SELECT DISTINCT u AS nid, {k} AS core FROM {last})")
    return ", ".join(parts)


@query(sql("chain", more=_cores("chain", 2, 9), body="SELECT nid, CAST(max(core) AS INTEGER) AS core FROM (SELECT * FROM kk1 UNION ALL SELECT * FROM kk2) GROUP BY nid"))
def core_numbers(spark, d):
    return t.core_numbers(Graph(cut(graphs.turn_chain(spark, d))))


_XS = """xs AS MATERIALIZED (SELECT * FROM supply UNION ALL SELECT * FROM geo), va AS MATERIALIZED (SELECT s_suppkey * 8 + 2 AS nid FROM supplier JOIN nation ON n_nationkey = s_nationkey WHERE n_regionkey = 1),
    vb AS MATERIALIZED (SELECT DISTINCT l_partkey * 8 + 1 AS nid FROM lineitem)"""
_X = "SELECT src, dst, weight FROM xs WHERE (src IN (SELECT nid FROM va) AND dst IN (SELECT nid FROM vb)) OR (src IN (SELECT nid FROM vb) AND dst IN (SELECT nid FROM va))"


def _cross(method):
    def run(spark, d):
        n = graphs.load(spark, d, "nation").where("n_regionkey = 1")
        a = graphs.load(spark, d, "supplier").join(n, F.col("s_nationkey") == F.col("n_nationkey")).select((F.col("s_suppkey") * 8 + 2).alias("nid"))
        b = graphs.load(spark, d, "lineitem").select((F.col("l_partkey") * 8 + 1).alias("nid")).distinct()
        return t.cross_edges(Graph(cut(graphs.supply(spark, d, tree=True))), a, b, method)

    return run


query(sql("supply", "geo", more=_XS, body=_X), "cross_edges_difference")(_cross("difference"))
query(sql("supply", "geo", more=_XS, body=_X), "cross_edges_direct")(_cross("direct"))


def _dist(e: str, k: int, near: str, far: str, weight: str = "weight") -> str:
    parts = ["d0 AS MATERIALIZED (SELECT nid, 0e0 AS dist FROM q1)"]
    for i in range(k):
        parts.append(f"d{i + 1} AS MATERIALIZED (SELECT nid, min(dist) AS dist FROM (SELECT * FROM d{i} UNION ALL SELECT {far}, {weight} + dist FROM {e} JOIN d{i} ON {near} = nid) GROUP BY nid)")
    return ", ".join(parts)


_QS = "q1 AS MATERIALIZED (SELECT DISTINCT src AS nid, md5(CAST(src AS VARCHAR)) AS h FROM supply WHERE src % 8 = 0 ORDER BY h LIMIT 1)"


@query(sql("supply", more=_QS + ", " + _dist("supply", 2, "src", "dst", "1e0"), body="SELECT nid, dist FROM d2"))
def sssp_from(spark, d):
    e = cut(graphs.supply(spark, d))
    v = e.where("src % 8 = 0").select("src").distinct().orderBy(F.md5(F.col("src").cast("string"))).limit(1).first()[0]
    return t.sssp(Graph(e), v, 2, unit=True)


@query(sql("chain", more=_QC + ", " + _dist("chain", 4, "dst", "src"), body="SELECT nid, dist FROM d4"))
def sssp_to(spark, d):
    e = cut(graphs.turn_chain(spark, d))
    return t.sssp(Graph(e), e.agg(F.max("dst")).first()[0], 4, "to")


@query(sql("flow", more=picks("flow", 1, "q1") + ", " + _dist("flow", 3, "src", "dst"), body="SELECT nid, dist FROM d3"))
def sssp_weighted(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return t.sssp(Graph(e), pick(e, 1)[0], 3)


@query(sql("flow", more=picks("flow", 1, "q1") + ", l1 AS MATERIALIZED (SELECT src AS nid, min(weight) AS dist FROM flow WHERE dst IN (SELECT nid FROM q1) GROUP BY src)", body="SELECT src AS nid, min(weight + dist) AS dist FROM flow JOIN l1 ON dst = nid GROUP BY src"))
def sssp_literal(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return t.sssp(Graph(e), pick(e, 1)[0], 2, "to", keep=False)


@query(sql("flow", more=picks("flow", 1, "q1") + ", " + _dist("flow", 1, "dst", "src"), body="SELECT src AS nid, min(weight + dist) AS dist FROM flow JOIN d1 ON dst = nid GROUP BY src"))
def sssp_sql_step(spark, d):
    e = cut(graphs.user_flow(spark, d))
    sqlapi.register(spark, Graph(e), "et_")
    cut(t.sssp(Graph(e), pick(e, 1)[0], 1, "to")).createOrReplaceTempView("et_vec")
    return sqlapi.distance_step(spark, "et_vec", "et_edges")


@query(sql("flow", more=picks("flow", 10), body="SELECT DISTINCT CAST(q.nid AS VARCHAR) AS qid, dst AS nid FROM flow JOIN q ON src = q.nid WHERE dst <> q.nid"))
def batch_neighbors(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return t.batch_neighbors(Graph(e), _seeds(spark, e, 10))


@query(sql("flow", more=picks("flow", 5) + """, b0 AS MATERIALIZED (SELECT CAST(nid AS VARCHAR) AS qid, nid, 0e0 AS dist FROM q), b1 AS MATERIALIZED (SELECT qid, nid, min(dist) AS dist FROM (SELECT * FROM b0 UNION ALL SELECT qid, dst, weight + dist FROM flow JOIN b0 ON src = nid) GROUP BY qid, nid)""",
    body="SELECT qid, nid, min(dist) AS dist FROM (SELECT * FROM b1 UNION ALL SELECT qid, dst, weight + dist FROM flow JOIN b1 ON src = nid) GROUP BY qid, nid"))
def batch_sssp(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return t.sssp(Graph(e), _seeds(spark, e, 5), 2)


# ---------------------------------------------------------------- applications
@query(sql("flow", more=_pr("flow"), body="SELECT nid, round(r, 9) AS rank FROM r10 ORDER BY r DESC, nid LIMIT 10"))
def top_ranked(spark, d):
    return _rank(apps.top_ranked(Graph(cut(graphs.user_flow(spark, d)))))


@query(sql("flow", more=_lr("flow"), body=_LR + " ORDER BY sum(s) DESC, nid LIMIT 10"))
def top_edges(spark, d):
    return _rank(apps.top_edges(Graph(cut(graphs.user_flow(spark, d)))))


@query(sql("chain", more=_BFS, body="SELECT CAST(radius AS INTEGER) AS radius, count(*) AS nodes FROM (SELECT a, min(h) AS radius FROM (SELECT a, h, sum(count(*)) OVER (PARTITION BY a ORDER BY h) AS n, sum(count(*)) OVER (PARTITION BY a) AS t FROM f GROUP BY a, h) WHERE n >= 0.9e0 * t GROUP BY a) GROUP BY radius"))
def radius_profile(spark, d):
    return apps.radius_profile(Graph(cut(graphs.turn_chain(spark, d))))


@query(sql("supply", more=_QS + ", " + _dist("supply", 2, "src", "dst", "1e0"), body="SELECT CAST(dist AS INTEGER) AS ring, count(*) AS nodes FROM d2 GROUP BY dist"))
def distance_rings(spark, d):
    e = cut(graphs.supply(spark, d))
    v = e.where("src % 8 = 0").select("src").distinct().orderBy(F.md5(F.col("src").cast("string"))).limit(1).first()[0]
    return apps.distance_rings(Graph(e), v, 2)


@query(sql("flow", more=picks("flow", 1, "q1") + ", bb AS MATERIALIZED (SELECT src, dst FROM flow UNION SELECT dst, src FROM flow), dg AS MATERIALIZED (SELECT nid, count(*) AS degree FROM (SELECT unnest([src, dst]) AS nid FROM flow) GROUP BY nid), " + _walk("bb", 2) + f", ri AS ({_within(2)})",
    body="SELECT step, nid, degree FROM (SELECT step, ri.nid, degree, row_number() OVER (PARTITION BY step ORDER BY degree DESC, ri.nid) AS r FROM ri JOIN dg ON dg.nid = ri.nid) WHERE r <= 20"))
def browse(spark, d):
    e = cut(graphs.user_flow(spark, d))
    return apps.browse(Graph(e), pick(e, 1)[0], 2)


@query(sql("flow", more="sets AS MATERIALIZED (SELECT CAST(nid % 2 AS VARCHAR) AS qid, nid FROM (SELECT src AS nid FROM flow UNION SELECT dst FROM flow))",
    body="""SELECT qid, CAST(sum(CASE WHEN h = 2 THEN 1 ELSE 0 END) AS BIGINT) AS inside, CAST(sum(CASE WHEN h = 1 THEN 1 ELSE 0 END) AS BIGINT) AS outside, sum(CASE WHEN h = 1 THEN weight ELSE 0 END) AS outside_weight
    FROM (SELECT qid, src, dst, weight, count(*) AS h FROM (SELECT qid, src, dst, weight FROM flow JOIN sets ON nid = src UNION ALL SELECT qid, src, dst, weight FROM flow JOIN sets ON nid = dst) GROUP BY ALL) GROUP BY qid"""))  # fmt: skip
def isolation(spark, d):
    e = cut(graphs.user_flow(spark, d))
    sets = Graph(e).nodes().select((F.col("nid") % 2).cast("string").alias("qid"), "nid")
    return apps.isolation(Graph(e), sets).drop("ratio")


# ---------------------------------------------------------------- operators around the methods
@query(sql("flow", more=_FLOWN, body="""SELECT scheme, gr, gc, count(*) AS edges, count(DISTINCT (p, q)) AS tiles FROM (SELECT 'grid' AS scheme, * FROM (""" + _placed("grid") + """) UNION ALL SELECT 'vertical', * FROM (""" + _placed("vertical") + """))
    GROUP BY GROUPING SETS ((scheme, gr, gc), (scheme, gr), (scheme, gc), (scheme), ())"""))  # fmt: skip
def storage_cube(spark, d):
    e, n = _flow_numbered(spark, d)
    rows = None
    for name in ("grid", "vertical"):
        gr, gc = blocks.placement(name, -(-n // FL), FILES)
        r = blocks.tile(e, n, FL).select(F.lit(name).alias("scheme"), gr.alias("gr"), gc.alias("gc"), "p", "q")
        rows = r if rows is None else rows.union(r)
    return rows.groupingSets([["scheme", "gr", "gc"], ["scheme", "gr"], ["scheme", "gc"], ["scheme"], []], "scheme", "gr", "gc").agg(F.count("*").alias("edges"), F.count_distinct("p", "q").alias("tiles"))


_DG = "dg AS MATERIALIZED (SELECT src AS nid, count(*) AS degree FROM supply GROUP BY src)"


@query(sql("supply", more=_DG, body="SELECT nid, degree FROM dg ORDER BY degree DESC, nid LIMIT 20"))
def topk_hubs(spark, d):
    return gq.degrees(Graph(graphs.supply(spark, d))).orderBy(F.desc("degree"), "nid").limit(20)


@query(sql("supply", more=_DG, body="SELECT nid, degree, rank() OVER (PARTITION BY nid % 8 ORDER BY degree DESC) AS rank, dense_rank() OVER (PARTITION BY nid % 8 ORDER BY degree DESC) AS dense FROM dg"))
def rank_degree(spark, d):
    w = Window.partitionBy(F.col("nid") % 8).orderBy(F.desc("degree"))
    return gq.degrees(Graph(graphs.supply(spark, d))).select("nid", "degree", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"))


_P2 = "SELECT src, dst FROM flow"
_P3 = "SELECT dst AS src, src AS dst FROM flow"


def _sets(op):
    def run(spark, d):
        e = cut(graphs.user_flow(spark, d)).select("src", "dst")
        r = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
        return op(e, r)

    return run


query(sql("flow", body=f"{_P2} UNION {_P3}"), "set_union_edges")(_sets(lambda a, b: a.union(b).distinct()))
query(sql("flow", body=f"{_P2} INTERSECT {_P3}"), "set_intersect_edges")(_sets(lambda a, b: a.intersect(b)))
query(sql("flow", body=f"{_P2} EXCEPT {_P3}"), "set_except_edges")(_sets(lambda a, b: a.exceptAll(b)))
query(sql("flow", body=f"SELECT src AS u, dst AS v FROM ({_P2} UNION {_P3})"), "sym_edges")(lambda spark, d: undirected(graphs.user_flow(spark, d)))
query(sql("flow", body=f"SELECT round((SELECT count(*) FROM ({_P2} INTERSECT {_P3})) / (SELECT count(*) FROM flow), 9) AS reciprocity"), "reciprocity")(
    lambda spark, d: _sets(lambda a, b: a.join(b.withColumn("back", F.lit(1)), ["src", "dst"], "left").agg(F.round(F.count("back") / F.count("*"), 9).alias("reciprocity")))(spark, d)
)


@query("SELECT user_id AS src, event_type AS dst, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k, count(*) AS events FROM events GROUP BY ALL")
def json_edge_attr(spark, d):
    k = F.get_json_object("props", "$.k").cast("long")
    return graphs.load(spark, d, "events").groupBy(F.col("user_id").alias("src"), F.col("event_type").alias("dst")).agg(F.sum(k).alias("k"), F.count("*").alias("events"))


@query("SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour, event_type, count(*) AS edges FROM events GROUP BY ALL")
def edge_window_counts(spark, d):
    w = graphs.load(spark, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 hour").alias("w"), "event_type").agg(F.count("*").alias("edges"))
    return w.select(F.unix_timestamp("w.start").alias("hour"), "event_type", "edges")


@query("""SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS first_us, count(*) AS events FROM (SELECT *, sum(n) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s
    FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS n FROM events)) GROUP BY user_id, s""")  # fmt: skip
def session_flow(spark, d):
    e = graphs.load(spark, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    s = e.groupBy("user_id", F.session_window("t", "30 minutes").alias("w")).agg(F.min("t").alias("m"), F.count("*").alias("events"))
    return s.select("user_id", F.unix_micros("m").alias("first_us"), "events")


@query("""SELECT a.event_id, (SELECT arg_max(b.value, (b.ts, b.event_id)) FROM events b WHERE b.event_type = 'purchase' AND b.user_id = a.user_id AND (b.ts, b.event_id) <= (a.ts, a.event_id)) AS last_value FROM events a""")
def asof_snapshot(spark, d):
    """As-of join: the value of the user's latest purchase up to each event."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return graphs.load(spark, d, "events").select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(w).alias("last_value"))


@query(sql("flow", more=_FLOWN + f", rg AS (SELECT i AS part, i * {FL} AS lo, (i + 1) * {FL} AS hi FROM sz, range(k) x(i))", body="SELECT part, count(*) AS nodes FROM fm JOIN rg ON nid >= lo AND nid < hi GROUP BY part"))
def range_block_lookup(spark, d):
    """Range join of nodes with block ranges, rewritten to an equi-join on the block number."""
    _, n = _flow_numbered(spark, d)
    ranges = spark.range(-(-n // FL)).select(F.col("id").alias("part"), (F.col("id") * FL).alias("lo"), ((F.col("id") + 1) * FL).alias("hi"))
    nodes = spark.range(n).withColumnRenamed("id", "nid").withColumn("b", F.floor(F.col("nid") / FL))
    return nodes.join(ranges, F.col("b") == F.col("part")).where("nid >= lo and nid < hi").groupBy("part").agg(F.count("*").alias("nodes"))


@query(sql("flow", more=_FLOWN + f", oc AS (SELECT DISTINCT src // {FL} AS p, dst // {FL} AS q FROM fe)", body="SELECT a.i AS p, b.i AS q, oc.p IS NOT NULL AS occupied FROM sz, range(k) a(i) CROSS JOIN (SELECT i FROM sz, range(k) y(i)) b LEFT JOIN oc ON oc.p = a.i AND oc.q = b.i"))
def block_occupancy(spark, d):
    """All block pairs and whether they hold an edge; the cross join is of block numbers only."""
    e, n = _flow_numbered(spark, d)
    k = spark.range(-(-n // FL))
    every = k.withColumnRenamed("id", "p").crossJoin(k.withColumnRenamed("id", "q"))
    some = blocks.tile(e, n, FL).select("p", "q").distinct().withColumn("occupied", F.lit(True))
    return every.join(some, ["p", "q"], "left").select("p", "q", F.coalesce("occupied", F.lit(False)).alias("occupied"))


@query(sql("flow", body="SELECT src AS nid, count(DISTINCT dst) AS exact FROM flow GROUP BY src"))
def distinct_neighbors(spark, d):
    return graphs.user_flow(spark, d).groupBy(F.col("src").alias("nid")).agg(F.count_distinct("dst").alias("exact"))


@query()
def approx_neighbors(spark, d):
    return graphs.user_flow(spark, d).groupBy(F.col("src").alias("nid")).agg(F.approx_count_distinct("dst").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("dst")).alias("sketch"))


@query(sql("flow", body="SELECT src, dst, weight FROM flow"))
def ingest_text(spark, d):
    """Edges written as text, read and validated again."""
    path = scratch(spark, "text")
    ingest.write(graphs.user_flow(spark, d), path, "text")
    good, _ = ingest.validate(ingest.read(spark, path, "text"))
    return ingest.edges(good)


@query("SELECT CASE WHEN c_acctbal < 0 THEN 'negative end' ELSE NULL END AS reason, count(*) AS n FROM customer WHERE c_acctbal < 0 GROUP BY 1")
def ingest_quarantine(spark, d):
    raw = graphs.load(spark, d, "customer").select(F.floor("c_acctbal").cast("string").alias("src"), F.col("c_custkey").cast("string").alias("dst"), F.lit("1").alias("weight"))
    return ingest.validate(raw)[1].groupBy("reason").agg(F.count("*").alias("n"))


@query()
def plan_explain(spark, d):
    g, e = flow_store(spark, d)
    v = pick(e, 1)[0]
    rows = [(q, planner.compile_query(g, q, **a).explain()) for q, a in (("pagerank", {}), ("neighbors", {"v": v}), ("egonet", {"v": v}), ("sssp", {"source": v, "max_len": 3}), ("induced_subgraph", {"nodes": [v]}))]
    return spark.createDataFrame(rows, "query string, plan string")


@query(sql("flow", more=_FLOWN + ", " + picks("fe", 1, "q1"), body="SELECT src, dst FROM fe WHERE src IN (SELECT nid FROM q1)"))
def udtf_decode(spark, d):
    """Decoding as SQL: a table function over the selected blocks."""
    sqlapi.register_functions(spark)
    g, e = flow_store(spark, d)
    v = pick(e, 1)[0]
    g.store.blocks("out", [v]).createOrReplaceTempView("et_blocks")
    w = g.store.manifest["width"]
    return spark.sql(f"SELECT x.src, x.dst FROM et_blocks b, LATERAL decode_block(b.codec, b.payload, CAST(b.m AS INT), b.l_p, b.l_q, b.p * {w}, b.q * {w}) x WHERE x.src = :v", args={"v": v})


@query(sql("flow", more=_FLOWN + ", " + picks("fe", 1, "q1"), body="SELECT src, dst, weight FROM fe WHERE src IN (SELECT nid FROM q1)"))
def datasource_scan(spark, d):
    """The store through format('edgetile'): the filter on src becomes a list of grid files."""
    from .sources import datasource

    datasource.register(spark)
    g, e = flow_store(spark, d)
    return spark.read.format("edgetile").option("path", g.store.path).load().where(F.col("src") == pick(e, 1)[0])


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from . import tile_queries, workloads  # noqa: F401

    return QUERIES | workloads.QUERIES


def oracle_sql() -> dict[str, str]:
    queries()
    return dict(SQL)
