"""The ten operators as queries over whole tables, with production parameters, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import importance, jaccard, lines, packing, pieces, pii, rules, sharding, urls, vectors
from .common import load


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.best_fit(load(spark, sf_dir, "documents"))


def op2_quality_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return importance.resample(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.dedup(load(spark, sf_dir, "documents"))


def _model(model_file: str | None) -> pieces.Model:
    """A SentencePiece model, by default the public one installed beside Python."""
    if model_file is None:
        from edgetile import _tokenizer_assets

        model_file = _tokenizer_assets.path("piece_bpe_32k.model")
    return pieces.Model.load(model_file)


def op4_sentencepiece(spark: SparkSession, sf_dir: str, model_file: str | None = None) -> DataFrame:
    """Ids of every document, and whether they decode to its text."""
    return pieces.encode(load(spark, sf_dir, "documents"), _model(model_file), scanned=True, round_trip=True)


def sentencepiece_decode(spark: SparkSession, sf_dir: str, model_file: str | None = None) -> DataFrame:
    """Every document encoded and decoded again."""
    m = _model(model_file)
    return pieces.decode(pieces.encode(load(spark, sf_dir, "documents"), m, scanned=True), m)


def sentencepiece_viterbi(spark: SparkSession, sf_dir: str, model_file: str | None = None) -> DataFrame:
    """Every document by the Viterbi fold: the public model's pieces with their scores read as log probabilities of a unigram model."""
    return pieces.encode(load(spark, sf_dir, "documents"), _model(model_file).as_unigram(), scanned=True, round_trip=True)


def op5_pii_redaction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.redact(load(spark, sf_dir, "documents"), count_column="n_marks")


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.apply_rules(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op7_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_dedup(load(spark, sf_dir, "embeddings"))


def op8_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class and number of links of every document; jaccard.join lists the pairs."""
    return jaccard.linked(load(spark, sf_dir, "documents"))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shards(load(spark, sf_dir, "documents"))


def op10_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.decide(load(spark, sf_dir, "pages"))


def queries() -> dict:
    return {k: f for k, f in globals().items() if k.startswith(("op", "sentencepiece_")) and callable(f) and k != "oracle_sql"}


_LINES = f"""
WITH raw AS MATERIALIZED (SELECT doc_id, unnest(string_split(text, chr(10))) AS l, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS i FROM documents WHERE text IS NOT NULL),
ln AS MATERIALIZED (SELECT doc_id, i, CAST('0x' || substr(md5(x), 1, 15) AS BIGINT) AS h, length(x) AS n, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS p
    FROM (SELECT doc_id, i, trim(l, ' ' || chr(9) || chr(13)) AS x FROM raw) WHERE x <> ''),
pairs AS (SELECT a.doc_id AS d, a.p, a.i, a.n, b.doc_id AS s, a.p - b.p AS g FROM ln a JOIN ln b ON a.h = b.h AND (b.doc_id < a.doc_id OR b.doc_id = a.doc_id AND b.p < a.p)),
runs AS (SELECT *, p - row_number() OVER (PARTITION BY d, s, g ORDER BY p) AS run FROM pairs),
sized AS (SELECT d, i, count(*) OVER (PARTITION BY d, s, g, run) AS c, sum(n) OVER (PARTITION BY d, s, g, run) AS chars FROM runs),
gone AS MATERIALIZED (SELECT DISTINCT d, i FROM sized WHERE c >= {lines.WINDOW} OR chars >= {lines.LONG_CHARS}),
kept AS (SELECT doc_id, string_agg(l, chr(10) ORDER BY raw.i) AS t FROM raw LEFT JOIN gone ON d = doc_id AND gone.i = raw.i WHERE gone.i IS NULL GROUP BY doc_id),
made AS (SELECT doc_id, CASE WHEN trim(regexp_replace(coalesce(t, ''), '\\s', '', 'g')) = '' THEN '' ELSE t END AS t FROM (SELECT DISTINCT d FROM gone) LEFT JOIN kept ON doc_id = d),
cut AS (SELECT g.d, coalesce(made.t, '') AS t FROM (SELECT DISTINCT d FROM gone) g LEFT JOIN made ON made.doc_id = g.d)
SELECT doc_id, CASE WHEN cut.d IS NULL THEN text ELSE t END AS text, lang, source, CASE WHEN cut.d IS NULL THEN n_chars ELSE length(t) END AS n_chars FROM documents LEFT JOIN cut ON cut.d = doc_id"""

_VECTORS = f"""
WITH RECURSIVE e AS MATERIALIZED (SELECT a.vec_id AS u, b.vec_id AS v FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.embedding, b.embedding) >= {vectors.THRESHOLD}),
r AS (SELECT vec_id, vec_id AS b FROM embeddings UNION SELECT vec_id, v FROM r JOIN e ON u = b)
SELECT vec_id, min(b) AS component, vec_id = min(b) AS keep FROM r GROUP BY vec_id"""


def _url_sql() -> str:
    host = lambda u: f"regexp_replace(lower(regexp_extract({u}, '^[a-zA-Z]+://([^/?#]*)', 1)), '^(www\\.|m\\.)|:(80|443)$', '', 'g')"
    norm = lambda u: f"{host(u)} || regexp_replace(regexp_replace(regexp_replace({u}, '^[a-zA-Z]+://[^/?#]*|[?#].*$', '', 'g'), '/$', ''), '\\.html$', '')"
    rule = lambda u: f"CASE WHEN regexp_matches({u}, '{urls.ALLOW}') THEN 'allow' WHEN regexp_matches({u}, '{urls.BLOCK}') THEN 'block' END"
    quoted = [x.replace("'", "''") for x in (urls._CANONICAL, urls._CANONICAL_2, urls._REFRESH)]
    links = ", ".join(f"regexp_extract(html, '{x}', 1)" for x in quoted)
    return f"""
WITH RECURSIVE pg AS MATERIALIZED (SELECT page_id, url, html, CASE WHEN length(trim(url)) > 0 THEN md5({norm("url")}) END AS node, CASE WHEN length(trim(url)) > 0 THEN {rule("url")} END AS own_rule FROM pages),
lk AS (SELECT node, url, unnest([{links}]) AS link FROM pg WHERE node IS NOT NULL AND html IS NOT NULL),
ab AS (SELECT node, CASE WHEN regexp_matches(link, '^[a-zA-Z]+://') THEN link WHEN link LIKE '//%' THEN 'http:' || link WHEN link LIKE '/%' THEN regexp_extract(url, '^([a-zA-Z]+://[^/?#]*)', 1) || link
    ELSE regexp_extract(url, '^([a-zA-Z]+://[^?#]*/|[a-zA-Z]+://[^/?#]*)', 1) || CASE WHEN regexp_matches(url, '^[a-zA-Z]+://[^/?#]*$') THEN '/' ELSE '' END || link END AS dest FROM lk WHERE link <> ''),
tg AS MATERIALIZED (SELECT node, md5({norm("dest")}) AS target, {rule("dest")} AS rule FROM ab),
e AS (SELECT node AS u, target AS v FROM tg UNION SELECT target, node FROM tg),
nd AS (SELECT node FROM pg WHERE node IS NOT NULL UNION SELECT target FROM tg),
r AS (SELECT node, node AS b FROM nd UNION SELECT r.node, v FROM r JOIN e ON u = b),
cc AS MATERIALIZED (SELECT node, min(b) AS component FROM r GROUP BY node),
cl AS (SELECT component, bool_or(rule = 'allow') AS yes, bool_or(rule = 'block') AS no FROM (SELECT node, own_rule AS rule FROM pg UNION ALL SELECT target, rule FROM tg) JOIN cc USING (node) WHERE rule IS NOT NULL GROUP BY component)
SELECT page_id, url, component, own_rule, coalesce(d = 'block', false) AS blocked, CASE WHEN d IS NULL THEN NULL WHEN own_rule = d THEN d ELSE 'alias of ' || d END AS reason
FROM (SELECT pg.*, cc.component, CASE WHEN yes THEN 'allow' WHEN no THEN 'block' END AS d FROM pg LEFT JOIN cc USING (node) LEFT JOIN cl USING (component))"""


def oracle_sql() -> dict[str, str]:
    """SQL of the operators whose rows SQL can give; the others are held against brute force in tests."""
    return {"sentencepiece_decode": "SELECT doc_id, replace(text, chr(9601), ' ') AS text FROM documents", "op3_line_dedup": _LINES, "op7_embedding_near_dedup": _VECTORS, "op10_url_filters": _url_sql()}
