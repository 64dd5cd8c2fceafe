"""The graphs that the given tables carry. Composite ids are key * 8 + kind, so that kinds never meet."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..iterate import tasks_for

CUSTOMER, PART, SUPPLIER, NATION, REGION = range(5)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _id(column: str, kind: int):
    return F.col(column).cast("long") * 8 + kind


def web_links_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst) as host and path: host-relative links of every page."""
    site = F.lower(F.regexp_extract("url", r"^[a-zA-Z]+://([^/?#]+)", 1))
    path = F.regexp_extract("url", r"^[a-zA-Z]+://[^/?#]+([^?#]*)", 1)
    pages = load(spark, sf_dir, "pages").select(site.alias("h"), F.concat(site, path).alias("src"), F.explode(F.expr("regexp_extract_all(html, 'href=\"(/[^\"?#]*)', 1)")).alias("p"))
    return pages.select("src", F.concat("h", "p").alias("dst")).distinct()


def user_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive users within one hour, weighted by how often; the window is bounded by the hour."""
    w = Window.partitionBy(F.date_trunc("hour", "ts")).orderBy("ts", "event_id")
    e = load(spark, sf_dir, "events").select(F.col("user_id").alias("src"), F.lead("user_id").over(w).alias("dst"))
    return e.where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("weight"))


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    one = F.lit(1.0).alias("weight")
    s = load(spark, sf_dir, "supplier").select(_id("s_suppkey", SUPPLIER).alias("src"), _id("s_nationkey", NATION).alias("dst"), one)
    c = load(spark, sf_dir, "customer").select(_id("c_custkey", CUSTOMER).alias("src"), _id("c_nationkey", NATION).alias("dst"), one)
    n = load(spark, sf_dir, "nation").select(_id("n_nationkey", NATION).alias("src"), _id("n_regionkey", REGION).alias("dst"), one)
    return s.union(c).union(n)


def supply(spark: SparkSession, sf_dir: str, tree: bool = False) -> DataFrame:
    """customer -> part -> supplier, weighted by quantity; with tree also the places."""
    l = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    sold = l.join(o.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    tasks = tasks_for(spark, l.count())
    # nearly all pairs are different: they are shuffled before, not after, a first aggregation
    pairs = lambda df, u, v: df.select(u.alias("src"), v.alias("dst"), "l_quantity").repartition(*([tasks] if tasks else []), "src", "dst").groupBy("src", "dst").agg(F.sum("l_quantity").alias("weight"))
    a = pairs(sold, _id("o_custkey", CUSTOMER), _id("l_partkey", PART))
    b = pairs(l, _id("l_partkey", PART), _id("l_suppkey", SUPPLIER))
    return a.union(b).union(geo_tree(spark, sf_dir)) if tree else a.union(b)


def part_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    l = load(spark, sf_dir, "lineitem")
    return l.select(_id("l_partkey", PART).alias("src"), _id("l_suppkey", SUPPLIER).alias("dst")).distinct().withColumn("weight", F.lit(1.0))


def doc_share(spark: SparkSession, sf_dir: str, least_chars: int = 20, most_docs: int = 20) -> DataFrame:
    """Pairs a < b of documents with a common line of at least 20 characters found in 2 to 20 documents (part of the graph's definition)."""
    lines = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("l")).select("doc_id", F.trim("l").alias("l"))
    lines = lines.where(F.length("l") >= least_chars).select("doc_id", F.md5("l").alias("h")).distinct()
    good = lines.groupBy("h").agg(F.count("*").alias("c")).where(F.col("c").between(2, most_docs)).select("h")
    kept = lines.join(good, "h")
    a, b = kept.withColumnRenamed("doc_id", "src"), kept.withColumnRenamed("doc_id", "dst")
    return a.join(b, "h").where("src < dst").select("src", "dst").distinct().withColumn("weight", F.lit(1.0))


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = load(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    nxt = t.select("conv_id", (F.col("turn") - 1).alias("turn"))
    return t.join(nxt, ["conv_id", "turn"]).select((F.col("conv_id") * (1 << 20) + F.col("turn")).alias("src"), (F.col("conv_id") * (1 << 20) + F.col("turn") + 1).alias("dst"), F.lit(1.0).alias("weight"))


def vec_near(spark: SparkSession, sf_dir: str, least: float = 0.3) -> DataFrame:
    """Pairs a < b of embeddings of one label with cosine above `least`, weighted by it. The self-join is blocked by label."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, v: s + v)
    e = load(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding", F.sqrt(dot(F.col("embedding"), F.col("embedding"))).alias("n"))
    a, b = e.toDF("src", "label", "x", "xn"), e.toDF("dst", "label", "y", "yn")
    w = dot(F.col("x"), F.col("y")) / (F.col("xn") * F.col("yn"))
    return a.join(b, "label").where("src < dst").select("src", "dst", w.alias("weight")).where(F.col("weight") > least)
