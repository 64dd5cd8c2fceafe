"""Edge sources and sinks: text, csv, json, parquet, orc, tables, adjacency lists; validation with a quarantine; dot and json for display."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = r"\s+", columns: tuple[str, str, str | None] = ("src", "dst", None)) -> DataFrame:
    """Raw rows (src, dst, weight) as strings or numbers, before validation."""
    if fmt == "text":
        parts = F.split(F.trim("value"), sep)
        rows = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(#.*)?$"))
        return rows.select(F.get(parts, F.lit(0)).alias("src"), F.get(parts, F.lit(1)).alias("dst"), F.coalesce(F.get(parts, F.lit(2)), F.lit("1")).alias("weight"))
    if fmt == "csv":
        df = spark.read.option("header", True).csv(path)
    elif fmt == "json":
        df = spark.read.json(path)
    elif fmt == "table":
        df = spark.table(path)
    else:
        df = spark.read.format(fmt).load(path)
    return df.select(F.col(columns[0]).alias("src"), F.col(columns[1]).alias("dst"), (F.col(columns[2]) if columns[2] else F.lit(1.0)).alias("weight"))


def validate(raw: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(edges, quarantine): rows with a null, negative or non-numeric end or weight go to the quarantine with a reason."""
    s, d, w = (F.expr(f"try_cast({c} AS {t})") for c, t in (("src", "bigint"), ("dst", "bigint"), ("weight", "double")))
    reason = (
        F.when(F.col("src").isNull() | F.col("dst").isNull(), "null end")
        .when(s.isNull() | d.isNull(), "end is no integer")
        .when((s < 0) | (d < 0), "negative end")
        .when(w.isNull(), "weight is no number")
        .when(F.isnan(w), "weight is no number")
    )
    marked = raw.withColumn("reason", reason)
    return marked.where("reason is null").select(s.alias("src"), d.alias("dst"), w.alias("weight")), marked.where("reason is not null")


def edges(df: DataFrame, dedup: str = "sum") -> DataFrame:
    """Simple edges (src, dst, weight). dedup: sum, max or first weights of parallel edges, or none to keep them."""
    w = F.col("weight").cast("double") if "weight" in df.columns else F.lit(1.0)
    e = df.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), w.alias("weight"))
    if dedup == "none":
        return e
    return e.groupBy("src", "dst").agg({"sum": F.sum, "max": F.max, "first": F.min}[dedup]("weight").alias("weight"))


def from_adjacency(df: DataFrame, node: str = "src", neighbours: str = "nbrs") -> DataFrame:
    return df.select(F.col(node).cast("long").alias("src"), F.explode(neighbours).cast("long").alias("dst"), F.lit(1.0).alias("weight"))


def write(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Edge or result rows as text (tab), csv, json, orc or parquet."""
    if fmt == "text":
        df.select(F.concat_ws("\t", *df.columns)).write.text(path)
    elif fmt == "csv":
        df.write.option("header", True).csv(path)
    else:
        df.write.format(fmt).save(path)


def dot(edges_: DataFrame) -> DataFrame:
    """Lines of a dot file, one an edge."""
    return edges_.select(F.format_string("  %d -> %d [weight=%s];", "src", "dst", F.col("weight").cast("string")).alias("value"))
