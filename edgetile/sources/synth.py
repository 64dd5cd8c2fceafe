"""Generated graphs without a shuffle per edge: exact Kronecker powers and uniform pairs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SEED = ((0, 0), (0, 1), (1, 0), (1, 1), (1, 2), (2, 1), (2, 2))  # the ones of a 3 x 3 seed
SLICES = 1024


def md5_int(*parts: Column | str, digits: int = 8) -> Column:
    """The first hex digits of md5 of the parts joined by commas, as a long (DuckDB computes the same)."""
    text = F.concat_ws(",", *[F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")


def kron(spark: SparkSession, k: int, share: float = 1.0) -> DataFrame:
    """k-th Kronecker power of the seed: 3**k nodes, 7**k edges, each from the base-7 digits of its number. share < 1 keeps edges by hash."""
    i = F.col("id")
    rows, cols = F.array(*[F.lit(r) for r, _ in SEED]), F.array(*[F.lit(c) for _, c in SEED])
    src = dst = F.lit(0).cast("long")
    for d in range(k):
        digit = F.pmod(F.floor(i / F.lit(7**d)).cast("long"), F.lit(7)).cast("int")
        src = src + F.get(rows, digit) * F.lit(3**d).cast("long")
        dst = dst + F.get(cols, digit) * F.lit(3**d).cast("long")
    df = spark.range(7**k)
    if share < 1:
        df = df.where(md5_int("kron", i) < int(share * 16**8))
    return df.select(src.alias("src"), dst.alias("dst"), F.lit(1.0).alias("weight"))


def uniform(spark: SparkSession, n: int, m: int, over: float = 1.3) -> DataFrame:
    """Exactly m distinct uniform pairs on n nodes (all there are if fewer): draws are numbered, and of the distinct pairs those with the smallest first draws stay."""
    need = m
    if m >= 0.7 * n * n:
        raise ValueError("use bernoulli() for dense graphs")
    import math

    draws = int(-n * n * math.log1p(-need / (n * n)) * over) + 20
    d = spark.range(draws).select("id", F.pmod(md5_int("er", F.col("id") * 2), F.lit(n)).alias("src"), F.pmod(md5_int("er", F.col("id") * 2 + 1), F.lit(n)).alias("dst"))
    pairs = d.groupBy("src", "dst").agg(F.min("id").alias("id"))
    # the need-th smallest draw, by counts of slices of the draws and then within one slice: no task sorts all pairs
    part = F.floor(F.col("id") * SLICES / draws)
    rest, at = need, None
    for k, c in sorted((r[0], r[1]) for r in pairs.groupBy(part.alias("k")).count().collect()):  # at most SLICES rows
        if c >= rest:
            at = pairs.where(part == k).orderBy("id").limit(rest).agg(F.max("id")).first()[0]
            break
        rest -= c
    kept = pairs if at is None else pairs.where(F.col("id") <= at)
    return kept.select("src", "dst", F.lit(1.0).alias("weight"))


def bernoulli(spark: SparkSession, n: int, share: float) -> DataFrame:
    """Each of the n * n pairs with probability share, for small n."""
    i = F.col("id")
    return spark.range(n * n).where(md5_int("bern", i) < int(share * 16**8)).select(F.floor(i / n).alias("src"), F.pmod(i, F.lit(n)).alias("dst"), F.lit(1.0).alias("weight"))
