"""Shared plumbing of the text operators: table access, written cut points, row identity."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..iterate import drop, scratch
from ..shipping import ship

P = "_et_"  # prefix of every internal column: user columns never clash with it


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def map_arrow(df: DataFrame, function, schema) -> DataFrame:
    """mapInArrow with this package on the workers' path."""
    ship(df.sparkSession)
    return df.mapInArrow(function, schema)


def written(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """Cut the lineage: write df as Parquet under the shared folder and read it back with its own schema."""
    spark = df.sparkSession
    path = scratch(spark, "t")
    (df if columns is None else df.select(*columns)).write.parquet(path)
    return spark.read.schema(df.schema if columns is None else df.select(*columns).schema).parquet(path)


def discard(table: DataFrame) -> None:
    """Delete a table that written() made, once nothing reads it any more."""
    for path in {f.rsplit("/", 1)[0] for f in table.inputFiles()}:
        if "/t-" in path:
            drop(table.sparkSession, path)


def text_hash(column: str | Column = "text") -> Column:
    """64-bit hash of a text; with doc_id it identifies a row (rows equal in both are the same row to an operator)."""
    c = F.col(column) if isinstance(column, str) else column
    return F.xxhash64(F.coalesce(c, F.lit("\0null")))


def partitions_for(rows: int, per_partition: int) -> int:
    """A number of partitions that follows the data."""
    return max(1, math.ceil(rows / per_partition))


def smallest(df: DataFrame, key: Column, rows: int, of: int) -> DataFrame:
    """The rows with the `rows` smallest keys, a 64-bit hash (equal rows stay together). of: how many rows there are, more or less. The last of
    these keys is found on keys alone, after a cut on the hash that leaves a multiple of `rows`; the rows themselves are only filtered."""
    cut = min(2**63 - 1, -(2**63) + int(min(1.0, 8 * rows / max(of, 1)) * 2**64))
    last = df.select(key.alias(P + "key")).where(F.col(P + "key") <= cut).orderBy(P + "key").limit(rows).agg(F.max(P + "key")).first()[0]
    return df.where(key <= last) if last is not None else df.limit(0)


def kth_largest(keys: DataFrame, column: str, k: int) -> float | None:
    """Exact k-th largest double of a column by four counting passes over 16 bits each (no sort, nothing collected but 65,536
    counters). None if k < 1 or the column has fewer than k non-null values."""
    import struct

    if k < 1:
        return None
    # order-preserving integer of a double: flip the low 63 bits of negatives
    bits = F.expr(f"CASE WHEN {column} = 0 THEN 0D ELSE {column} END")
    keys = keys.where(F.col(column).isNotNull() & ~F.isnan(column)).select(_double_bits(bits).alias(P + "b"))
    prefix, rest = None, k
    for level in range(4):
        shift = 48 - 16 * level
        view = keys if prefix is None else keys.where(F.shiftright(F.col(P + "b"), shift + 16) == prefix)
        counts = sorted(((r[0], r[1]) for r in view.groupBy(F.shiftright(F.col(P + "b"), shift).alias("d")).count().collect()), reverse=True)
        for digit, n in counts:
            if n >= rest:
                prefix = digit
                break
            rest -= n
        else:
            return None
    value = prefix if prefix >= 0 else prefix ^ 0x7FFFFFFFFFFFFFFF
    return struct.unpack(">d", struct.pack(">q", value))[0]


def _double_bits(value: Column) -> Column:
    """The 64 bits of a double as a sortable signed long, built from sign, exponent and mantissa in plain SQL arithmetic."""
    a = F.abs(value)
    e0 = F.floor(F.log2(a))
    # log2 can be off by one next to powers of two: correct it with exact scalings
    e = F.when(a < F.pow(F.lit(2.0), e0), e0 - 1).when(a >= F.pow(F.lit(2.0), e0 + 1), e0 + 1).otherwise(e0)
    e = F.greatest(e, F.lit(-1000).cast("long"))
    mantissa = F.floor((a / F.pow(F.lit(2.0), e) - 1) * F.lit(float(2**52))).cast("long")
    magnitude = F.when(a == 0, F.lit(0).cast("long")).otherwise((e.cast("long") + 1023) * F.lit(2**52).cast("long") + mantissa)
    return F.when(value < 0, magnitude.bitwiseXOR(F.lit(0x7FFFFFFFFFFFFFFF).cast("long")).bitwiseXOR(F.lit(-(2**63)).cast("long"))).otherwise(magnitude)
