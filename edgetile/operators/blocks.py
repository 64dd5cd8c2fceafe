"""Block formation: edges to tile coordinates, and the placement of tiles in grids (files)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def tile(edges: DataFrame, n: int, width: int, n_dst: int | None = None, width_dst: int | None = None, max_edges_per_tile: int | None = None) -> DataFrame:
    """(p, q, l_p, l_q, off, weight): off is the position in the block in column-major order. max_edges_per_tile adds chunk, which splits a block by offset."""
    m, wd = n_dst or n, width_dst or width
    p, q = F.floor(F.col("src") / width), F.floor(F.col("dst") / wd)
    lp, lq = F.least(F.lit(width), F.lit(n) - p * width), F.least(F.lit(wd), F.lit(m) - q * wd)
    off = F.pmod("dst", F.lit(wd)) * lp + F.pmod("src", F.lit(width))
    t = edges.select(p.cast("long").alias("p"), q.cast("long").alias("q"), lp.cast("int").alias("l_p"), lq.cast("int").alias("l_q"), off.cast("long").alias("off"), F.col("weight"))
    if max_edges_per_tile:
        t = t.withColumn("chunk", F.floor(F.col("off") / max_edges_per_tile).cast("long"))
    return t


def untile(tiles: DataFrame, width: int, width_dst: int | None = None) -> DataFrame:
    src = F.col("p") * width + F.pmod("off", F.col("l_p"))
    dst = F.col("q") * (width_dst or width) + F.floor(F.col("off") / F.col("l_p"))
    return tiles.select(src.cast("long").alias("src"), dst.cast("long").alias("dst"), "weight")


def vertical(blocks: int, files: int) -> tuple[Column, Column]:
    """One file a strip of columns."""
    return F.lit(0).cast("long"), F.floor(F.col("q") / -(-blocks // files)).cast("long")


def horizontal(blocks: int, files: int) -> tuple[Column, Column]:
    """One file a strip of rows."""
    return F.floor(F.col("p") / -(-blocks // files)).cast("long"), F.lit(0).cast("long")


def grid(g: int) -> tuple[Column, Column]:
    """One file a square of g x g blocks."""
    return F.floor(F.col("p") / g).cast("long"), F.floor(F.col("q") / g).cast("long")


def placement(name: str, blocks: int, files: int) -> tuple[Column, Column]:
    import math

    if name == "grid":
        return grid(-(-blocks // max(1, math.isqrt(files))))
    return {"vertical": vertical, "horizontal": horizontal}[name](blocks, files)
