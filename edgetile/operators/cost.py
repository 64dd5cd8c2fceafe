"""Cost measures: estimated and real bits, metadata, density, skew, files a query touches, sketch error."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import Graph
from ..plans import select

META_BITS = 64


def bit_length(x: Column) -> Column:
    """Bits of a positive integer, from its binary digits (log2 in floats is off next to powers of two)."""
    return F.length(F.bin(x))


def gaps(tiles: DataFrame) -> DataFrame:
    """tiles with gap: distance to the offset before in the block, the first from -1. The window is one block."""
    keys = ["p", "q", *(["chunk"] if "chunk" in tiles.columns else [])]
    return tiles.withColumn("gap", F.col("off") - F.coalesce(F.lag("off").over(Window.partitionBy(*keys).orderBy("off")), F.lit(-1)))


def per_block(tiles: DataFrame) -> DataFrame:
    """(p, q, l_p, l_q, m, raw_bits, raw_bits_real, entropy_bits, gamma_bits, gamma_bits_paper): the estimates of every non-empty block."""
    g = gaps(tiles)
    code = 2 * bit_length(F.col("gap")) - 1
    above = F.when(F.col("gap") == 1, 0).otherwise(bit_length(F.col("gap") - 1))  # ceiling of log2
    b = g.groupBy("p", "q", "l_p", "l_q").agg(F.count("*").alias("m"), F.sum(code).alias("gamma_bits"), F.sum(1 + 2 * above).alias("gamma_bits_paper"))
    side = F.greatest("l_p", "l_q")
    d = F.col("m") / (F.col("l_p").cast("double") * F.col("l_q"))
    h = F.when((d <= 0) | (d >= 1), F.lit(0.0)).otherwise(-d * F.log2(d) - (1 - d) * F.log2(1 - d))
    width = F.when(side <= 2, 1).otherwise(bit_length(side - 1))
    return b.withColumns({"raw_bits": 2 * F.col("m") * width, "raw_bits_real": 2 * F.col("m") * F.log2(side), "entropy_bits": F.col("l_p").cast("double") * F.col("l_q") * h, "density": d})


def raw_bits(tiles: DataFrame) -> DataFrame:
    return per_block(tiles).agg(F.sum("raw_bits").alias("raw_bits"), F.sum("raw_bits_real").alias("raw_bits_real"))


def entropy_bits(tiles: DataFrame) -> DataFrame:
    return per_block(tiles).agg(F.sum("entropy_bits").alias("entropy_bits"))


def estimates(tiles: DataFrame) -> DataFrame:
    """One row of totals: blocks, edges, each estimate, metadata bits and bits an edge."""
    b = per_block(tiles)
    s = b.agg(F.count("*").alias("blocks"), F.sum("m").alias("edges"), *[F.sum(c).alias(c) for c in ("raw_bits", "entropy_bits", "gamma_bits", "gamma_bits_paper")])
    return s.withColumns({"meta_bits": F.col("blocks") * META_BITS, "gamma_bits_per_edge": F.col("gamma_bits") / F.col("edges")})


def density_profile(tiles: DataFrame, blocks_possible: int) -> DataFrame:
    """(decile, blocks, edges, share): non-empty blocks by tenths of density; share: of all possible blocks."""
    b = per_block(tiles).withColumn("decile", F.least(F.floor(F.col("density") * 10), F.lit(9)).cast("int"))
    return b.groupBy("decile").agg(F.count("*").alias("blocks"), F.sum("m").alias("edges"), (F.count("*") / blocks_possible).alias("share"))


def skew(tiles: DataFrame) -> DataFrame:
    """(max_edges, mean_edges, ratio) of the edges of a tile."""
    b = tiles.groupBy("p", "q").agg(F.count("*").alias("m"))
    return b.agg(F.max("m").alias("max_edges"), F.avg("m").alias("mean_edges"), (F.max("m") / F.avg("m")).alias("ratio"))


def stored(g: Graph) -> DataFrame:
    """One row (blocks, edges, payload_bytes, weight_bytes, meta_bytes, file_bytes, bits). Payload and weights are what the codecs made; file_bytes
    are the data files as they lie on disk; meta_bytes is the rest of them: block numbers, sizes, column statistics and footers. A raw graph
    has its text edge list."""
    from ..sources.store import disk_bytes

    spark = g.store.spark if g.store is not None else g.table.sparkSession
    names = "blocks bigint, edges bigint, payload_bytes bigint, weight_bytes bigint, meta_bytes bigint, file_bytes bigint, bits bigint"
    if g.store is None:
        size, m = disk_bytes(spark, g.raw_path), g.edges().count()
        return spark.createDataFrame([(0, m, size, 0, 0, size, 8 * size)], names)
    length = lambda c: F.coalesce(F.sum(F.length(c)), F.lit(0))
    blocks, m, bits, payload, weights = g.store.blocks().agg(F.count("*"), F.coalesce(F.sum("m"), F.lit(0)), F.coalesce(F.sum("bits"), F.lit(0)), length("payload"), length("weights")).first()
    size = disk_bytes(spark, f"{g.store.path}/tiles")
    return spark.createDataFrame([(blocks, m, payload, weights, size - payload - weights, size, bits)], names)


def storage_report(graphs: dict[str, Graph]) -> DataFrame:
    """(scheme, ..., raw_ratio) of several schemes of one graph: RAW's bytes on disk over the scheme's."""
    rows = None
    for name, g in graphs.items():
        r = stored(g).withColumn("scheme", F.lit(name))
        rows = r if rows is None else rows.unionByName(r)
    raw = rows.where("scheme = 'RAW'").select(F.col("file_bytes").alias("raw_bytes"))
    return rows.crossJoin(F.broadcast(raw)).withColumn("raw_ratio", F.col("raw_bytes") / F.col("file_bytes")).drop("raw_bytes")  # one row


def files_touched(placed: DataFrame, manifest: dict, kind: str, nodes: list[int] | None = None) -> int:
    """Non-empty files a query reads, from the distinct (gr, gc) of the tiles and the manifest."""
    wanted = set(select.grids(manifest, kind, nodes))
    return sum((r[0], r[1]) in wanted for r in placed.select("gr", "gc").distinct().collect())


def radius_error(exact: DataFrame, sketch: DataFrame) -> DataFrame:
    """(nodes, mean_relative_error, mean_absolute_error) of sketched radii."""
    j = exact.select("nid", F.col("radius").alias("x")).join(sketch.select("nid", F.col("radius").alias("y")), "nid")
    a = F.abs(F.col("x") - F.col("y"))
    return j.agg(F.count("*").alias("nodes"), F.avg(a / F.greatest(F.col("x"), F.lit(1))).alias("mean_relative_error"), F.avg(a).alias("mean_absolute_error"))


def linear_fit(points: DataFrame, x: str, y: str) -> DataFrame:
    """(slope, intercept, r2) of y over x."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))
