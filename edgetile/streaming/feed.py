"""Streaming: an edge feed from event files, windows with a watermark, state, deduplication and upkeep of a tile store."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..iterate import cut, drop, scratch
from ..model import EDGE

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
PROVIDER, ROCKS = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def events(spark: SparkSession, path: str, watermark: str = "2 hours", pattern: str = "events*.parquet") -> DataFrame:
    """Event rows of the files of a folder, with ts as an instant and a watermark."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def edges(spark: SparkSession, path: str, buckets: int = 16, **kw) -> DataFrame:
    """User to event-type edges (ids as in the composite scheme: user * 8 + 5, type bucket * 8 + 6)."""
    e = events(spark, path, **kw)
    return e.select("event_id", "ts", (F.col("user_id") * 8 + 5).alias("src"), (F.pmod(F.xxhash64("event_type"), F.lit(buckets)) * 8 + 6).alias("dst"), F.lit(1.0).alias("weight"))


def tumbling(stream: DataFrame, width: str = "1 hour") -> DataFrame:
    return stream.groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("edges"))


def sliding(stream: DataFrame, width: str = "24 hours", slide: str = "1 hour") -> DataFrame:
    return stream.groupBy(F.window("ts", width, slide)).agg(F.count("*").alias("edges"), F.approx_count_distinct("user_id").alias("users"))


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("events"))


def degree(stream: DataFrame) -> DataFrame:
    """Degree of every source so far, for output mode update or complete."""
    return stream.groupBy("src").agg(F.count("*").alias("degree"))


def dedup(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def enrich(stream: DataFrame, node_map: DataFrame) -> DataFrame:
    """Stream-static join: nid of the source."""
    return stream.join(node_map.select(F.col("ext").alias("src"), F.col("nid").alias("src_nid")), "src", "left")


def last_user(stream: DataFrame) -> DataFrame:
    """(key, transitions): custom state. Counts changes of the user per event type, remembering the last one."""

    def run(key, frames, state):
        import pandas as pd

        last, n = state.get if state.exists else (None, 0)
        for f in frames:
            for u in f.sort_values(["ts", "event_id"])["user_id"]:
                n += last is not None and u != last
                last = int(u)
        state.update((last, n))
        yield pd.DataFrame({"event_type": [key[0]], "transitions": [n]})

    return stream.groupBy("event_type").applyInPandasWithState(run, "event_type string, transitions long", "last long, n long", "update", "NoTimeout")


def drain(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there now and return its rows, written to the shared folder: none of them reaches the driver. In mode complete the
    last batch holds them all. State is kept by RocksDB, outside the heap."""
    spark = stream.sparkSession
    path = scratch(spark, "drained")
    last = []

    def one(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        last[:] = [number]

    before = spark.conf.get(PROVIDER, None)
    spark.conf.set(PROVIDER, ROCKS)
    try:
        writer = stream.writeStream.foreachBatch(one).outputMode(mode).trigger(availableNow=True)
        writer.option("checkpointLocation", checkpoint or scratch(spark, "drained-state")).start().awaitTermination()
    finally:
        spark.conf.set(PROVIDER, before) if before else spark.conf.unset(PROVIDER)
    if not last:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{path}/{last[0]}" if mode == "complete" else f"{path}/*")


def late_rows(query: StreamingQuery) -> int:
    """Rows that the query's state operators dropped because they came after the watermark."""
    return sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])


def maintain(stream: DataFrame, path: str, checkpoint: str, n: int | None = None, width: int = 64, files: int = 9) -> StreamingQuery:
    """Keep a store of distinct edges (src, dst, weight) up to date: each micro-batch becomes delta tiles in the store's grids, under its own batch number, so that a
    repeated batch replaces itself; compact() merges the deltas. n, width and files are those of a new store where path has none. Edges with
    a null, negative or too large id go to quarantine/ of the store. Of equal edges in a batch the largest weight counts."""
    from ..functions import codecs
    from ..operators import blocks
    from ..sources import store

    spark = stream.sparkSession
    try:
        manifest = store.open(spark, path).manifest
    except AnalysisException:
        if n is None:
            raise
        manifest = store.write(spark.createDataFrame([], EDGE), path, n, width, files=files).manifest

    def one(batch: DataFrame, number: int) -> None:
        e = batch.select("src", "dst", "weight").groupBy("src", "dst").agg(F.max("weight").alias("weight"))
        good = F.coalesce((F.col("src") >= 0) & (F.col("dst") >= 0) & (F.col("src") < manifest["n"]) & (F.col("dst") < manifest["n"]), F.lit(False))
        e.where(~good).write.mode("overwrite").parquet(f"{path}/quarantine/batch={number}")
        tiles = blocks.tile(e.where(good), manifest["n"], manifest["width"], manifest["n"], manifest["width_dst"])
        gr, gc = F.floor(F.col("p") / manifest["rows_per_grid"]).cast("long"), F.floor(F.col("q") / manifest["cols_per_grid"]).cast("long")
        coded = codecs.encode(tiles.withColumns({"gr": gr, "gc": gc}), manifest["codec"])
        coded.write.mode("overwrite").partitionBy("gr", "gc").options(**store.PARQUET).parquet(f"{path}/delta/batch={number}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def compact(spark: SparkSession, path: str) -> DataFrame:
    """Merge all deltas into the tiles and return the store's edges. Only grids with deltas are read and rewritten; of equal edges the last batch's
    counts. The merged grids are staged as a table of their own before any old one is replaced, and deltas are retired after
    that, so that a compaction that breaks off can be run again."""
    from ..functions import codecs
    from ..operators import blocks
    from ..sources import store

    s = store.open(spark, path)
    m = s.manifest
    try:
        delta = spark.read.schema(codecs.BLOCK + ", batch bigint").option("basePath", f"{path}/delta").parquet(f"{path}/delta")
        batches = [r[0] for r in delta.select("batch").distinct().collect()]  # one a batch since the last compaction
    except AnalysisException:
        batches = []
    if batches:
        edge = lambda df, batch: codecs.decode(df, m["width"], m["width_dst"]).withColumn("batch", F.lit(batch))
        touched = delta.select("gr", "gc").distinct()
        rows, columns = (sorted(r[0] for r in touched.select(c).distinct().collect()) for c in ("gr", "gc"))  # sides of the grid
        old = s.blocks().where(F.col("gr").isin(rows) & F.col("gc").isin(columns)).join(F.broadcast(touched), ["gr", "gc"], "left_semi")  # a row a grid
        every = edge(old, -1)
        for b in batches:
            every = every.union(edge(delta.where(F.col("batch") == b), b))
        merged = every.groupBy("src", "dst").agg(F.max_by("weight", "batch").alias("weight"))
        tiles = blocks.tile(merged, m["n"], m["width"], m["n"], m["width_dst"])
        gr, gc = F.floor(F.col("p") / m["rows_per_grid"]).cast("long"), F.floor(F.col("q") / m["cols_per_grid"]).cast("long")
        staged = cut(codecs.encode(tiles.withColumns({"gr": gr, "gc": gc}), m["codec"]))
        staged.repartitionByRange("gr", "gc", "p", "q").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("gr", "gc").options(**store.PARQUET).parquet(f"{path}/tiles")
        for b in batches:
            drop(spark, f"{path}/delta/batch={b}")
        store.save(spark, path, m | store.totals(spark, path))
    return store.open(spark, path).edges()
