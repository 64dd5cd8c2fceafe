"""SQL surface, data source, streaming, entry point, and a scan of the sources for what may not be there."""

import re
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from edgetile.iterate import scratch
from edgetile.model import Graph
from edgetile.operators import targeted as t
from edgetile.plans import sqlapi
from edgetile.sources import datasource, graphs, store, synth
from edgetile.streaming import feed

ROOT = Path(__file__).resolve().parent.parent


def test_sql_views(spark):
    sqlapi.register(spark, Graph(synth.kron(spark, 3)), "ts_")
    assert spark.sql("SELECT count(*) FROM ts_incidence").first()[0] == 2 * 343
    assert sqlapi.neighbors(spark, 1, "in", "ts_edges").count() == t.neighbors(Graph(synth.kron(spark, 3)), 1, "in").count()


def test_datasource(spark):
    s = store.write(synth.kron(spark, 4), scratch(spark, "ds"), 81, 9, files=9)
    datasource.register(spark)
    df = spark.read.format("edgetile").option("path", s.path).load()
    assert df.count() == 7**4
    assert {r.src for r in df.where("dst = 40").collect()} == {r.src for r in synth.kron(spark, 4).where("dst = 40").collect()}


def test_streams(spark, sf):
    n = spark.read.parquet(f"{sf}/events.parquet").count()
    tumbled = feed.drain(feed.tumbling(feed.events(spark, sf)), "complete")
    assert tumbled.agg(F.sum("edges")).first()[0] == n
    assert feed.drain(feed.dedup(feed.events(spark, sf))).count() == n
    degrees = feed.drain(feed.degree(feed.edges(spark, sf)), "complete")
    want = graphs.load(spark, sf, "events").groupBy("user_id").count()
    assert {(r.src, r.degree) for r in degrees.collect()} == {(r.user_id * 8 + 5, r[1]) for r in want.collect()}
    assert feed.drain(feed.last_user(feed.events(spark, sf)), "update").count() == 5
    assert feed.drain(feed.sliding(feed.events(spark, sf)), "complete").count() > 0
    assert feed.drain(feed.sessions(feed.events(spark, sf)), "complete").agg(F.sum("events")).first()[0] == n


def test_dedup_is_drained_to_files(spark, sf):
    """Rows of a drained stream are in files of the shared folder, not in the driver."""
    got = feed.drain(feed.dedup(feed.events(spark, sf)))
    assert got.inputFiles() and got.select("event_id").distinct().count() == graphs.load(spark, sf, "events").count()


def test_enriched_stream_is_drained_to_files(spark, sf):
    node_map = graphs.load(spark, sf, "events").select((F.col("user_id") * 8 + 5).alias("ext"), F.col("user_id").alias("nid")).distinct()
    got = feed.drain(feed.enrich(feed.edges(spark, sf), node_map))
    assert got.inputFiles() and got.where("src_nid * 8 + 5 = src").count() == graphs.load(spark, sf, "events").count()


def test_sessions_are_drained_to_files(spark, sf):
    got = feed.drain(feed.sessions(feed.events(spark, sf)), "complete")
    assert got.inputFiles() and got.agg(F.sum("events")).first()[0] == graphs.load(spark, sf, "events").count()


def test_store_upkeep(spark, sf, tmp_path):
    q = feed.maintain(feed.edges(spark, sf), str(tmp_path / "s"), str(tmp_path / "c"), n=2000)
    q.awaitTermination()
    got = feed.compact(spark, str(tmp_path / "s")).select("src", "dst")
    e = graphs.load(spark, sf, "events").select((F.col("user_id") * 8 + 5).alias("src"), (F.pmod(F.xxhash64("event_type"), F.lit(16)) * 8 + 6).alias("dst")).distinct()
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in e.collect()}


def test_compaction_keeps_the_base(spark, tmp_path):
    """A store of two edges and three batches: new edges, a changed weight, ids out of range, a second compaction without deltas."""
    path = str(tmp_path / "s")
    base = spark.createDataFrame([(0, 1, 1.0), (1, 2, 1.0), (90, 91, 4.0)], "src bigint, dst bigint, weight double")
    store.write(base, path, 100, 8, files=9)
    for k, rows in enumerate([[(2, 3, 1.0), (0, 1, 5.0)], [(0, 1, 7.0), (100, 1, 1.0), (None, 1, 1.0), (-1, 2, 1.0)]]):
        spark.createDataFrame(rows, "src bigint, dst bigint, weight double").coalesce(1).write.mode("append").parquet(str(tmp_path / f"in/{k}"))
        stream = spark.readStream.schema("src bigint, dst bigint, weight double").parquet(str(tmp_path / "in/*"))
        feed.maintain(stream, path, str(tmp_path / "c")).awaitTermination()
    want = {(0, 1, 7.0), (1, 2, 1.0), (2, 3, 1.0), (90, 91, 4.0)}
    assert {tuple(r) for r in feed.compact(spark, path).collect()} == want
    assert {tuple(r) for r in feed.compact(spark, path).collect()} == want
    assert {r.src for r in spark.read.parquet(f"{path}/quarantine").collect()} == {100, None, -1}
    assert store.open(spark, path).manifest["m"] == 4


def test_late_rows_are_counted(spark, tmp_path):
    from datetime import datetime, timedelta

    day = datetime(2024, 1, 1)
    for k, hours in enumerate([[0, 1, 30], [31], [2, 32]]):
        rows = [(10 * k + i, day + timedelta(hours=h), 1, "a", 0.0, None) for i, h in enumerate(hours)]
        spark.createDataFrame(rows, feed.EVENTS).coalesce(1).write.parquet(str(tmp_path / f"f{k}"))
    import shutil
    import time

    (tmp_path / "in").mkdir()
    for k in range(3):
        shutil.copy(next((tmp_path / f"f{k}").glob("*.parquet")), tmp_path / f"in/events{k}.parquet")
        time.sleep(1.1)
    e = spark.readStream.schema(feed.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    counted = feed.tumbling(e.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "2 hours"))
    q = counted.writeStream.format("noop").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck")).start()
    q.awaitTermination()
    assert feed.late_rows(q) == 1


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    q, s = e.queries(), e.oracle_sql()
    assert set(s) <= set(q) and len(q) > 100


@pytest.mark.parametrize("word", [r"\.toPandas\(", r"coalesce\(1\)(?!\.write\.text)", r"localCheckpoint", r"\.rdd\b"])
def test_forbidden_in_sources(word):
    for p in (ROOT / "edgetile").rglob("*.py"):
        assert not re.search(word, p.read_text()), p
