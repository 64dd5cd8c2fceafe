"""Fixpoint driver and lineage cuts."""

from __future__ import annotations

import atexit
import math
import shutil
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a temporary folder only where it is unset and the master is local, as in tests."""
    known = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not known:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        known = tempfile.mkdtemp(prefix="edgetile-")
        atexit.register(shutil.rmtree, known, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(known)
    return known


#: Folders that scratch() named in this process, for clear().
MADE: list[str] = []


def scratch(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    MADE.append(path)
    return path


def clear(spark: SparkSession) -> None:
    """Delete all tables that this process wrote to the shared folder: once the results of its queries are stored or read."""
    while MADE:
        drop(spark, MADE.pop())


def cut(df: DataFrame) -> DataFrame:
    """df as a written table: short lineage, and it survives a lost executor."""
    path = scratch(df.sparkSession, "cut")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, path: str) -> None:
    """Delete a written table that nothing reads any more."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).delete(hadoop, True)


TASK_ROWS = 1 << 19


def tasks_for(spark: SparkSession, rows: int) -> int | None:
    """Tasks for a shuffle of this many rows; None (Spark's choice) for few. For many, Spark would make hardly more tasks than there are cores: hash tables
    of all of them together then outgrow the memory, and cores wait for the last task."""
    return -(-rows // TASK_ROWS) if rows > TASK_ROWS * spark.sparkContext.defaultParallelism else None


def fixpoint(step: Callable[[DataFrame, int], DataFrame], init: DataFrame, change: Callable[[DataFrame, DataFrame], float] | None = None, tol: float = 0.0, max_iter: int = 100, checkpoint_every: int = 1) -> DataFrame:
    """Apply step until change(old, new) <= tol, or max_iter rounds. One scalar a round reaches the driver, and only with a change function."""
    state, last = init, None
    for k in range(max_iter):
        new = step(state, k)
        path = None
        if change is not None or (k + 1) % checkpoint_every == 0:
            path = scratch(init.sparkSession, "cut")
            new.write.parquet(path)
            new = init.sparkSession.read.schema(new.schema).parquet(path)
        done = change is not None and change(state, new) <= tol
        if path and last:
            drop(init.sparkSession, last)
        last = path or last
        if done:
            return new
        state = new
    return state


def cut_rounds(width: int) -> int:
    """Rounds between cuts for a step that reads its state `width` times, so that a plan has at most about eight copies."""
    return max(1, int(math.log(8, max(width, 2))))
