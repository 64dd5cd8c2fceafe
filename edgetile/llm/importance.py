"""Quality classifier by importance resampling.

Two generative models of hashed word and word-pair features are fitted: one on the labelled good texts, one on all raw texts. A
document's log weight is the sum over its features of log(target probability / raw probability). Sampling without replacement in
proportion to the weights is Gumbel top-k: the k largest values of log weight + Gumbel noise, the noise a function of the doc_id.

k is the number of documents whose log weight reaches the cut that best separates the labelled good from the labelled bad ones.

Defined results: a null or empty text has no feature, so log weight 0 and competes with it. Equal rows get equal keys and stay or go
together; rows tied with the k-th key all stay. A null doc_id draws one shared noise value per text. No table rows: no result rows.
Without labelled good rows the target model equals the raw one, and every row stays. Labels of a doc_id that disagree: the lowest
counts. Other columns of documents pass through, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import texts as X
from .common import P, kth_largest, map_arrow, smallest, text_hash, written

BUCKETS = 1 << 11  # held-out labels: with 1 << 14 the good kept fall from 0.96 to 0.78 where few are labelled (1,000 documents), and differ by 0.003 at 10,000
LABELLED_ROWS = 20_000  # bound of the labelled sample, the rows with the smallest hash of doc_id
TEMPERATURE = 1.0  # the plain method


def features(data: np.ndarray, offsets: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, row) of each word and each pair of neighbouring words of a text; a word repeated at once is one feature for all words."""
    h, _, _, row = X.words(data, offsets, punctuation=True, lower=False)
    with np.errstate(over="ignore"):
        pair = np.where(h[:-1] == h[1:], np.uint64(1), X.mix(h[:-1] * np.uint64(5) + h[1:], 7))
    same = row[:-1] == row[1:]
    at = np.concatenate([h, pair[same]]) % np.uint64(buckets)
    return at.astype(np.int64), np.concatenate([row, row[:-1][same]])


def labelled(labels: DataFrame, rows: int = LABELLED_ROWS) -> DataFrame:
    """At most `rows` labelled ids: those with the smallest hash, so the sample doesn't depend on order or partitioning."""
    one = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy(F.col("doc_id").alias(P + "id")).agg(F.min("quality").alias(P + "q"))
    return smallest(one, F.xxhash64(P + "id"), rows, labels.count())


def fit(docs: DataFrame, labels: DataFrame, buckets: int = BUCKETS, rows: int = LABELLED_ROWS) -> np.ndarray:
    """Log ratio of the target to the raw model, one per bucket. The raw counts cover every document."""
    sample = F.broadcast(labelled(labels, rows))  # bounded by `rows`
    view = docs.select(F.col("doc_id").alias(P + "id"), F.col("text").alias(P + "text")).join(sample, P + "id", "left").select(P + "text", P + "q")

    def count(batches):
        total = np.zeros((2, buckets), np.int64)
        for batch in batches:
            good = np.asarray(batch.column(1).fill_null(0)) == 1
            for first, data, offsets in X.chunks(batch.column(0)):
                at, row = features(data, offsets, buckets)
                total[0] += np.bincount(at, minlength=buckets)
                total[1] += np.bincount(at[good[first + row]], minlength=buckets)
        some = np.flatnonzero(total[0])
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(total[0][some]), pa.array(total[1][some])], ["b", "raw", "good"])

    got = map_arrow(view, count, "b int, raw long, good long").groupBy("b").agg(F.sum("raw"), F.sum("good")).collect()  # one row a bucket
    counts = np.ones((2, buckets))
    for b, raw, good in got:
        counts[0, b] += raw
        counts[1, b] += good
    if counts[1].sum() == buckets:
        return np.zeros(buckets)
    logs = np.log(counts / counts.sum(axis=1, keepdims=True))
    return logs[1] - logs[0]


def weigh(df: DataFrame, text: str, ratio: np.ndarray, out: str) -> DataFrame:
    """df with a column of log weights."""
    buckets = len(ratio)
    table = df.sparkSession.sparkContext.broadcast(ratio)  # one float a bucket, whatever the input
    schema = T.StructType([*df.schema.fields, T.StructField(out, T.DoubleType())])

    def score(batches):
        lut = table.value
        for batch in batches:
            sums = np.zeros(batch.num_rows)
            for first, data, offsets in X.chunks(batch.column(text)):
                at, row = features(data, offsets, buckets)
                sums[first : first + len(offsets) - 1] += np.bincount(row, lut[at], minlength=len(offsets) - 1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.round(sums, 9))], [*batch.schema.names, out])

    return map_arrow(df, score, schema)


def best_cut(scores: np.ndarray, good: np.ndarray) -> float:
    """The cut with the best mean of the kept good and the rejected bad share, halfway between its two neighbours."""
    order = np.argsort(scores, kind="stable")
    s, g = scores[order], good[order]
    lost = np.concatenate([[0], np.cumsum(g)]) / max(1, g.sum())
    caught = np.concatenate([[0], np.cumsum(~g)]) / max(1, (~g).sum())
    valid = np.concatenate([[True], s[1:] > s[:-1], [True]])
    k = int(np.argmax(np.where(valid, caught - lost, -9)))
    return float(-np.inf if k == 0 else np.inf if k == len(s) else (s[k - 1] + s[k]) / 2)


def gumbel(seed: int, *names: Column) -> Column:
    """Standard Gumbel noise, a function of seed and columns alone: the same on every run and partitioning."""
    unit = (F.pmod(F.xxhash64(F.lit(seed), *names), F.lit(1 << 52)) + F.lit(0.5)) / F.lit(float(1 << 52))
    return -F.log(-F.log(unit))


def resample(docs: DataFrame, labels: DataFrame, buckets: int = BUCKETS, rows: int = LABELLED_ROWS, k: int | None = None, seed: int = 1, temperature: float = TEMPERATURE, full_rows: bool = False) -> DataFrame:
    """The sampled documents: doc_id, log_weight and gumbel_key, or with full_rows the columns of docs.

    temperature scales the noise (1: in exact proportion to the weights, towards 0: the heaviest documents). k: how many to draw."""
    ratio = fit(docs, labels, buckets, rows)
    noise = (gumbel(seed, F.col("doc_id"), text_hash()) * F.lit(float(temperature))).alias(P + "noise")
    sample = F.broadcast(labelled(labels, rows).withColumnRenamed(P + "id", P + "lid"))
    slim = weigh(docs.select(F.col("doc_id"), noise, F.col("text").alias(P + "text")), P + "text", ratio, "log_weight")
    slim = written(slim.select("doc_id", "log_weight", (F.col("log_weight") + F.col(P + "noise")).alias("gumbel_key")))
    if k is None:
        known = slim.join(sample, F.col("doc_id") == F.col(P + "lid")).groupBy("doc_id").agg(F.min("log_weight"), F.min(P + "q")).collect()  # bounded by `rows`
        cut = best_cut(np.array([r[1] for r in known]), np.array([r[2] == 1 for r in known])) if known and any(r[2] != 1 for r in known) and any(r[2] == 1 for r in known) else float("-inf")
        k = slim.where(F.col("log_weight") >= F.lit(cut)).count()
    least = kth_largest(slim, "gumbel_key", k)
    stays = F.col("gumbel_key") >= F.lit(float("-inf") if least is None and k > 0 else float("inf") if least is None else least)
    if not full_rows:
        return slim.where(stays)
    again = weigh(docs.select("*", noise, F.col("text").alias(P + "text")), P + "text", ratio, P + "w")
    return again.where((F.col(P + "w") + F.col(P + "noise")) >= F.lit(float("-inf") if least is None and k > 0 else float("inf") if least is None else least)).select(*[F.col(f"`{c}`") for c in docs.columns])
