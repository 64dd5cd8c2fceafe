"""Line dedup by winnowed line k-grams.

Winnowing over k-grams in windows of w of them finds every match of t = w + k - 1 lines. The matches to be found here are as short as a k-gram of `window`
lines (t = k), so w is 1 and every k-gram is its window's minimum and a fingerprint. (With single lines as k-grams and w = `window`, a minimum that is
frequent in other contexts meets its first position only, and runs around it are lost.)

A document is the sequence of its non-blank lines, each hashed without the white space at its ends. Every `window` neighbouring lines are a span, and
so are fewer of `long_chars` characters in all. A span that occurs earlier (order: doc_id, text hash, line) is deleted. What goes are just the lines
of all runs that repeat any earlier place and have at least `window` lines or `long_chars` characters: a run is covered by its spans, and each span
needs its own first occurrence only, however often its lines occur in other contexts.

Each deleted line has an earlier equal one that is its source, so of every line the first occurrence in that order stays.

Defined results: rows equal in doc_id and text are one document and all get the same result; a null doc_id comes last; null text stays
null, empty text empty; blank lines stay unless nothing else is left, when the text becomes empty. n_chars, where it is a column, is the
new length. Other columns pass through, whatever their names. An empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import P, map_arrow, text_hash, written

WINDOW = 3
LONG_CHARS = 100


def sequences(docs: DataFrame) -> DataFrame:
    """One row a document (equal rows give equal sequences): key, and number, hash and length of each non-blank line."""
    view = docs.where(F.length(F.trim("text")) > 0).select(F.col("doc_id").alias("id"), text_hash().alias("th"), F.col("text").alias("t"))
    parts = F.filter(
        F.transform(F.split("t", "\n"), lambda x, i: F.struct(i.alias("i"), F.trim(F.regexp_replace(x, "^[ \\t\\r]+|[ \\t\\r]+$", "")).alias("x"))),
        lambda s: F.length(s["x"]) > 0,
    )
    hashed = F.transform(parts, lambda s: F.struct(s["i"].alias("i"), F.conv(F.substring(F.md5(s["x"]), 1, 15), 16, 10).cast("long").alias("h"), F.length(s["x"]).alias("n")))
    rows = view.select("id", "th", hashed.alias("s")).where(F.size("s") > 0)
    return rows.select("id", "th", F.col("s.i").alias("i"), F.col("s.h").alias("h"), F.col("s.n").alias("n"))


def mixed(h: np.ndarray, width: int) -> np.ndarray:
    """A 64-bit hash of every `width` neighbouring hashes, which depends on their order and number."""
    x = np.full(len(h) - width + 1, width, np.uint64)
    for k in range(width):
        x = (x ^ h[k : len(h) - width + 1 + k].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
    return x.view(np.int64)


def spans(seq: DataFrame, window: int, long_chars: int) -> DataFrame:
    """(id, th, f, g): each span of `window` lines, and each shorter one of `long_chars` characters: its hash, the numbers of its lines."""

    def cut(batches):
        for b in batches:
            at, iv, hv, nv = b.column(2).offsets.to_numpy(), b.column(2).values.to_numpy(), b.column(3).values.to_numpy(), b.column(4).values.to_numpy()
            # document of each line; a span is within one
            of = np.repeat(np.arange(b.num_rows), np.diff(at))
            iv, hv, nv = iv[at[0] : at[-1]], hv[at[0] : at[-1]], nv[at[0] : at[-1]]
            chars = np.concatenate([[0], np.cumsum(nv, dtype=np.int64)])
            for width in range(1, window + 1):
                if len(of) < width:
                    break
                last = len(of) - width + 1
                keep = of[:last] == of[width - 1 :]
                if width < window:
                    keep &= chars[width:] - chars[:last] >= long_chars
                start = np.flatnonzero(keep)
                if not len(start):
                    continue
                take = pa.array(of[start])
                numbers = pa.array(iv[start[:, None] + np.arange(width)].ravel(), pa.int32())
                ends = pa.array(np.arange(len(start) + 1) * width, pa.int32())
                yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), pa.array(mixed(hv, width)[start]), pa.ListArray.from_arrays(ends, numbers)], ["id", "th", "f", "g"])

    return map_arrow(seq.select("id", "th", "i", "h", "n"), cut, "id long, th long, f long, g array<int>")


def repeated(docs: DataFrame, window: int = WINDOW, long_chars: int = LONG_CHARS) -> DataFrame:
    """(id, th, gone): numbers of the lines to delete of each document that loses any."""
    marks = written(spans(sequences(docs), window, long_chars))
    place = F.struct(F.col("id").isNull().alias("o"), F.col("id"), F.col("th"), F.get("g", F.lit(0)).alias("i"))
    first = marks.groupBy("f").agg(F.min(place).alias("s"), F.count("*").alias("c")).where("c > 1").select("f", "s")
    later = marks.join(first, "f").where(~(F.col("id").eqNullSafe(F.col("s.id")) & (F.col("th") == F.col("s.th")) & (F.get("g", F.lit(0)) == F.col("s.i"))))
    return later.groupBy("id", "th").agg(F.array_distinct(F.flatten(F.collect_list("g"))).alias("gone"))


def dedup(docs: DataFrame, window: int = WINDOW, long_chars: int = LONG_CHARS, drop_emptied: bool = False) -> DataFrame:
    """docs with later repeated runs of lines deleted; drop_emptied: without the documents that lose their last non-blank line."""
    gone = repeated(docs, window, long_chars).select(F.col("id").alias(P + "id"), F.col("th").alias(P + "th"), F.col("gone").alias(P + "gone"))
    keyed = docs.withColumn(P + "h", text_hash())
    joined = keyed.join(gone, F.col("doc_id").eqNullSafe(F.col(P + "id")) & (F.col(P + "h") == F.col(P + "th")), "left")
    parts = F.split("text", "\n")
    stay = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col(P + "gone"))
    left = F.array_join(F.transform(stay, lambda i: F.get(parts, i)), "\n")
    left = F.when(F.col(P + "gone").isNull(), F.col("text")).when(F.length(F.regexp_replace(left, "\\s+", "")) == 0, "").otherwise(left)
    joined = joined.withColumn(P + "left", left)
    if drop_emptied:
        joined = joined.where(F.col(P + "gone").isNull() | (F.col(P + "left") != ""))
    named = {"text": F.col(P + "left").alias("text")}
    if "n_chars" in docs.columns:
        named["n_chars"] = F.when(F.col(P + "gone").isNull(), F.col("n_chars")).otherwise(F.length(P + "left")).cast(docs.schema["n_chars"].dataType).alias("n_chars")
    return joined.select(*[named.get(c, F.col(f"`{c}`")) for c in docs.columns])
