"""Quality rules: gradient-boosted trees over document statistics, trained here and flattened into node arrays for vectorised scoring.

The statistics (STATISTICS) are counted over the whole text. The trees minimise logistic loss on at most LABELLED_ROWS labelled documents (those
with the smallest hash of doc_id); features named in MONOTONE can only push the score one way, kept by rejecting splits that break
the order and by bounding the leaves on each side by the middle of the split. The kept documents have a score at or above the cut
that best separates the training rows.

Defined results: a null or empty text has all statistics 0 and is scored like any other. Equal texts get equal scores. Without
both kinds of label every document stays with score 0. Labels of one doc_id that disagree: the lowest counts. Repeated rows are
scored each; an empty table gives an empty one; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import texts as X
from .common import P, map_arrow
from .importance import LABELLED_ROWS, best_cut, labelled

STATISTICS = ["log_words", "mean_word", "upper_share", "digit_share", "sign_share", "bar_share", "repeat_share", "pair_repeat_share", "distinct_share", "stop_share", "log_lines", "line_words", "sign_run_share", "capital_words"]
MONOTONE = {"upper_share": -1, "sign_share": -1, "bar_share": -1, "repeat_share": -1, "pair_repeat_share": -1, "sign_run_share": -1, "stop_share": 1}
STOPS = "the of and to in is that for it as with was on by be are this from or an la le les de des et que un une en du au el los las y del por con der die das und ist zu den von mit im ein eine"


def _class(chars: str) -> np.ndarray:
    t = np.zeros(256, np.int64)
    t[list(chars.encode())] = 1
    return t


_UPPER, _DIGIT, _BAR = _class("ABCDEFGHIJKLMNOPQRSTUVWXYZ"), _class("0123456789"), _class("|")
_ALPHA = _UPPER + _class("abcdefghijklmnopqrstuvwxyz")
_ALPHA[128:] = 1
_SIGN = (X.CLASS == X.OTHER).astype(np.int64)


def _stop_hashes() -> np.ndarray:
    data = np.frombuffer(STOPS.encode(), np.uint8)
    return np.unique(X.words(data, np.array([0, len(data)]), False, True)[0])


def statistics(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """rows x STATISTICS."""
    n = len(offsets) - 1
    if not len(data):
        return np.zeros((n, len(STATISTICS)))
    part = lambda table: X.row_sums(table[data], offsets)
    upper, alpha, digit, sign, bar = (part(t) for t in (_UPPER, _ALPHA, _DIGIT, _SIGN, _BAR))
    size = np.diff(offsets)
    h, s, e, row = X.words(data, offsets, False, True)
    b = X.row_bounds(row, n)
    words = np.diff(b)
    once = np.maximum(words, 1)
    same = np.zeros(len(h), np.int64)
    same[1:] = (h[1:] == h[:-1]) & (row[1:] == row[:-1])
    with np.errstate(over="ignore"):
        pair = np.concatenate([X.mix(h[:-1] * np.uint64(5) + h[1:], 7), h[-1:]])
    distinct = []
    for values in (h, pair):
        order = np.lexsort((values, row))
        new = np.ones(len(order), np.int64)
        if len(order):
            v, r = values[order], row[order]
            new[1:] = (v[1:] != v[:-1]) | (r[1:] != r[:-1])
        distinct.append(X.row_sums(new, b) / once)
    lines = part(_class("\n")) + (size > 0)
    run = np.zeros(len(data), np.int64)
    run[1:] = (_SIGN[data[1:]] == 1) & (data[1:] == data[:-1])
    capital = (_UPPER[data[s]] == 1) if len(s) else np.zeros(0)
    return np.column_stack([
        np.log1p(words), X.row_sums(e - s, b) / once, upper / np.maximum(alpha, 1), digit / np.maximum(size, 1), sign / np.maximum(size, 1), bar / np.maximum(size, 1),
        X.row_sums(same, b) / once, 1 - distinct[1], distinct[0], X.row_sums(np.isin(h, _stop_hashes()).astype(np.int64), b) / once, np.log1p(lines), words / np.maximum(lines, 1),
        X.row_sums(run, offsets) / np.maximum(size, 1), X.row_sums(capital.astype(np.int64), b) / once,
    ])


class Trees:
    """Flat node arrays of all trees; a leaf points at itself."""

    def __init__(self, depth: int, base: float):
        self.depth, self.base = depth, base
        self.feature, self.cut, self.left, self.right, self.value, self.root = [], [], [], [], [], []

    def node(self, value: float) -> int:
        k = len(self.value)
        for column, x in ((self.feature, 0), (self.cut, np.inf), (self.left, k), (self.right, k), (self.value, value)):
            column.append(x)
        return k

    def freeze(self) -> Trees:
        for name, kind in (("feature", np.int32), ("cut", np.float64), ("left", np.int32), ("right", np.int32), ("value", np.float64), ("root", np.int32)):
            setattr(self, name, np.array(getattr(self, name), kind))
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        at = np.tile(np.asarray(self.root, np.int32), (len(x), 1))
        rows = np.arange(len(x))[:, None]
        for _ in range(self.depth):
            go = x[rows, self.feature[at]] <= self.cut[at]
            at = np.where(go, self.left[at], self.right[at])
        return self.base + self.value[at].sum(axis=1)


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 4, rate: float = 0.2, bins: int = 64, least: float = 5.0, l2: float = 1.0, monotone: dict[int, int] | None = None) -> Trees:
    """Second-order histogram boosting of logistic loss with monotone constraints by feature number."""
    monotone = monotone or {}
    n, d = x.shape
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(d)]
    code = np.column_stack([np.searchsorted(c, x[:, j], "left") for j, c in enumerate(cuts)])
    share = np.clip(y.mean(), 1e-6, 1 - 1e-6)
    trees = Trees(depth, float(np.log(share / (1 - share))))
    margin = np.full(n, trees.base)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        g, h = y - p, np.maximum(p * (1 - p), 1e-6)

        def grow(rows: np.ndarray, level: int, low: float, high: float) -> int:
            G, H = g[rows].sum(), h[rows].sum()
            k = trees.node(rate * float(np.clip(G / (H + l2), low, high)))
            best = (1e-9, None)
            if level < depth and len(rows) >= 2 * least:
                for j in range(d):
                    if not len(cuts[j]):
                        continue
                    gs, hs, cs = (np.cumsum(np.bincount(code[rows, j], w, len(cuts[j]) + 1))[:-1] for w in (g[rows], h[rows], None))
                    wl, wr = np.clip(gs / (hs + l2), low, high), np.clip((G - gs) / (H - hs + l2), low, high)
                    gain = 2 * gs * wl - (hs + l2) * wl**2 + 2 * (G - gs) * wr - (H - hs + l2) * wr**2
                    whole = np.clip(G / (H + l2), low, high)
                    gain -= 2 * G * whole - (H + l2) * whole**2
                    ok = (cs >= least) & (len(rows) - cs >= least)
                    if monotone.get(j):
                        ok &= monotone[j] * (wr - wl) >= 0
                    gain = np.where(ok, gain, -1)
                    q = int(gain.argmax())
                    if gain[q] > best[0]:
                        best = (float(gain[q]), (j, q, float(wl[q]), float(wr[q])))
            if best[1]:
                j, q, wl, wr = best[1]
                go = code[rows, j] <= q
                middle = (wl + wr) / 2
                bounds = {0: ((low, high), (low, high)), 1: ((low, middle), (middle, high)), -1: ((middle, high), (low, middle))}[monotone.get(j, 0)]
                trees.feature[k], trees.cut[k] = j, float(cuts[j][q])
                trees.left[k] = grow(rows[go], level + 1, *bounds[0])
                trees.right[k] = grow(rows[~go], level + 1, *bounds[1])
            return k

        first = len(trees.value)
        trees.root.append(grow(np.arange(n), 0, -np.inf, np.inf))
        part = Trees(depth, 0.0)
        for name in ("feature", "cut", "left", "right", "value"):
            setattr(part, name, list(getattr(trees, name)))
        part.root = [first]
        margin += part.freeze().score(x)
    return trees.freeze()


def with_statistics(batches, id_first: bool = True):
    for b in batches:
        texts = b.column(b.num_columns - 1)
        for first, data, offsets in X.chunks(texts):
            yield b, first, len(offsets) - 1, statistics(data, offsets)


def train(docs: DataFrame, labels: DataFrame, rows: int = LABELLED_ROWS) -> tuple[Trees, float] | None:
    sample = F.broadcast(labelled(labels, rows))  # bounded by `rows`
    view = docs.select(F.col("doc_id").alias(P + "id"), F.col("text").alias(P + "text")).join(sample, P + "id").select(P + "q", P + "id", P + "text")

    def measure(batches):
        for b, first, n, x in with_statistics(batches):
            yield pa.RecordBatch.from_arrays([b.column(1).slice(first, n), b.column(0).slice(first, n).cast(pa.int32()), pa.array(list(x), pa.list_(pa.float64()))], ["id", "q", "x"])

    got = map_arrow(view, measure, "id long, q int, x array<double>").groupBy("id").agg(F.min("q").alias("q"), F.min("x").alias("x")).orderBy("id").collect()  # bounded by `rows`
    y = np.array([r[1] == 1 for r in got])
    if not len(y) or y.all() or not y.any():
        return None
    x = np.array([r[2] for r in got])
    # both kinds weigh the same through repetition of the rarer one
    repeat = np.where(y, 1, max(1, round(y.sum() / max(1, (~y).sum()))))
    again = np.repeat(np.arange(len(y)), repeat)
    trees = boost(x[again], y[again].astype(float), monotone={STATISTICS.index(k): v for k, v in MONOTONE.items()})
    return trees, best_cut(trees.score(x), y)


def apply_rules(docs: DataFrame, labels: DataFrame, rows: int = LABELLED_ROWS, kept_only: bool = True) -> DataFrame:
    """(doc_id, score) of the kept documents; with kept_only=False of all, and a column keep."""
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels, rows))  # of fixed size

    def run(batches):
        known = model.value
        for b, first, n, x in with_statistics(batches):
            s = np.round(known[0].score(x), 9) if known else np.zeros(n)
            yield pa.RecordBatch.from_arrays([b.column(0).slice(first, n), pa.array(s), pa.array(s >= known[1] if known else np.ones(n, bool))], ["doc_id", "score", "keep"])

    scored = map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias(P + "text")), run, "doc_id long, score double, keep boolean")
    return scored.where("keep").drop("keep") if kept_only else scored
