"""Set-similarity self-join of word n-gram sets at a Jaccard threshold by chosen paths.

Texts with equal n-gram sets form one class first (exactly, by a 128-bit hash of the set). A class has `coordinates` min-hash values: the
sampled shared tokens. A node of the recursion samples each coordinate with probability 1 / (threshold * coordinates), the same for all
sets in it, and sends a set to one child per sampled coordinate, named by the coordinate and the set's value there. So two sets with the
threshold's similarity go on together to one child on average. Nodes of up to `small` sets are compared pair by pair, larger ones are
split again, down to a depth that grows with the logarithm of the number of sets; there they are compared pair by pair whatever their size, in
squares of SIDE x SIDE sets, so that no task gets a whole large node. Compared pairs pass a size filter and a 128-bit sketch filter. What is kept
is no pair, but the sets that passed with any other in their node. Nodes that share sets with a larger node are then gathered to a group, and all sets of a
group are compared exactly, on the whole n-gram sets, in squares of BLOCK x BLOCK. Two sets that are in several groups together are compared in the
last of them only, so links are counted where they are found, and copies cost neither a row a pair nor a row a link. `repeats` of the recursion from other
roots reach the target recall: each alone finds a pair at the threshold with the probability that a branching process of mean one lives to that depth.

Defined results: words are runs of letters and digits in lower case (ASCII and Latin-1); a text with fewer than n words has one n-gram of all
its words; null, empty and wordless texts have none and match nothing. Extra columns are not read.
`linked` (the query): a row for each row of docs, every row a document whatever its doc_id, with its class and its number of links: the other rows whose
Jaccard with it is at least the threshold, copies included. A class is what links connect. class_id is the smallest doc_id that has rows with words in no
other class; a class without such an id has a negative number from the hash of an n-gram set, and a row without words a null and 0 links.
`join` (all pairs): rows with the same doc_id never pair with each other, and a pair of ids that rows link more than once counts once with its
largest similarity. Null ids are in no pair.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from . import texts as X
from .common import P, discard, map_arrow, partitions_for, text_hash, written
from .components import components

N = 2
THRESHOLD = 0.6
COORDINATES = 128
SMALL = 200
SPLIT = 30.0  # of unrelated sets a level leaves one in so many in a node, or fewer
RECALL = 0.97
SKETCH_SIGMAS = 4.0
SIDE = 4_000  # sets on a side of a square of one node's pairs
BLOCK = 2_000  # sets on a side of a square of one group's pairs
GRAMS = 1_000_000  # n-grams of the sets on a side of it
MEET = 50_000  # rows of nodes in one task's memory
BATCH = 6_000  # sets checked in one task's memory
CELLS = 1 << 20  # cells of a matrix handled at once

_MULT = X.mix(np.arange(1, 257, dtype=np.uint64), 11) | np.uint64(1)


def repeats_for(depth: int, recall: float) -> int:
    """Roots needed so that a pair at the threshold is found with probability `recall`."""
    q = 1.0
    for _ in range(depth):
        q = 1 - math.exp(-q)
    return math.ceil(math.log(1 - recall) / math.log(1 - q))


def depth_for(sets: int, small: int) -> int:
    """Levels after which nodes of unrelated sets are small."""
    return max(3, math.ceil(math.log(max(sets, 1) / small, SPLIT)))


def minhashes(grams: np.ndarray, row: np.ndarray, rows: int, coordinates: int) -> np.ndarray:
    """rows x coordinates of uint32; rows without n-grams are zero."""
    bounds = X.row_bounds(row, rows)
    some = np.flatnonzero(np.diff(bounds))
    out = np.zeros((rows, coordinates), np.uint32)
    with np.errstate(over="ignore"):
        for k in range(coordinates):
            if len(some):
                out[some, k] = np.minimum.reduceat(((grams ^ (grams >> np.uint64(29))) * _MULT[k]) >> np.uint64(32), bounds[some])
    return out


def signatures(docs: DataFrame, n: int, coordinates: int) -> DataFrame:
    """id, th, set hash (two longs), number of n-grams, min-hashes (packed), of every row that has n-grams."""

    def sign(batches):
        for batch in batches:
            for first, data, offsets in X.chunks(batch.column(2)):
                rows = len(offsets) - 1
                g, r = X.shingles(data, offsets, n)
                bounds = X.row_bounds(r, rows)
                count = np.diff(bounds)
                with np.errstate(over="ignore"):
                    h1, h2 = (X.row_sums(X.mix(g, s), bounds) for s in (1, 2))
                mins = minhashes(g, r, rows, coordinates)
                keep = np.flatnonzero(count)
                take = pa.array(first + keep)
                packed = pa.FixedSizeBinaryArray.from_buffers(pa.binary(4 * coordinates), len(keep), [None, pa.py_buffer(np.ascontiguousarray(mins[keep]).tobytes())]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), pa.array(h1[keep].view(np.int64)), pa.array(h2[keep].view(np.int64)), pa.array(count[keep], pa.int32()), packed], ["id", "th", "h1", "h2", "n", "sig"])

    view = docs.select(F.col("doc_id").cast("long").alias("id"), text_hash().alias("th"), F.col("text").alias("t"))
    return map_arrow(view, sign, "id long, th long, h1 long, h2 long, n int, sig binary")


def step(sets: DataFrame, level: int, threshold: float, coordinates: int, roots: int) -> DataFrame:
    """Children of nodes: (node, c, n, s1, s2). At level 0 the nodes are the roots; later each row has its node."""
    limit = np.uint64(int(2**64 / (threshold * coordinates)))
    ks = np.arange(coordinates, dtype=np.uint64)
    top = X.mix(np.arange(roots, dtype=np.uint64), 21)

    def grow(batches):
        for b in batches:
            sig = np.frombuffer(b.column(3).cast(pa.binary(4 * coordinates)).buffers()[1], np.uint32).reshape(-1, coordinates)[b.column(3).offset :][: b.num_rows] if b.num_rows else np.zeros((0, coordinates), np.uint32)
            bits = np.packbits((X.mix(sig.astype(np.uint64), 31) & np.uint64(1)).astype(np.uint8), axis=1)[:, :16].copy().view(np.int64)
            nodes, rows = [], []
            with np.errstate(over="ignore"):
                if level == 0:
                    for v in top:
                        for k in np.flatnonzero(X.mix(v ^ X.mix(ks, 22), 23) < limit):
                            nodes.append(X.mix(X.mix(v ^ X.mix(ks[k : k + 1], 24), 25) ^ sig[:, k].astype(np.uint64), 26))
                            rows.append(np.arange(b.num_rows))
                elif b.num_rows:
                    v = b.column(4).to_numpy().view(np.uint64)[:, None]
                    r, k = np.nonzero(X.mix(v ^ X.mix(ks, 22)[None, :], 23) < limit)
                    nodes.append(X.mix(X.mix(v[r, 0] ^ X.mix(ks[k], 24), 25) ^ sig[r, k].astype(np.uint64), 26))
                    rows.append(r)
            if nodes:
                node, r = np.concatenate(nodes), np.concatenate(rows)
                take = pa.array(r)
                yield pa.RecordBatch.from_arrays([pa.array(node.view(np.int64)), *(b.column(j).take(take) for j in range(3)), pa.array(bits[r, 0]), pa.array(bits[r, 1])], ["node", "c1", "c2", "n", "s1", "s2"])

    columns = [F.col("h1").alias("c1"), F.col("h2").alias("c2"), "n", "sig", *(["node"] if level else [])]
    return map_arrow(sets.select(*columns), grow, "node long, c1 long, c2 long, n int, s1 long, s2 long")


def _squares(blocks, key) -> list:
    """Columns i, j, k of a set's rows in the squares of `blocks` x `blocks` of what it is in: k is its own block, (i, j) with i <= j a square that has k."""
    k = F.pmod(key, blocks).cast("int")
    return [k.alias("k"), F.explode(F.sequence(F.lit(0), blocks - 1)).alias("o")]


def _sides(table: DataFrame) -> DataFrame:
    return table.withColumn("i", F.least("k", "o")).withColumn("j", F.greatest("k", "o")).drop("o")


def _runs(*keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of rows by keys, and the bounds of equal ones in it."""
    order = np.lexsort(keys[::-1])
    new = np.zeros(len(order), bool)
    new[:1] = True
    for key in keys:
        new[1:] |= key[order[1:]] != key[order[:-1]]
    return order, np.append(np.flatnonzero(new), len(order))


def _met(shared: DataFrame, threshold: float, most: int) -> DataFrame:
    """(node, c1, c2) of the sets that pass the filters with another set of the node; a row may come more than once."""
    blocks = F.ceil(F.col("size") / SIDE).cast("int")
    tasks = partitions_for(shared.agg(F.sum(blocks)).first()[0] or 0, MEET)
    placed = _sides(shared.select("node", "c1", "c2", "n", "s1", "s2", *_squares(blocks, F.xxhash64("c1", "c2"))))
    placed = placed.withColumn("g", F.pmod(F.xxhash64("node", "i", "j"), F.lit(tasks)).cast("int"))

    def meet(rows: pa.Table) -> pa.Table:
        node, i, j, k, n, s1, s2 = (rows[c].to_numpy() for c in ("node", "i", "j", "k", "n", "s1", "s2"))
        order, bounds = _runs(node, i, j, k)
        i, j, k, n, s1, s2 = (x[order] for x in (i, j, k, n, s1.view(np.uint64), s2.view(np.uint64)))
        _, square = _runs(node[order], i, j)  # in order already
        hit = np.zeros(len(order), bool)

        def close(x, y):
            few = np.bitwise_count(s1[x] ^ s1[y]) + np.bitwise_count(s2[x] ^ s2[y]) <= most
            return few & (np.minimum(n[x], n[y]) >= threshold * np.maximum(n[x], n[y]))

        size = np.diff(square)
        large = (size > SMALL) | (i[square[:-1]] < j[square[:-1]])
        end = np.repeat(np.where(large, 0, square[1:]), size)
        r, d = np.arange(len(order)), 0
        while len(r):  # all pairs of small nodes, by their distance in the order
            d += 1
            r = r[r + d < end[r]]
            yes = r[close(r, r + d)]
            hit[yes] = hit[yes + d] = True
        for f, z in zip(square[:-1][large], square[1:][large]):
            diagonal = i[f] == j[f]
            left = np.arange(f, z) if diagonal else f + np.flatnonzero(k[f:z] == i[f])
            right = left if diagonal else f + np.flatnonzero(k[f:z] == j[f])
            for a in range(0, len(left), step_ := max(1, CELLS // max(1, len(right)))):
                x = left[a : a + step_]
                m = close(x[:, None], right[None, :])
                if diagonal:
                    m[np.arange(len(x)), np.arange(a, a + len(x))] = False
                hit[x] |= m.any(axis=1)
                hit[right] |= m.any(axis=0)
        return rows.select(["node", "c1", "c2"]).take(pa.array(order[hit]))

    ship(shared.sparkSession)
    return placed.groupBy("g").applyInArrow(meet, "node long, c1 long, c2 long")


def _candidates(docs: DataFrame, n: int, threshold: float, coordinates: int, small: int, recall: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(signed, classes, met): rows with their set's hash, one row a set, and (node, c1, c2) of sets that passed the filters."""
    signed = written(signatures(docs, n, coordinates))
    classes = written(signed.groupBy("h1", "h2").agg(F.first("n").alias("n"), F.first("sig").alias("sig"), F.count("*").alias("w")))
    depth = depth_for(classes.count(), small)
    rows = step(classes, 0, threshold, coordinates, repeats_for(depth, recall))
    agree = (1 + threshold) / 2
    most = math.floor(128 * (1 - agree) + SKETCH_SIGMAS * math.sqrt(128 * agree * (1 - agree)))
    found = []
    for level in range(1, depth + 1):
        rows = written(rows)
        size = rows.groupBy("node").agg(F.count("*").alias("size")).where("size > 1")
        shared = written(rows.join(size, "node"))
        discard(rows)
        found.append(written(_met(shared if level == depth else shared.where(F.col("size") <= small), threshold, most)))
        big = shared.where(F.col("size") > small)
        if level == depth or big.isEmpty():
            break
        again = big.select("node", F.col("c1").alias("h1"), F.col("c2").alias("h2")).join(classes, ["h1", "h2"])
        rows = step(again, level, threshold, coordinates, 0)
    met = found[0]
    for more in found[1:]:
        met = met.union(more)
    return signed, classes, met.distinct()


def _groups(met: DataFrame) -> DataFrame:
    """(label, h1, h2): groups of sets, so that sets that met in a node are in one group. A node goes to the largest node of any of its sets: those of one
    group of near copies have most sets in common, and go to one."""
    met = written(met)
    size = met.groupBy("node").agg(F.count("*").alias("z"))
    at = F.shiftleft(F.least("z", F.lit((1 << 20) - 1)), 43).bitwiseOR(F.col("node").bitwiseAND(F.lit((1 << 43) - 1)))
    held = written(met.join(size, "node").select(at.alias("at"), F.col("c1").alias("h1"), F.col("c2").alias("h2")))
    top = held.groupBy("h1", "h2").agg(F.max("at").alias("top"))
    label = held.join(top, ["h1", "h2"]).groupBy("at").agg(F.max("top").alias("label"))
    return written(held.join(label, "at").select("label", "h1", "h2").distinct())


def common(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Numbers of common elements, len(left) x len(right); sets are arrays of distinct elements. Frequent elements by a matrix product, rare ones one by one."""
    a, b = len(left), len(right)
    out = np.zeros((a, b), np.float32)

    def columns(sets):
        values, column, often = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        return values, column, often, np.repeat(np.arange(len(sets)), [len(x) for x in sets])

    u, cu, nu, ru = columns(left)
    v, cv, nv, rv = (u, cu, nu, ru) if left is right else columns(right)
    _, iu, iv = np.intersect1d(u, v, assume_unique=True, return_indices=True)
    if left is right:
        iu = iv = iu[nu[iu] > 1]
    nu, nv = nu[iu], nv[iv]
    often = nu * nv > a * b / 150
    number = np.empty(len(iu), np.int64)  # frequent columns first
    number[often], number[~often] = np.arange(often.sum()), np.arange(often.sum(), len(iu))

    def renumbered(values, column, row, at):
        new = np.full(len(values), -1)
        new[at] = number
        c = new[column]
        order = np.argsort(c, kind="stable")[(c < 0).sum() :]
        return c[order], row[order]

    cu, ru = renumbered(u, cu, ru, iu)
    cv, rv = (cu, ru) if left is right else renumbered(v, cv, rv, iv)
    dense = int(often.sum())
    width = max(1, min(dense, CELLS // max(a, b)))
    for f in range(0, dense, width):
        sides = []
        for c, r, rows in ((cu, ru, a), (cv, rv, b)):
            p, q = np.searchsorted(c, (f, min(f + width, dense)))
            m = np.zeros((rows, width), np.float32)
            m[r[p:q], c[p:q] - f] = 1
            sides.append(m)
        out += sides[0] @ sides[1].T
    first = np.searchsorted(cu, dense)
    cu, ru = cu[first:], ru[first:]
    begin, times = np.searchsorted(cv, cu), np.searchsorted(cv, cu, "right") - np.searchsorted(cv, cu)
    total = np.concatenate([[0], np.cumsum(times)])
    flat, f = out.reshape(-1), 0
    while f < len(cu):
        z = max(f + 1, int(np.searchsorted(total, total[f] + 4 * CELLS, "right")) - 1)
        t = times[f:z]
        inner = np.arange(t.sum()) - np.repeat(total[f:z] - total[f], t)
        cell = np.repeat(ru[f:z] * b, t) + rv[np.repeat(begin[f:z], t) + inner]
        if len(cell) * 8 > len(flat):
            flat += np.bincount(cell, minlength=len(flat)).astype(np.float32)
        else:
            np.add.at(flat, cell, np.float32(1))
        f = z
    return out


def _owned(label: int, left: list, right: list) -> list[tuple[np.ndarray, np.ndarray]]:
    """(rows, columns) of the squares in which pairs are in a later group together too. left, right: the labels of each set, or None for this one only."""
    sides = []
    for many in (left, right):
        rows: dict[int, list[int]] = {}
        for at, labels in enumerate(many):
            for x in labels or ():
                if x > label:
                    rows.setdefault(x, []).append(at)
        sides.append(rows)
    return [(np.array(sides[0][x]), np.array(sides[1][x])) for x in sides[0] if x in sides[1]]


def _forest(hit: np.ndarray, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Smallest number of what each row and each column is connected with, rows being numbered before columns (same: columns are the rows)."""
    a, b = hit.shape
    x = np.arange(a)
    y = x if same else np.arange(a, a + b)
    while True:
        to = np.minimum(y, np.where(hit, x[:, None], a + b).min(axis=0))
        back = np.minimum(x, np.where(hit, to[None, :], a + b).min(axis=1))
        if same:
            to = back = np.minimum(to, back)
        if (to == y).all() and (back == x).all():
            return x, y
        x, y = back, to


def _compared(docs: DataFrame, signed: DataFrame, classes: DataFrame, met: DataFrame, n: int, threshold: float, pairs: bool) -> DataFrame:
    """All pairs of sets of a group with Jaccard at or above the threshold, exactly: (a1, a2, b1, b2, jaccard), each once; or without `pairs` a
    row for each linked set of a square, (h1, h2, r1, r2, links): its links there, in rows of documents, and one set that they connect it with."""
    member = _groups(met)
    sized = member.join(classes.select("h1", "h2", "n", "w"), ["h1", "h2"])
    group = sized.groupBy("label").agg(F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("n") / GRAMS)).cast("int").alias("blocks"))
    labels = member.groupBy("h1", "h2").agg(F.sort_array(F.collect_set("label")).alias("labels"))
    labels = labels.select("h1", "h2", F.when(F.size("labels") > 1, F.col("labels")).alias("labels"))
    placed = sized.join(group, "label").join(labels, ["h1", "h2"])
    placed = written(_sides(placed.select("label", "h1", "h2", "n", "w", "labels", *_squares(F.col("blocks"), F.xxhash64("h1", "h2")))))
    total = placed.agg(F.count("*"), F.sum("n")).first()
    batches_ = max(partitions_for(total[0], BATCH), partitions_for(total[1] or 0, GRAMS))
    placed = placed.withColumn("g", F.pmod(F.xxhash64("label", "i", "j"), F.lit(batches_)).cast("int"))
    where = placed.groupBy("h1", "h2").agg(F.collect_set("g").alias("gs"))
    holders = signed.groupBy("h1", "h2").agg(F.min(F.struct(F.col("id").isNull().alias("o"), "id", "th")).alias("k")).join(where, ["h1", "h2"])
    holders = holders.select("h1", "h2", "gs", F.col("k.id").alias("id"), F.col("k.th").alias("th"))
    texts = docs.select(F.col("doc_id").cast("long").alias(P + "id"), text_hash().alias(P + "th"), F.col("text").alias("t"))
    whole = holders.join(texts, F.col("id").eqNullSafe(F.col(P + "id")) & (F.col("th") == F.col(P + "th"))).select("h1", "h2", "gs", "t")

    def gather(batches):
        for b in batches:
            for first, data, offsets in X.chunks(b.column(3)):
                rows = len(offsets) - 1
                g, r = X.shingles(data, offsets, n)
                stops = (X.row_bounds(r, rows) * 8).astype(np.int32)
                packed = pa.Array.from_buffers(pa.binary(), rows, [None, pa.py_buffer(stops.tobytes()), pa.py_buffer(g.tobytes())])
                yield pa.RecordBatch.from_arrays([*(b.column(k).slice(first, rows) for k in range(3)), packed], ["h1", "h2", "gs", "s"])

    sets = map_arrow(whole, gather, "h1 long, h2 long, gs array<int>, s binary").select(F.explode("gs").alias("g"), "h1", "h2", "s")
    ends = ("a1", "a2", "b1", "b2") if pairs else ("h1", "h2", "r1", "r2")
    last, kind = ("jaccard", pa.float64()) if pairs else ("links", pa.int64())

    def verify(spots: pa.Table, held: pa.Table) -> pa.Table:
        at = {k: i for i, k in enumerate(zip(held["h1"].to_pylist(), held["h2"].to_pylist()))}
        known = [np.frombuffer(x.as_buffer(), np.uint64) for x in held["s"].combine_chunks()]
        label, i, j, k, w, h1, h2 = (spots[c].to_numpy() for c in ("label", "i", "j", "k", "w", "h1", "h2"))
        many = spots["labels"].to_pylist()
        which = np.array([at[x] for x in zip(h1.tolist(), h2.tolist())], np.int64)
        order, bounds = _runs(label, i, j)
        out = [[np.zeros(0, np.int64)] for _ in ends] + [[np.zeros(0, kind.to_pandas_dtype())]]
        for f, z in zip(bounds[:-1], bounds[1:]):
            spot = order[f:z]
            same = i[spot[0]] == j[spot[0]]
            x = spot if same else spot[k[spot] == i[spot]]
            y = x if same else spot[k[spot] == j[spot]]
            if not len(x) or not len(y):
                continue
            left = [known[which[r]] for r in x]
            right = left if same else [known[which[r]] for r in y]
            both = common(left, right)
            nx, ny = np.array([len(s) for s in left], np.float64), np.array([len(s) for s in right], np.float64)
            hit = np.zeros(both.shape, bool)
            for a in range(0, len(x), rows := max(1, CELLS // len(y))):
                c = both[a : a + rows].astype(np.float64)
                hit[a : a + rows] = c / (nx[a : a + rows, None] + ny[None, :] - c) >= threshold
            if same:
                np.fill_diagonal(hit, False)
            for p, q in _owned(int(label[spot[0]]), [many[r] for r in x], [many[r] for r in y]):
                hit[p[:, None], q[None, :]] = False
            if pairs:
                p, q = np.nonzero(np.triu(hit) if same else hit)
                c = both[p, q].astype(np.float64)
                p, q, c = x[p], y[q], c / (nx[p] + ny[q] - c)
                less = (h1[p] < h1[q]) | ((h1[p] == h1[q]) & (h2[p] < h2[q]))
                p, q = np.where(less, p, q), np.where(less, q, p)
            else:
                links = [hit @ w[y], None if same else w[x] @ hit]
                tree = _forest(hit, same)
                every = x if same else np.concatenate([x, y])
                p = every
                q = every[tree[0] if same else np.concatenate(tree)]
                c = links[0] if same else np.concatenate(links)
                p, q, c = p[c > 0], q[c > 0], c[c > 0]
            for held_, value in zip(out, (h1[p], h2[p], h1[q], h2[q], c)):
                held_.append(value)
        return pa.table({name: pa.array(np.concatenate(x), kind if name == last else pa.int64()) for name, x in zip((*ends, last), out)})

    schema = ", ".join(f"{x} long" for x in ends) + (", jaccard double" if pairs else ", links long")
    return placed.groupBy("g").cogroup(sets.groupBy("g")).applyInArrow(verify, schema)


def near(docs: DataFrame, n: int = N, threshold: float = THRESHOLD, coordinates: int = COORDINATES, small: int = SMALL, recall: float = RECALL, pairs: bool = True) -> tuple[DataFrame, DataFrame]:
    """(members, pairs): members (id, th, h1, h2) gives each row's set; pairs (a1, a2, b1, b2, jaccard) of sets, each once. Without `pairs` the second has
    (h1, h2, r1, r2, links) instead: parts of the links of each set, and sets that they connect it with."""
    signed, classes, met = _candidates(docs, n, threshold, coordinates, small, recall)
    return signed.select("id", "th", "h1", "h2"), written(_compared(docs, signed, classes, met, n, threshold, pairs))


def linked(docs: DataFrame, **parameters) -> DataFrame:
    """(doc_id, class_id, links) for every row of docs."""
    members, found = near(docs, pairs=False, **parameters)
    name = lambda x: F.struct(F.col(x + "1").alias("h1"), F.col(x + "2").alias("h2"))
    tree = components(found.select(name("h").alias("a"), name("r").alias("b")))
    own = members.groupBy("h1", "h2").agg(F.count("*").alias("w"))
    degree = found.groupBy("h1", "h2").agg(F.sum("links").alias("far"))
    sets = own.join(degree, ["h1", "h2"], "left").withColumn("node", F.struct("h1", "h2")).join(tree, "node", "left")
    sets = sets.select("h1", "h2", F.coalesce("component", "node").alias("class"), (F.col("w") - 1 + F.coalesce("far", F.lit(0))).alias("links"))
    rows = written(members.join(sets, ["h1", "h2"]).select("id", "th", "class", "links"))
    only = rows.where("id is not null").groupBy("id").agg(F.min("class").alias("class"), F.max("class").alias("other")).where("class = other")
    names = only.groupBy("class").agg(F.min("id").alias("class_id"))
    hashed = F.xxhash64("class.h1", "class.h2").bitwiseOR(F.lit(-(2**63)))
    worded = rows.join(names, "class", "left").select(F.col("id").alias("doc_id"), F.coalesce("class_id", hashed).alias("class_id"), "links")
    return worded.unionByName(_wordless(docs, members))


def _wordless(docs: DataFrame, members: DataFrame) -> DataFrame:
    """Rows that have no n-grams: those whose identity is no member's."""
    known = members.select(F.col("id").alias(P + "id"), F.col("th").alias(P + "th")).distinct()
    view = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_hash().alias("th"))
    rest = view.join(known, F.col("doc_id").eqNullSafe(F.col(P + "id")) & (F.col("th") == F.col(P + "th")), "left_anti")
    return rest.select("doc_id", F.lit(None).cast("long").alias("class_id"), F.lit(0).cast("long").alias("links"))


def join(docs: DataFrame, **parameters) -> DataFrame:
    """All pairs (doc_a, doc_b, jaccard), doc_a < doc_b, at or above the threshold."""
    members, pairs = near(docs, **parameters)
    ids = members.where("id is not null").select("id", "h1", "h2").distinct()
    a = ids.select(F.col("id").alias("ia"), F.col("h1").alias("a1"), F.col("h2").alias("a2"))
    b = ids.select(F.col("id").alias("ib"), F.col("h1").alias("b1"), F.col("h2").alias("b2"))
    across = pairs.join(a, ["a1", "a2"]).join(b, ["b1", "b2"]).select("ia", "ib", "jaccard")
    within = a.join(b, (F.col("a1") == F.col("b1")) & (F.col("a2") == F.col("b2")) & (F.col("ia") < F.col("ib"))).select("ia", "ib", F.lit(1.0).alias("jaccard"))
    every = across.where("ia <> ib").select(F.least("ia", "ib").alias("doc_a"), F.greatest("ia", "ib").alias("doc_b"), "jaccard").union(within)
    return every.groupBy("doc_a", "doc_b").agg(F.max("jaccard").alias("jaccard"))


def dedup(docs: DataFrame, **parameters) -> DataFrame:
    """docs with one row of each group: rows linked by pairs or equal sets, of which the one with the smallest (doc_id, text hash)
    stays. Rows equal in doc_id and text stay or go together, except that of those that stay one is kept. Rows without n-grams and
    rows with a null doc_id that match nothing stay."""
    members, found = near(docs, pairs=False, **parameters)
    name = lambda x: F.struct(F.col(x + "1").alias("h1"), F.col(x + "2").alias("h2"))
    tree = components(found.select(name("h").alias("a"), name("r").alias("b")))
    rows = members.withColumn("node", F.struct("h1", "h2")).join(tree, "node", "left").withColumn("group", F.coalesce("component", "node"))
    key = F.struct(F.col("id").isNull().alias("o"), "id", "th")
    best = rows.groupBy("group").agg(F.min(key).alias("best"), F.count("*").alias("c")).where("c > 1")
    gone = rows.join(best, "group").where(~(F.col("id").eqNullSafe(F.col("best.id")) & (F.col("th") == F.col("best.th")))).select(F.col("id").alias(P + "id"), F.col("th").alias(P + "th")).distinct()
    twice = members.groupBy("id", "th").count().where("count > 1")
    kept = docs.withColumn(P + "h", text_hash()).join(written(gone), F.col("doc_id").cast("long").eqNullSafe(F.col(P + "id")) & (F.col(P + "h") == F.col(P + "th")), "left_anti")
    if not twice.isEmpty():
        same = kept.join(twice.select(F.col("id").alias(P + "id"), F.col("th").alias(P + "th")), F.col("doc_id").cast("long").eqNullSafe(F.col(P + "id")) & (F.col(P + "h") == F.col(P + "th")), "left_semi").dropDuplicates(["doc_id", P + "h"])
        rest = kept.join(twice.select(F.col("id").alias(P + "id"), F.col("th").alias(P + "th")), F.col("doc_id").cast("long").eqNullSafe(F.col(P + "id")) & (F.col(P + "h") == F.col(P + "th")), "left_anti")
        kept = rest.unionByName(same)
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])
