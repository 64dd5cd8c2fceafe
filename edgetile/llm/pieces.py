"""SentencePiece encoding and decoding as a relational lattice.

Texts are cut into units where no piece of the vocabulary can cross (a table of neighbouring bytes made from the pieces). Each distinct unit
is encoded once: its substrings of at most the longest piece's length are exploded and equi-joined to the piece table (of fixed size,
broadcast), the edges found are grouped by unit, and a Spark higher-order aggregate folds them into the best path:

* unigram models: Viterbi. The fold takes the edges by end and keeps, for each end, the best score and the edge that reaches it.
* BPE models: the path that the model defines is the one of its merges, which is not the path of the largest sum of scores. The fold keeps the
  set of open boundaries as a bitmap and takes the edges best first: an edge with both ends open and one boundary inside closes it. An
  edge that comes too early (several boundaries inside) marks the unit, and marked units are folded again merge by merge, which is exact.

Characters that no piece covers become byte pieces. A bitmap holds BITMAP_CHARS boundaries; longer units are folded by the same rules in Python.

Documents are never moved. They fall into blocks by the file they are read from; each distinct unit carries the blocks that use it, and the
encoded units are written to the shared folder by block, where the task that rewrites a block's documents looks them up by their text. Result: doc_id, ids
and, with round_trip, whether the ids decode to the text. Defined results: null gives null, empty an empty list;
equal rows get equal results; a text keeps every byte: decode(encode(x)) is x (with U+2581, which the model has for space, read as space);
an empty table gives an empty one; extra columns are not read. There is no normalisation, as in the model given.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..iterate import scratch
from . import texts as X
from .common import map_arrow, partitions_for, written

SPACE = "▁"
UNIGRAM, BPE = 1, 2
BITMAP_CHARS = 60
SLICE_ROWS = 1_000  # rows decoded at once
SLICE = 2 << 20  # bytes of text handled at once; one longer document is a slice of its own
HELD = 16 << 20  # bytes of distinct units that a task gathers before it emits them
BLOCK_BYTES = 16 << 20  # one block number for so much text: numbers are drawn by hash, so there are more than blocks
SPAN = 32 << 20  # a larger file is several blocks, one a split of the scan at most
LATE = 1 << 62  # marks a bitmap whose unit needs the merge-by-merge fold


class Model:
    """Pieces, scores and byte ids of a model file, or given as (piece, score) pairs for tests."""

    def __init__(self, pieces: list[tuple[str, float, int]], byte_ids: list[int] | None, unknown: int, kind: int, prefix: bool):
        self.pieces = [(p, s, i) for p, s, i in pieces if p]
        self.byte_ids, self.unknown, self.kind, self.prefix = byte_ids, unknown, kind, prefix
        self.single = {p: i for p, _, i in self.pieces if len(p) == 1}
        self.longest = max((len(p) for p, _, _ in self.pieces), default=1)
        if max((i for _, _, i in self.pieces), default=0) >= 1 << 20:
            raise ValueError("ids of 20 bits at most")
        self.id_type = np.uint16 if max([*(i for _, _, i in self.pieces), *(byte_ids or []), unknown]) < 1 << 16 else np.int32

    @classmethod
    def load(cls, path: str) -> Model:
        from sentencepiece import sentencepiece_model_pb2 as pb

        m = pb.ModelProto()
        with open(path, "rb") as f:
            m.ParseFromString(f.read())
        kind = m.trainer_spec.model_type
        if kind not in (UNIGRAM, BPE) or m.normalizer_spec.name != "identity" or m.normalizer_spec.remove_extra_whitespaces:
            raise ValueError("only unigram and BPE models without normalisation are supported")
        bytes_at = {p.piece: i for i, p in enumerate(m.pieces) if p.type == 6}
        ids = [bytes_at[f"<0x{b:02X}>"] for b in range(256)] if len(bytes_at) == 256 else None
        return cls([(p.piece, p.score, i) for i, p in enumerate(m.pieces) if p.type == 1], ids, m.trainer_spec.unk_id, kind, m.normalizer_spec.add_dummy_prefix)

    def may_join(self) -> np.ndarray:
        """By 256 x first + second: whether two neighbouring bytes can be inside one piece. Bytes of other scripts always may."""
        table = np.zeros((256, 256), bool)
        table[128:, :] = table[:, 128:] = True
        table[:, 32] = False
        for p, _, _ in self.pieces:
            b = p.replace(SPACE, " ").encode()
            for x, y in zip(b, b[1:]):
                table[x, y] = True
        return table.ravel()

    def table(self, spark: SparkSession) -> DataFrame:
        """(piece with spaces, score, rank of the score, id), and the empty piece."""
        rank = {s: k for k, s in enumerate(sorted({s for _, s, _ in self.pieces}))}
        rows = [(p.replace(SPACE, " "), float(s), rank[s], i) for p, s, i in self.pieces] + [("", 0.0, 0, -1)]
        names = ["piece", "score", "rank", "id"]
        return spark.createDataFrame(pa.table(dict(zip(names, map(list, zip(*rows))))))

    def as_unigram(self) -> Model:
        """The same pieces as a unigram model. Scores of a BPE model are minus its ranks: each piece then costs its rank's logarithm."""
        import math

        pieces = [(p, s if self.kind == UNIGRAM else -math.log(2 - s), i) for p, s, i in self.pieces]
        return Model(pieces, self.byte_ids, self.unknown, UNIGRAM, self.prefix)

    def scores(self) -> dict[str, tuple[float, int]]:
        return {p.replace(SPACE, " "): (s, i) for p, s, i in self.pieces}

    def bytes_of(self) -> pa.Array:
        """The bytes that each id stands for; ids without any are empty."""
        known = {i: p.replace(SPACE, " ").encode() for p, _, i in self.pieces} | ({i: bytes([b]) for b, i in enumerate(self.byte_ids)} if self.byte_ids else {})
        return pa.array([known.get(i, b"") for i in range(max(known, default=-1) + 1)], pa.binary())


def slices(texts: pa.Array, prefix: bool) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets of each text and the end) of about SLICE bytes at a time, with the model's leading space before each text that isn't
    empty and U+2581 read as a space."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if not len(texts):
        return
    kind = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    ends = np.frombuffer(texts.buffers()[1], kind)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    a = 0
    while a < len(texts):
        z = max(a + 1, int(np.searchsorted(ends, ends[a] + SLICE, "right")) - 1)
        part = texts.slice(a, z - a)
        if part.null_count:
            part = part.fill_null("")
        if pc.any(pc.match_substring(part, SPACE)).as_py():
            part = pc.replace_substring(part, SPACE, " ")
        if prefix:
            part = pc.if_else(pc.equal(part, ""), "", pc.binary_join_element_wise(" ", part, ""))
        at = np.frombuffer(part.buffers()[1], kind)[part.offset : part.offset + len(part) + 1].astype(np.int64)
        data = np.frombuffer(part.buffers()[2], np.uint8)[at[0] : at[-1]] if part.buffers()[2] else np.zeros(0, np.uint8)
        yield a, data, at - at[0]
        a = z


def units(data: np.ndarray, offsets: np.ndarray, joins: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """The units of the texts, one after another (no copy of their bytes), and the start of each."""
    if not len(data):
        return pa.array([], pa.string()), np.zeros(0, np.int64)
    cut = np.empty(len(data), bool)
    cut[0] = True
    pair = data[:-1].astype(np.uint16)
    pair <<= 8
    pair |= data[1:]
    np.logical_not(joins[pair], out=cut[1:])
    inner = offsets[1:-1]
    cut[inner[inner < len(data)]] = True
    start = np.flatnonzero(cut)
    ends = np.append(start, len(data)).astype(np.int32)
    return pa.Array.from_buffers(pa.string(), len(start), [None, pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(data))]), start


def merge_path(unit: str, scores: dict[str, tuple[float, int]], kind: int) -> list[str]:
    """Segments of one unit by the model's rule, for units too long for the JVM's bitmap and for tests."""
    n = len(unit)
    if kind == UNIGRAM:
        longest = max(map(len, scores), default=1)
        best: list[tuple[float, int]] = [(0.0, 0)] + [(float("-inf"), 0)] * n
        for j in range(1, n + 1):
            for i in range(max(0, j - longest), j):
                s = scores[unit[i:j]][0] if unit[i:j] in scores else (-1e6 if j - i == 1 else None)
                if s is not None and best[i][0] + s > best[j][0]:
                    best[j] = (best[i][0] + s, i)
        out = []
        while n:
            out.append(unit[best[n][1] : n])
            n = best[n][1]
        return out[::-1]
    after, before, end = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))
    heap: list[tuple[float, int, int, int]] = []

    def offer(i: int, j: int) -> None:
        if i >= 0 and j < n and (got := scores.get(unit[i : end[j]])):
            heapq.heappush(heap, (-got[0], i, j, end[j]))

    for i in range(n - 1):
        offer(i, i + 1)
    alive = [True] * n
    while heap:
        _, i, j, z = heapq.heappop(heap)
        if not alive[i] or j >= n or not alive[j] or after[i] != j or end[j] != z:
            continue
        alive[j], end[i], after[i] = False, z, after[j]
        if after[i] < n:
            before[after[i]] = i
        offer(before[i], i)
        offer(i, after[i])
    out, i = [], 0
    while i < n:
        out.append(unit[i : end[i]])
        i = after[i]
    return out


def _substrings(model: Model, spark: SparkSession) -> DataFrame:
    """(n, x): 64 x start + end of the substrings of a unit of n characters, at most as long as the longest piece. A BPE model's single characters are
    no merges and left out. The first entry 0 stands for the unit itself; n above BITMAP_CHARS has no other."""
    least = 2 if model.kind == BPE else 1
    rows = [(n, [0] + [64 * i + j for i in range(n) for j in range(i + least, min(n, i + model.longest) + 1)] * (n <= BITMAP_CHARS)) for n in range(BITMAP_CHARS + 2)]
    return spark.createDataFrame(rows, "n int, x array<int>")


def _lattice(rows: DataFrame, model: Model) -> DataFrame:
    """(u, at, e) of units (h1, h2, u, at): e has the lattice edges. A BPE model's edge is one number, in the order in which merges are tried
    (rank of the score, leftmost start), then end and id; a unigram model's is (j, i, score, id). The entry 0 of x is the empty substring: it
    finds the empty piece and carries unit and blocks, so that a unit without edges has a row too."""
    spark = rows.sparkSession
    spans = rows.join(F.broadcast(_substrings(model, spark)), F.least(F.length("u"), F.lit(BITMAP_CHARS + 1)) == F.col("n"))  # a row a length
    spans = spans.select("h1", "h2", "u", "at", F.explode("x").alias("x"))
    spans = spans.select("h1", "h2", F.expr("CASE WHEN x = 0 THEN struct(u, at) END AS own"), "x", F.expr("substring(u, (x div 64) + 1, x % 64 - (x div 64)) AS piece"))
    found = spans.join(F.broadcast(model.table(spark)), "piece")  # the vocabulary: fixed size
    packed = "shiftleft(CAST(rank AS BIGINT), 32) + shiftleft(CAST(63 - x div 64 AS BIGINT), 26) + (x % 64) * 1048576L + id"
    edge = packed if model.kind == BPE else "named_struct('j', CAST(x % 64 AS INT), 'i', CAST(x div 64 AS INT), 'score', score, 'id', id)"
    grouped = found.select("h1", "h2", "own", F.expr(f"CASE WHEN x > 0 THEN {edge} END AS edge")).groupBy("h1", "h2")
    return grouped.agg(F.collect_list("edge").alias("e"), F.first("own", ignorenulls=True).alias("own")).select("own.u", "own.at", "e")


_ENDS = "transform({e}, x -> named_struct('a', shiftleft(1L, CAST(63 - (shiftright(x, 26) & 63) AS INT)) | shiftleft(1L, CAST(shiftright(x, 20) & 63 AS INT)), 'b', shiftleft(1L, CAST(shiftright(x, 20) & 63 AS INT)) - shiftleft(1L, CAST(64 - (shiftright(x, 26) & 63) AS INT))))"


def _bpe_fold(e: str, u: str) -> Column:
    """Bitmap of the boundaries that the merges leave open. e: name of the packed edges."""
    every = f"shiftleft(1L, length({u}) + 1) - 1"
    armed = _ENDS.format(e=f"sort_array({e}, false)")
    once = f"""aggregate({armed}, {every}, (m, x) -> CASE WHEN (m & x.a) <> x.a OR (m & x.b) = 0 THEN m WHEN bit_count(m & x.b) = 1 THEN m & ~x.b ELSE m | {LATE}L END)"""
    able = "filter(s.a, x -> (s.m & x.a) = x.a AND (s.m & x.b) <> 0)"
    best = "filter(s.a, x -> (s.m & x.a) = x.a AND bit_count(s.m & x.b) = 1)"
    step = f"named_struct('m', CASE WHEN size({best}) > 0 THEN s.m & ~({best}[0].b) ELSE s.m END, 'a', CASE WHEN size({best}) > 0 THEN {able} ELSE slice(s.a, 1, 0) END)"
    exact = f"aggregate(sequence(1, length({u})), named_struct('m', {every}, 'a', {armed}), (s, k) -> {step}, s -> s.m)"
    return F.expr(f"CASE WHEN length({u}) < 2 THEN {every} ELSE transform(array({once}), m -> CASE WHEN (m & {LATE}L) = 0 THEN m ELSE {exact} END)[0] END")


def _viterbi_fold(e: Column, u: Column) -> Column:
    """Boundaries of the best path: a fold over the edges in order of their ends that keeps (score, start) of the best way to each end."""
    n = F.length(u)
    single = F.transform(F.sequence(F.lit(1), n), lambda j: F.struct(j.cast("int").alias("j"), (j - 1).cast("int").alias("i"), F.lit(-1e6).alias("score")))
    every = F.array_sort(F.concat(F.transform(e, lambda x: F.struct(x["j"].alias("j"), x["i"].alias("i"), x["score"].alias("score"))), single))
    start = F.array(F.struct(F.lit(0).alias("j"), F.lit(0).alias("i"), F.lit(0.0).alias("score")))

    def relax(best: Column, x: Column) -> Column:
        total = F.element_at(best, x["i"] + 1)["score"] + x["score"]
        new = F.struct(x["j"].alias("j"), x["i"].alias("i"), total.alias("score"))
        tail = F.element_at(best, -1)
        return F.when(tail["j"] < x["j"], F.concat(best, F.array(new))).when(tail["score"] < total, F.concat(F.slice(best, F.lit(1), F.size(best) - 1), F.array(new))).otherwise(best)

    best = F.aggregate(every, start, relax)
    walk = F.aggregate(
        F.sequence(F.lit(1), n),
        F.array(n),
        lambda path, _: F.when(F.element_at(path, 1) == 0, path).otherwise(F.concat(F.array(F.element_at(best, F.element_at(path, 1) + 1)["i"]), path)),
    )
    return F.aggregate(walk, F.lit(0).cast("long"), lambda m, k: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), k.cast("int"))))


def _keyed(units: DataFrame) -> DataFrame:
    """units (u, p) with two hashes of u, partitioned by the first, which is computed again after the shuffle: it isn't sent. Partitions aren't
    coalesced, since the lattice has many times their rows."""
    parts = 2 * int(units.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return units.repartition(parts, F.xxhash64("u")).select("u", "p", F.xxhash64("u").alias("h1"), F.xxhash64(F.lit(7), "u").alias("h2"))


def encode_units(rows: DataFrame, model: Model) -> DataFrame:
    """(u, at, ids) of units (h1, h2, u, p): each distinct one once, with the set of its p. Spaces are spaces."""
    # the blocks of a unit: no more than there are blocks
    whole = _lattice(rows.groupBy("h1", "h2").agg(F.collect_set("p").alias("at"), F.first("u").alias("u")), model)
    if model.kind == BPE:
        path = whole.select("u", "at", "e", _bpe_fold("e", "u").alias("m"))
    else:
        path = whole.withColumn("m", _viterbi_fold(F.col("e"), F.col("u")))
        path = path.select("u", "at", F.expr("transform(e, y -> (63 - y.i) * 67108864L + y.j * 1048576L + y.id)").alias("packed"), "m")
    return map_arrow(path, _spell(model), "u string, at array<int>, ids binary")


def distinct_units(us: DataFrame, model: Model) -> DataFrame:
    """(u, ids) of the units in a column u, for reports and tests."""
    coded = encode_units(_keyed(us.select(F.translate("u", SPACE, " ").alias("u"), F.lit(0).alias("p"))), model)

    def widen(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), listed(b.column(1), model.id_type)], ["u", "ids"])

    return map_arrow(coded.select("u", "ids"), widen, "u string, ids array<int>")


def listed(packed: pa.Array, kind: type) -> pa.ListArray:
    """Packed ids as lists."""
    ends = np.frombuffer(packed.buffers()[1], np.int32)[packed.offset : packed.offset + len(packed) + 1] if len(packed) else np.zeros(1, np.int32)
    flat = np.frombuffer(packed.buffers()[2], np.uint8)[ends[0] : ends[-1]] if len(packed) and packed.buffers()[2] else np.zeros(0, np.uint8)
    return pa.ListArray.from_arrays(pa.array((ends - ends[0]) // np.dtype(kind).itemsize, pa.int32()), pa.array(np.frombuffer(flat.tobytes(), kind).astype(np.int32)))


def _fallback(text: str, model: Model) -> list[int]:
    """Ids of a character that no edge covers: its own piece, or its bytes."""
    if text in model.single:
        return [model.single[text]]
    return [model.byte_ids[b] for b in text.encode()] if model.byte_ids else [model.unknown]


def spelled(unit: str, scores: dict, model: Model) -> list[int]:
    got: list[int] = []
    for s in merge_path(unit, scores, model.kind):
        got += [scores[s][1]] if s in scores else [x for c in s for x in _fallback(SPACE if c == " " else c, model)]
    return got


def _spell(model: Model):
    """Rows (u, at, packed edges, bitmap) to (u, at, packed ids): segments between open boundaries are kept edges, or single characters."""
    single = np.full(0x110000, -1, np.int32)
    for c, i in model.single.items():
        single[ord(" " if c == SPACE else c)] = i

    def run(batches):
        scores = model.scores()
        for b in batches:
            us = b.column(0).to_pylist()
            size = np.fromiter(map(len, us), np.int64, len(us))
            long = np.flatnonzero(size > BITMAP_CHARS)
            m = np.asarray(b.column(3).fill_null(0)).copy()
            m[long] = 0
            code = np.frombuffer("".join(us).encode("utf-32-le"), np.uint32)
            base = np.concatenate([[0], np.cumsum(size)])[:-1]
            row, cut = np.nonzero((m[:, None] >> np.arange(BITMAP_CHARS + 1)) & 1)
            inside = row[1:] == row[:-1]
            of, i, j = row[:-1][inside], cut[:-1][inside], cut[1:][inside]
            ids = np.where(j - i == 1, single[code[base[of] + i]], -1) if len(of) else np.zeros(0, np.int32)
            wide = np.flatnonzero(j - i > 1)
            e = b.column(2)
            eo = e.offsets.to_numpy()
            v = e.values.to_numpy()[eo[0] : eo[-1]]
            er = np.repeat(np.arange(len(us)), np.diff(eo))
            ei, ej = 63 - (v >> 26 & 63), v >> 20 & 63
            place = np.full(len(us) * 64, -1, np.int64)  # which segment starts at a boundary
            place[of[wide] * 64 + i[wide]] = wide
            seg = place[er * 64 + ei]
            hit = np.flatnonzero((seg >= 0) & (j[seg] == ej) if len(j) else np.zeros(len(seg), bool))
            ids[seg[hit]] = v[hit] & 0xFFFFF
            count = np.ones(len(ids), np.int64)
            odd: dict[int, list[int]] = {}
            for k in np.flatnonzero(ids < 0).tolist():  # characters without a piece
                odd[k] = [x for c in us[of[k]][i[k] : j[k]] for x in _fallback(c, model)]
                count[k] = len(odd[k])
            total = np.bincount(of, count, len(us)).astype(np.int64)
            flat = np.repeat(ids, count)
            if odd:
                starts = np.cumsum(count) - count
                for k, got in odd.items():
                    flat[starts[k] : starts[k] + len(got)] = got
            if len(long):
                parts = np.split(flat, np.cumsum(total)[:-1])
                for k in long.tolist():
                    parts[k] = np.array(spelled(us[k], scores, model), np.int32)
                    total[k] = len(parts[k])
                flat = np.concatenate(parts)
            ends = (np.concatenate([[0], np.cumsum(total)]) * np.dtype(model.id_type).itemsize).astype(np.int32)
            packed = pa.Array.from_buffers(pa.binary(), len(us), [None, pa.py_buffer(ends), pa.py_buffer(flat.astype(model.id_type).tobytes())])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), packed], ["u", "at", "ids"])

    return run


def _dictionary(path: str, block: int, kind: type) -> tuple[pa.Array, pa.ListArray]:
    """(units, their ids) of a block, read from the shared folder by the task that rewrites the block."""
    import pyarrow.parquet as pq
    from pyarrow import fs

    system, root = fs.FileSystem.from_uri(path)
    folder = f"{root}/p={block}"
    if system.get_file_info(folder).type == fs.FileType.NotFound:
        return pa.array([], pa.string()), pa.array([], pa.list_(pa.int32()))
    t = pq.read_table(folder, columns=["u", "ids"], filesystem=system, partitioning=None, use_threads=False, pre_buffer=False)
    one = lambda c, kind: pa.concat_arrays([x.cast(kind) for x in c.chunks]) if c.num_chunks else pa.array([], kind)
    return one(t["u"], pa.string()), listed(one(t["ids"], pa.binary()), kind)


def _rewritten(texts: pa.Array, model: Model, joins: np.ndarray, known: tuple[pa.Array, pa.ListArray], scores: dict, bytes_of: pa.Array | None) -> tuple[pa.Array, pa.Array]:
    """(ids, whether they decode to the text) of each text."""
    names, lists = known
    out, same = [pa.array([], pa.list_(pa.int32()))], [np.zeros(0, bool)]
    for _, data, offsets in slices(texts, model.prefix):
        us, start = units(data, offsets, joins)
        coded = us.dictionary_encode()
        met = pc.index_in(names, value_set=coded.dictionary)  # the hash table is the slice's, which is the smaller one
        at = np.full(len(coded.dictionary), -1, np.int64)
        here = np.flatnonzero(met.is_valid().to_numpy(zero_copy_only=False))
        at[met.drop_null().to_numpy()] = here
        ids_of, gone = lists, at < 0
        if gone.any():  # units that the block's table lacks (a file split otherwise than before): encoded on the spot, exactly
            lost = [spelled(u, scores, model) for u in coded.dictionary.filter(pa.array(gone)).to_pylist()]
            at[gone] = len(lists) + np.arange(len(lost))
            ids_of = pa.concat_arrays([lists, pa.array(lost, pa.list_(pa.int32()))])
        mine = ids_of.take(pa.array(at))  # of the slice's distinct units
        taken = mine.take(coded.indices)
        flat, ends = taken.flatten(), taken.offsets.to_numpy()
        ends = (ends - ends[0]).astype(np.int64) if len(ends) else np.zeros(1, np.int64)
        stops = ends[np.append(np.searchsorted(start, offsets[:-1]), len(start))]
        out.append(pa.ListArray.from_arrays(pa.array(stops, pa.int32()), flat))
        if bytes_of is not None:
            back = bytes_of.take(flat)
            where = np.frombuffer(back.buffers()[1], np.int32)[: len(back) + 1].astype(np.int64) if len(back) else np.zeros(1, np.int64)
            raw = np.frombuffer(back.buffers()[2], np.uint8)[: where[-1]] if len(back) and back.buffers()[2] else np.zeros(0, np.uint8)
            ok = where[stops[1:]] - where[stops[:-1]] == np.diff(offsets)
            if len(raw) != len(data) or not np.array_equal(raw, data):
                ok = np.array([o and np.array_equal(raw[where[a] : where[z]], data[x:y]) for o, a, z, x, y in zip(ok, stops[:-1], stops[1:], offsets[:-1], offsets[1:])], bool)
            same.append(ok)
    return pa.concat_arrays(out), pa.array(np.concatenate(same)) if bytes_of is not None else pa.nulls(len(texts), pa.bool_())


def encode(docs: DataFrame, model: Model, scanned: bool = False, block_bytes: int = BLOCK_BYTES, round_trip: bool = False) -> DataFrame:
    """(doc_id, ids) of every row, with round_trip also round_trip. scanned: docs is a plain scan of files, which need not be written first."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("t"))
    rows = rows if scanned else written(rows)
    size = rows.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    blocks = partitions_for(size, block_bytes)
    spot = F.pmod(F.xxhash64(F.input_file_name(), F.floor(F.input_file_block_start() / SPAN)), F.lit(blocks)).cast("int")
    rows = rows.select("doc_id", "t", spot.alias("p"))
    joins, prefix = model.may_join(), model.prefix

    def emitted(p: int, parts: list[pa.Array]):
        us = pc.unique(pa.concat_arrays(parts))
        for a in range(0, len(us), 1 << 15):
            some = us.slice(a, 1 << 15)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), p), pa.int32()), some], ["p", "u"])

    def find(batches):
        held: list[pa.Array] = []
        at, most = None, 0
        for b in batches:
            for p, a, z in runs_of(np.asarray(b.column(1))):
                if held and (p != at or most > HELD):
                    yield from emitted(at, held)
                    held, most = [], 0
                    pa.default_memory_pool().release_unused()
                at = p
                for _, data, offsets in slices(b.column(0).slice(a, z - a), prefix):
                    held.append(pc.unique(units(data, offsets, joins)[0]))
                    most += held[-1].nbytes
        if held:
            yield from emitted(at, held)

    found = _keyed(map_arrow(rows.select("t", "p"), find, "p int, u string"))
    path = scratch(spark, "units")
    coded = encode_units(found, model).select(F.explode("at").alias("p"), "u", "ids")
    coded.repartition(min(blocks, int(spark.conf.get("spark.sql.shuffle.partitions"))), "p").write.partitionBy("p").option("compression", "zstd").parquet(path)
    bytes_of = model.bytes_of() if round_trip else None

    def rewrite(batches):
        last, known = None, None
        scores, pool = model.scores(), pa.default_memory_pool()
        for b in batches:
            for p, a, z in runs_of(np.asarray(b.column(2))):
                if p != last:
                    known = None
                    pool.release_unused()
                    last, known = p, _dictionary(path, p, model.id_type)
                texts = b.column(1).slice(a, z - a)
                ids, same = _rewritten(texts, model, joins, known, scores, bytes_of)
                if texts.null_count:
                    ids, same = (pc.if_else(texts.is_null(), pa.nulls(len(x), x.type), x) for x in (ids, same))
                pool.release_unused()
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, z - a), ids, *([same] if round_trip else [])], ["doc_id", "ids", *(["round_trip"] if round_trip else [])])

    return map_arrow(rows, rewrite, "doc_id long, ids array<int>" + ", round_trip boolean" * round_trip)


def runs_of(values: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(value, first, end) of runs of one value."""
    edges = np.concatenate([[0], np.flatnonzero(np.diff(values)) + 1, [len(values)]]).tolist() if len(values) else [0]
    return ((int(values[a]), a, z) for a, z in zip(edges[:-1], edges[1:]))


def decode(coded: DataFrame, model: Model, ids: str = "ids") -> DataFrame:
    """The other columns of coded and text: pieces are put together, byte pieces are read as UTF-8 (bytes that are none become U+FFFD) and the model's
    leading space goes. Ids that are no pieces stand for nothing; a null list gives null."""
    from pyspark.sql import types as T

    bytes_of, where, prefix = model.bytes_of(), coded.columns.index(ids), model.prefix
    names = [c for c in coded.columns if c != ids]
    schema = T.StructType([*(f for f in coded.schema.fields if f.name != ids), T.StructField("text", T.StringType())])

    def texts_of(lists: pa.ListArray) -> pa.Array:
        flat = lists.flatten()
        known = pc.and_(pc.greater_equal(flat, 0), pc.less(flat, len(bytes_of)))
        parts = bytes_of.take(pc.if_else(pc.fill_null(known, False), flat, pa.scalar(None, flat.type)))
        at = np.concatenate([[0], np.cumsum(np.asarray(pc.fill_null(pc.binary_length(parts), 0)).astype(np.int64))])
        size = np.asarray(pc.fill_null(pc.list_value_length(lists), 0)).astype(np.int64)
        ends = at[np.concatenate([[0], np.cumsum(size)])].astype(np.int32)
        data = pc.fill_null(parts, b"")
        raw = data.buffers()[2] or pa.py_buffer(b"")
        got = pa.Array.from_buffers(pa.binary(), len(lists), [None, pa.py_buffer(ends), raw])
        try:
            got = got.cast(pa.string())
        except pa.ArrowInvalid:
            got = pa.array([x.decode("utf-8", "replace") for x in got.to_pylist()], pa.string())
        if prefix:
            got = pc.if_else(pc.starts_with(got, " "), pc.utf8_slice_codeunits(got, 1), got)
        return pc.if_else(lists.is_null(), pa.scalar(None, pa.string()), got) if lists.null_count else got

    def run(batches):
        for b in batches:
            texts = [texts_of(b.column(where).slice(a, SLICE_ROWS)) for a in range(0, b.num_rows, SLICE_ROWS)]
            yield pa.RecordBatch.from_arrays([*(b.column(k) for k in range(b.num_columns) if k != where), pa.concat_arrays(texts) if texts else pa.array([], pa.string())], [*names, "text"])

    return map_arrow(coded, run, schema)
