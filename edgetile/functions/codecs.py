"""Block codecs over sorted offsets: raw coordinates, deflated bitmap, gap gamma code. All vectorised; a block is one row."""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import blocks
from ..shipping import ship

ZIP_CELLS = 1 << 27  # the codec `auto` doesn't try zip on wider blocks
ZIP_SEGMENT = 1 << 23
BLOCK = "p bigint, q bigint, chunk bigint, l_p int, l_q int, m bigint, codec string, bits bigint, payload binary, weights binary, lowest double, gr bigint, gc bigint"
MOST_EDGES = 1 << 20  # edges of a block row


def bit_length(x: np.ndarray) -> np.ndarray:
    """Bits of positive integers, exact to 2**62 (floats alone are off next to powers of two)."""
    x = np.asarray(x, np.int64)
    high = x >> 31
    return np.where(high > 0, 31 + np.frexp(high.astype(np.float64))[1], np.frexp((x & 0x7FFFFFFF).astype(np.float64))[1]).astype(np.int64)


def pack_bits(values: np.ndarray, widths: np.ndarray) -> bytes:
    """The lowest widths[i] bits of each value, highest first, one after another."""
    total = int(widths.sum())
    if not total:
        return b""
    item = np.repeat(np.arange(len(values)), widths)
    back = np.repeat(np.cumsum(widths), widths) - np.arange(total) - 1
    return np.packbits(((values[item] >> back) & 1).astype(np.uint8)).tobytes()


def unpack_bits(raw: bytes, widths: np.ndarray) -> np.ndarray:
    total = int(widths.sum())
    bits = np.unpackbits(np.frombuffer(raw, np.uint8), count=total).astype(np.int64)
    item = np.repeat(np.arange(len(widths)), widths)
    back = np.repeat(np.cumsum(widths), widths) - np.arange(total) - 1
    out = np.zeros(len(widths), np.int64)
    np.add.at(out, item, bits << back)
    return out


def gamma_bits(gaps: np.ndarray) -> int:
    return int((2 * bit_length(gaps) - 1).sum())


def encode_gamma(off: np.ndarray) -> tuple[bytes, int]:
    """Gaps from position -1, as one stream of unary lengths and one of remainders: the bits of the gamma code in an order that decodes by whole arrays."""
    gaps = np.diff(off, prepend=-1)
    k = bit_length(gaps) - 1
    ends = np.cumsum(k + 1)
    unary = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    unary[ends - 1] = 1
    head = np.packbits(unary).tobytes()
    return len(head).to_bytes(4, "little") + head + pack_bits(gaps, k), int((2 * k + 1).sum())


def decode_gamma(raw: bytes, m: int) -> np.ndarray:
    n = int.from_bytes(raw[:4], "little")
    ones = np.flatnonzero(np.unpackbits(np.frombuffer(raw[4 : 4 + n], np.uint8)))[:m]
    k = np.diff(ones, prepend=-1) - 1
    return np.cumsum((np.int64(1) << k) + unpack_bits(raw[4 + n :], k)) - 1


def encode_raw(off: np.ndarray, lp: int, lq: int) -> tuple[bytes, int]:
    """Row and column in fixed width."""
    w = max(1, int(bit_length(np.array([max(lp, lq, 2) - 1]))[0]))
    both = np.column_stack([off % lp, off // lp]).ravel()
    return pack_bits(both, np.full(len(both), w)), 2 * len(off) * w


def decode_raw(raw: bytes, m: int, lp: int, lq: int) -> np.ndarray:
    w = max(1, int(bit_length(np.array([max(lp, lq, 2) - 1]))[0]))
    both = unpack_bits(raw, np.full(2 * m, w)).reshape(-1, 2)
    return both[:, 1] * lp + both[:, 0]


def encode_zip(off: np.ndarray, lp: int, lq: int, level: int = 6) -> tuple[bytes, int]:
    """The bitmap of the block, deflated a segment at a time: a wide block costs time, not memory."""
    z, out = zlib.compressobj(level), []
    for a in range(0, lp * lq, ZIP_SEGMENT):
        i, j = np.searchsorted(off, [a, a + ZIP_SEGMENT])
        cells = np.zeros(min(ZIP_SEGMENT, lp * lq - a), np.uint8)
        cells[off[i:j] - a] = 1
        out.append(z.compress(np.packbits(cells).tobytes()))
    raw = b"".join([*out, z.flush()])
    return raw, 8 * len(raw)


def decode_zip(raw: bytes, lp: int, lq: int) -> np.ndarray:
    z, out, at = zlib.decompressobj(), [np.zeros(0, np.int64)], 0
    while at < lp * lq:
        bits = z.decompress(raw, ZIP_SEGMENT // 8)
        raw = z.unconsumed_tail
        if not bits:
            break
        out.append(at + np.flatnonzero(np.unpackbits(np.frombuffer(bits, np.uint8))))
        at += 8 * len(bits)
    return np.concatenate(out)


def encode_one(off: np.ndarray, lp: int, lq: int, codec: str, level: int = 6) -> tuple[str, bytes, int]:
    if codec == "auto":
        names = ["raw", "gamma"] + (["zip"] if lp * lq <= ZIP_CELLS else [])
        return min((encode_one(off, lp, lq, c, level) for c in names), key=lambda x: (len(x[1]), x[0]))
    raw, bits = {"raw": lambda: encode_raw(off, lp, lq), "zip": lambda: encode_zip(off, lp, lq, level), "gamma": lambda: encode_gamma(off)}[codec]()
    return codec, raw, bits


def decode_one(codec: str, raw: bytes, m: int, lp: int, lq: int) -> np.ndarray:
    if codec == "gamma":
        return decode_gamma(raw, m)
    return decode_raw(raw, m, lp, lq) if codec == "raw" else decode_zip(raw, lp, lq)


WINDOW_BITS = 57  # widest field that an 8-byte window holds at any bit offset


def _fields(raw: np.ndarray, start: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """The field of widths[i] bits at bit start[i] of raw, for all i at once."""
    padded = np.concatenate([raw, np.zeros(8, np.uint8)])
    first = start >> 3
    window = np.zeros(len(start), np.uint64)
    for k in range(8):
        window = (window << np.uint64(8)) | padded[first + k]
    w = widths.astype(np.uint64)
    shifted = window << (start & 7).astype(np.uint64)
    return np.where(w > 0, shifted >> ((np.uint64(64) - w) & np.uint64(63)), 0).astype(np.int64)


def slices(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Positions of several ranges, one after another."""
    stop = np.cumsum(size)
    return np.arange(int(stop[-1]) if len(stop) else 0) - np.repeat(stop - size, size) + np.repeat(start, size)


def _gamma_many(data: np.ndarray, start: np.ndarray, size: np.ndarray, m: np.ndarray) -> np.ndarray | None:
    head = (data[start[:, None] + np.arange(4)].astype(np.int64) << np.array([0, 8, 16, 24])).sum(axis=1)
    unary = data[slices(start + 4, head)]
    base = 8 * (np.cumsum(head) - head)
    ones = np.flatnonzero(np.unpackbits(unary)).astype(np.int64)
    first = np.cumsum(m) - m
    before = np.concatenate([[-1], ones[:-1]])
    before[first] = base - 1
    k = ones - before - 1
    if len(k) and k.max() > WINDOW_BITS:
        return None
    rest = np.cumsum(k) - k
    rest_size = size - 4 - head
    rest += np.repeat(8 * (np.cumsum(rest_size) - rest_size) - rest[first], m)
    gaps = (np.int64(1) << k) + _fields(data[slices(start + 4 + head, rest_size)], rest, k)
    total = np.cumsum(gaps)
    return total - np.repeat(total[first] - gaps[first], m) - 1


def _raw_many(data: np.ndarray, start: np.ndarray, m: np.ndarray, lp: np.ndarray, lq: np.ndarray) -> np.ndarray:
    w = np.maximum(1, bit_length(np.maximum(np.maximum(lp, lq), 2) - 1))
    wide = np.repeat(w, m)
    at = 8 * np.repeat(start, m) + 2 * wide * (np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m))
    return _fields(data, at + wide, wide) * np.repeat(lp, m) + _fields(data, at, wide)


def decode_many(codec: pa.Array, payload: pa.Array, m: np.ndarray, lp: np.ndarray, lq: np.ndarray) -> np.ndarray:
    """Offsets of several blocks, one after another. A batch of one codec, gamma or raw, is decoded by whole arrays."""
    m, lp, lq = (np.asarray(x, np.int64) for x in (m, lp, lq))
    names = pc.unique(codec).to_pylist()
    if names in (["gamma"], ["raw"]) and (m > 0).all():
        ends = np.frombuffer(payload.buffers()[1], np.int32)[payload.offset : payload.offset + len(payload) + 1].astype(np.int64)
        data = np.frombuffer(payload.buffers()[2], np.uint8)[ends[0] : ends[-1]]
        start = ends[:-1] - ends[0]
        off = _gamma_many(data, start, np.diff(ends), m) if names == ["gamma"] else _raw_many(data, start, m, lp, lq)
        if off is not None:
            return off
    parts = [decode_one(c, x, int(k), int(a), int(b)) for c, x, k, a, b in zip(codec.to_pylist(), payload.to_pylist(), m, lp, lq)]
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


def weights_many(weights: pa.Array, m: np.ndarray) -> np.ndarray:
    """Weights of the edges of several blocks; a null stands for ones."""
    if weights.null_count == len(weights):
        return np.ones(int(m.sum()))
    return np.concatenate([np.ones(int(k)) if w is None else unpack_weights(w) for w, k in zip(weights.to_pylist(), m)] or [np.zeros(0)])


def pack_weights(w: np.ndarray) -> bytes | None:
    """None for ones only; whole numbers as deflated integers, others as deflated doubles; the first byte tells which."""
    if (w == 1).all():
        return None
    whole = (w == np.floor(w)).all() and np.abs(w).max() < 1 << 31
    return (b"i" + zlib.compress(w.astype("<i4").tobytes(), 6)) if whole else (b"d" + zlib.compress(w.astype("<f8").tobytes(), 6))


def unpack_weights(raw: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(raw[1:]), "<i4" if raw[:1] == b"i" else "<f8").astype(np.float64)


def edges_of(b: pa.RecordBatch, width: int, width_dst: int, most: int = 1 << 22) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(src, dst, weight) of block rows p, q, l_p, l_q, m, codec, payload, weights, about `most` edges at a time."""
    p, q, lp, lq, m = (np.asarray(b.column(k)).astype(np.int64) for k in range(5))
    part = np.cumsum(m) // most
    for a, z in zip(*(lambda e: (e[:-1], e[1:]))(np.concatenate([[0], np.flatnonzero(np.diff(part)) + 1, [len(m)]]) if len(m) else np.zeros(1, np.int64))):
        n = m[a:z]
        off = decode_many(b.column(5).slice(a, z - a), b.column(6).slice(a, z - a), n, lp[a:z], lq[a:z])
        tall = np.repeat(lp[a:z], n)
        yield np.repeat(p[a:z] * width, n) + off % tall, np.repeat(q[a:z] * width_dst, n) + off // tall, weights_many(b.column(7).slice(a, z - a), n)


def encode(tiles: DataFrame, codec: str, level: int = 6, most: int = MOST_EDGES, spread: bool = True) -> DataFrame:
    """Tiles with gr, gc (and chunk, else 0) to block rows: one shuffle, in ranges of (grid, block) so that a grid takes as many tasks as it has data for
    (spread=False: a task a grid); edges are sorted within, then blocks cut from the sorted run, the open block being carried from one Arrow batch
    to the next. A block of more than `most` edges becomes several rows with chunks of their own."""
    ship(tiles.sparkSession)
    if "chunk" not in tiles.columns:
        tiles = tiles.withColumn("chunk", F.lit(0).cast("long"))
    keys = ["gr", "gc", "p", "q", "chunk"]
    runs = tiles.select(*keys, "off", "l_p", "l_q", "weight")
    runs = (runs.repartitionByRange(*keys) if spread else runs.repartition("gr", "gc")).sortWithinPartitions(*keys, "off")
    return runs.mapInArrow(cutter(lambda b: [c.to_numpy(zero_copy_only=False) for c in b.columns], codec, level, most), BLOCK)


def encode_edges(edges: DataFrame, n: int, width: int, width_dst: int, rows_per_grid: int, cols_per_grid: int, codec: str, level: int = 6, most: int = MOST_EDGES, tasks: int | None = None) -> DataFrame:
    """As encode() of the tiles of edges (dense ids below n), but an edge is shuffled and sorted as two numbers: its weight, and the number of its cell
    in the order of grids, blocks and offsets. Where cells outnumber 63 bits, encode() takes the tiles. tasks: left to Spark unless given."""
    k, kd = -(-n // width), -(-n // width_dst)
    grids, low = -(-kd // cols_per_grid), (width * width_dst - 1).bit_length()
    p, q = F.floor(F.col("src") / width), F.floor(F.col("dst") / width_dst)
    gr, gc = F.floor(p / rows_per_grid).cast("long"), F.floor(q / cols_per_grid).cast("long")
    if low + (-(-k // rows_per_grid) * grids * rows_per_grid * cols_per_grid).bit_length() > 63:
        place = {"gr": F.floor(F.col("p") / rows_per_grid).cast("long"), "gc": F.floor(F.col("q") / cols_per_grid).cast("long")}
        return encode(blocks.tile(edges, n, width, n, width_dst).withColumns(place), codec, level, most)
    ship(edges.sparkSession)
    block = ((gr * grids + gc) * rows_per_grid + F.pmod(p, F.lit(rows_per_grid))) * cols_per_grid + F.pmod(q, F.lit(cols_per_grid))
    off = F.pmod("dst", F.lit(width_dst)) * F.least(F.lit(width), F.lit(n) - p * width) + F.pmod("src", F.lit(width))
    cells = edges.select(F.shiftleft(block.cast("long"), low).bitwiseOR(off.cast("long")).alias("cell"), "weight")
    runs = cells.repartitionByRange(*([tasks] if tasks else []), F.shiftright("cell", low)).sortWithinPartitions("cell")

    def columns(b: pa.RecordBatch) -> list[np.ndarray]:
        cell, weight = (c.to_numpy(zero_copy_only=False) for c in b.columns)
        at, item = np.unique(cell >> low, return_inverse=True)
        rest, q = np.divmod(at, cols_per_grid)
        rest, p = np.divmod(rest, rows_per_grid)
        gr, gc = np.divmod(rest, grids)
        p, q = p + gr * rows_per_grid, q + gc * cols_per_grid
        gr, gc, p, q, lp, lq = (x[item] for x in (gr, gc, p, q, np.minimum(width, n - p * width), np.minimum(width_dst, n - q * width_dst)))
        return [gr, gc, p, q, np.zeros(len(cell), np.int64), cell & ((1 << low) - 1), lp, lq, weight]

    return runs.mapInArrow(cutter(columns, codec, level, most), BLOCK)


def cutter(columns: Callable[[pa.RecordBatch], list[np.ndarray]], codec: str, level: int, most: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Cuts a sorted run of edges into block rows; columns: gr, gc, p, q, chunk, off, l_p, l_q and weight of a batch."""

    def cut(batches: Iterator[pa.RecordBatch]):
        held: list[list[np.ndarray]] = []  # pieces of the open block
        count, key, again = 0, None, 0  # edges held, and how many rows of the open block are out

        def rows(parts: list[np.ndarray], final: bool):
            """Rows of the blocks in parts that are complete, and the rest."""
            nonlocal key, again
            gr, gc, p, q, ch, off, lp, lq, w = parts
            same = np.logical_and.reduce([np.diff(x) == 0 for x in (gr, gc, p, q, ch)])
            starts = np.concatenate([[0], np.flatnonzero(~same) + 1])
            stops = np.append(starts[1:], len(p))
            out: list[list] = [[] for _ in range(13)]
            for k, (a, z) in enumerate(zip(starts.tolist(), stops.tolist())):
                mine = tuple(int(x[a]) for x in (gr, gc, p, q, ch))
                if mine != key:
                    key, again = mine, 0
                last = k == len(starts) - 1
                if last and not final and z - a <= most:
                    break
                for c in range(a, z, most):
                    if last and not final and z - c <= most:
                        break
                    y = min(z, c + most)
                    name, raw, bits = encode_one(off[c:y], int(lp[a]), int(lq[a]), codec, level)
                    row = (*mine[2:4], mine[4] + again, int(lp[a]), int(lq[a]), y - c, name, bits, raw, pack_weights(w[c:y]), float(w[c:y].min()), *mine[:2])
                    for column, value in zip(out, row):
                        column.append(value)
                    again += 1
                    a = y
            kinds = [pa.int64()] * 3 + [pa.int32()] * 2 + [pa.int64(), pa.string(), pa.int64(), pa.binary(), pa.binary(), pa.float64(), pa.int64(), pa.int64()]
            names = [x.split()[0] for x in BLOCK.split(", ")]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names), None if final else [x[a:] for x in parts]

        for b in batches:
            if not b.num_rows:
                continue
            held.append(columns(b))
            count += b.num_rows
            if count <= most and all(x[k][0] == x[k][-1] == held[0][k][0] for x in (held[-1],) for k in range(5)):
                continue
            batch, rest = rows([np.concatenate(x) for x in zip(*held)], False)
            held, count = [rest], len(rest[0])
            if batch.num_rows:
                yield batch
        if held:
            yield rows([np.concatenate(x) for x in zip(*held)], True)[0]

    return cut


def decode(blocks: DataFrame, width: int, width_dst: int | None = None, only: tuple[str, list[int]] | None = None) -> DataFrame:
    """Block rows to edges (src, dst, weight). only: (kind of query, its nodes): edges without the ends that it needs never leave the decoder."""
    ship(blocks.sparkSession)
    wd = width_dst or width
    nodes = np.array(sorted(only[1]), np.int64) if only else None
    tests = {"out": lambda s, d: np.isin(s, nodes), "in": lambda s, d: np.isin(d, nodes), "both": lambda s, d: np.isin(s, nodes) | np.isin(d, nodes), "induced": lambda s, d: np.isin(s, nodes) & np.isin(d, nodes)}
    near = tests.get("both" if only and only[0] == "literal" else only[0]) if only else None

    def run(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            for found in edges_of(b, width, wd):
                if only:
                    keep = near(found[0], found[1])
                    found = tuple(x[keep] for x in found)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["src", "dst", "weight"])

    return blocks.select("p", "q", "l_p", "l_q", "m", "codec", "payload", "weights").mapInArrow(run, "src bigint, dst bigint, weight double")
