import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from edgetile.functions import codecs as c


def interleaved_gamma(off):
    """Reference bit string: unary length, then the number, gap after gap."""
    out = ""
    for gap in np.diff(off, prepend=-1):
        b = bin(int(gap))[2:]
        out += "0" * (len(b) - 1) + b
    return out


def test_worked_matrix():
    off = np.array([0, 1, 5, 8])
    assert np.diff(off, prepend=-1).tolist() == [1, 1, 4, 3]
    raw, bits = c.encode_gamma(off)
    assert bits == 10 == len(interleaved_gamma(off))
    cells = np.zeros(9, int)
    cells[off] = 1
    assert "".join(map(str, cells)) == "110001001"
    assert c.encode_raw(off, 3, 3)[1] == 16
    assert c.decode_gamma(raw, 4).tolist() == off.tolist()


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 40), st.integers(1, 40), st.randoms())
def test_roundtrip(lp, lq, rnd):
    off = np.array(sorted(rnd.sample(range(lp * lq), rnd.randint(1, lp * lq))))
    for name in ("raw", "zip", "gamma", "auto"):
        kind, raw, bits = c.encode_one(off, lp, lq, name)
        assert c.decode_one(kind, raw, len(off), lp, lq).tolist() == off.tolist()
        if kind == "gamma":
            assert bits == len(interleaved_gamma(off)) == c.gamma_bits(np.diff(off, prepend=-1))


@pytest.mark.parametrize("k", [1, 8, 29, 31, 32, 39, 52])
def test_gaps_at_powers_of_two(k):
    off = np.array([2**k - 2, 2**k - 1, 2**k, 2 ** (k + 1)]) if k > 1 else np.array([0, 1, 2, 4])
    raw, _ = c.encode_gamma(off)
    assert c.decode_gamma(raw, len(off)).tolist() == off.tolist()
    assert c.bit_length(np.array([2**k - 1, 2**k])).tolist() == [k, k + 1]


def test_zip_of_a_wide_block():
    off = np.array([0, 5, c.ZIP_SEGMENT - 1, c.ZIP_SEGMENT, (1 << 28) - 1])
    raw, bits = c.encode_zip(off, 1 << 14, 1 << 14)
    assert c.decode_zip(raw, 1 << 14, 1 << 14).tolist() == off.tolist() and bits == 8 * len(raw)


def test_batches_decode_as_blocks_do():
    r = np.random.default_rng(3)
    for name in ("gamma", "raw", "zip"):
        blocks = []
        for lp, lq in ((1, 1), (1, 9), (64, 64), (7, 300), (1 << 20, 1 << 20)) if name != "zip" else ((1, 1), (64, 64), (7, 300)):
            for m in (1, 2, 50, 400):
                blocks.append((np.unique(r.integers(0, lp * lq, m)), lp, lq))
        blocks = [blocks[k] for k in r.permutation(len(blocks))]
        coded = [c.encode_one(o, lp, lq, name) for o, lp, lq in blocks]
        pad = [("gamma", b"\x00\x00\x00\x00", 0)] if name == "gamma" else []
        payload = pa.array([x[1] for x in pad + coded], pa.binary()).slice(len(pad))
        kind = pa.array([x[0] for x in coded])
        got = c.decode_many(kind, payload, [len(o) for o, _, _ in blocks], [b[1] for b in blocks], [b[2] for b in blocks])
        assert got.tolist() == np.concatenate([o for o, _, _ in blocks]).tolist()
    assert c.decode_many(pa.array([], pa.string()), pa.array([], pa.binary()), [], [], []).tolist() == []


def test_weights_round_trip():
    for w in ([1.0, 1.0], [3.0, -2.0], [0.5, 7.0], [float(1 << 40)]):
        raw = c.pack_weights(np.array(w))
        assert raw is None if set(w) == {1.0} else c.unpack_weights(raw).tolist() == w
