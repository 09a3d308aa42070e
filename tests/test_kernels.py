import random

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from lanecodec import kernels as K
from lanecodec.codec import NAMES, TRANSFORMS, Codec
from lanecodec.luts import ZERO, len_lut, perm_lut
from lanecodec.operators.chunkstore import CHUNK_SCHEMA, decode_chunk, encode_chunk, sum_chunk

BOUNDARY = [0, 1, 2, 3, 7, 8, 100, 127, 128, 255, 256, 65535, 65536, 2**24 - 1, 2**24, 2**31 - 1, 2**31, 2**32 - 1]
CODECS = [
    Codec(name, k=k, mask_batch=b, width=w)
    for name in ("plain", "fixed_bytes", "bit_pack", "byte_trim", "lane_byte_trim", "elias_gamma", "shared_gamma", "shared_gamma0")
    for k in (1, 2, 3, 4, 8, 16)
    for b in (0, 1, 2, 4, 8)
    for w in (32, 64)
    if not ("gamma" in name and b)
]


def sample(codec: Codec, n: int, seed: int = 0) -> np.ndarray:
    rng = np.random.default_rng([seed, n])
    x = rng.integers(0, 2**62, n) >> rng.integers(62 - min(codec.width, 62), 62, n)
    x[: len(BOUNDARY)] = BOUNDARY[:n]
    return np.maximum(x, 1) if codec.name == "elias_gamma" else x


@pytest.mark.parametrize("codec", CODECS, ids=str)
def test_both_engines_write_the_same_and_read_back(codec):
    for n in (0, 1, 3, 4, 5, 15, 16, 17, 63, 64, 257):
        x = sample(codec, n)
        payload = K.encode(x, codec)
        assert payload == K.encode_scalar(x.tolist(), codec)
        assert np.array_equal(K.decode(payload, n, codec), x)
        assert K.decode_scalar(payload, n, codec) == x.tolist()


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 2**32 - 1) | st.integers(0, 3), max_size=80), st.sampled_from([1, 2, 4, 8]))
def test_lengths(values, k):
    x = np.array(values, np.int64)
    full = np.append(x, np.zeros(-len(x) % k, np.int64))
    bits = lambda name, v, **o: K.code_bits(v, Codec(name, k=k, **o))
    assert bits("lane_byte_trim", full) == K.code_bits(full, Codec("byte_trim"))
    blocks = full.reshape(-1, k)
    tops = [int(b.max()) for b in blocks]
    assert bits("shared_gamma", x) == (k + 1) * sum(t.bit_length() or 1 for t in tops)
    assert bits("shared_gamma0", x) - bits("shared_gamma", x) == sum(1 if t else -k for t in tops)
    assert bits("shared_gamma", np.sort(full)) <= bits("shared_gamma", full)
    positive = x[x > 0]
    assert K.code_bits(positive, Codec("shared_gamma", k=1)) == K.code_bits(positive, Codec("elias_gamma")) + len(positive)
    for name in ("lane_byte_trim", "shared_gamma", "shared_gamma0"):
        codec = Codec(name, k=k)
        payload = K.encode(x, codec)
        assert 8 * len(payload) >= bits(name, x)
        if len(x):
            assert 8 * len(payload) <= bits(name, x) + 32 * k + 16
        assert np.array_equal(K.decode(payload, len(x), codec), x)


def test_code_length_never_falls_with_the_value():
    for codec in (Codec("byte_trim"), Codec("elias_gamma"), Codec("shared_gamma"), Codec("shared_gamma0"), Codec("lane_byte_trim")):
        lengths = [K.code_bits(np.array([v], np.int64), codec) for v in BOUNDARY[1:]]
        assert lengths == sorted(lengths)


def test_worked_values():
    one = np.array([100], np.int64)
    assert K.code_bits(one, Codec("byte_trim")) == 10 and K.code_bits(one, Codec("elias_gamma")) == 13
    assert [K.code_bits(np.array([v], np.int64), Codec("byte_trim")) for v in (1, 256, 65536, 2**24)] == [10, 18, 26, 34]
    assert K.encode(one, Codec("elias_gamma")) == bytes([0b00000011, 0b00100000])
    block = np.array([0x1234, 0, 0xABCDEF, 0x56], np.int64)  # dropped bytes 2, 3, 1, 3
    assert K.encode(block, Codec("lane_byte_trim")) == bytes.fromhex("B7 1234 00 ABCDEF 56")
    assert K.encode(np.array([100, 0, 65535, 16777216], np.int64), Codec("lane_byte_trim")) == bytes.fromhex("F8 64 00 FFFF 01000000")
    for pair in ((7, 1), (7, 6)):
        x = np.array(pair, np.int64)
        assert K.code_bits(x, Codec("shared_gamma", k=2)) == 9 and K.code_bits(x, Codec("shared_gamma0", k=2)) == 10
    assert [K.code_bits(np.array(p, np.int64), Codec("elias_gamma")) for p in ((7, 1), (7, 6))] == [6, 10]
    words = K.encode(np.array([7, 1], np.int64), Codec("shared_gamma", k=2))
    assert words == bytes.fromhex("E0000000 20000000") + bytes([0b00000100])  # lanes 111 and 001; 001 read backward
    assert K.code_bits(np.zeros(4, np.int64), Codec("shared_gamma0")) == 1 and K.code_bits(np.array([0, 1, 1, 0]), Codec("shared_gamma")) == 5


def test_permutations_of_one_mask():
    assert perm_lut(4, 32, "pack")[0xB7].tolist() == [2, 3, 7, 9, 10, 11, 15] + [ZERO] * 9
    assert perm_lut(4, 32, "unpack")[0xB7].tolist() == [ZERO, ZERO, 0, 1, ZERO, ZERO, ZERO, 2, ZERO, 3, 4, 5, ZERO, ZERO, ZERO, 6]
    assert len_lut(4)[0xB7] == 7 and len_lut(4).min() == 4 and len_lut(4).max() == 16
    with pytest.raises(ValueError):
        perm_lut(16)


def test_transforms_restore():
    x = np.array([5, 5, 9, 3, 2**32 - 1, 0], np.int64)
    for kind in ("none", "plus_one", "zigzag_gap"):
        y, base = K.transform(x, kind)
        assert np.array_equal(K.restore(y, kind, base), x) and (y >= 0).all()
    y, base = K.transform(np.sort(x), "gap")
    assert np.array_equal(K.restore(y, "gap", base), np.sort(x))
    with pytest.raises(ValueError):
        K.transform(x, "gap")


def test_largest_value_plus_one_needs_33_bits():
    x = np.array([2**32 - 1, 0, 2**32 - 1], np.int64) + 1
    payload = K.encode(x, Codec("elias_gamma"))
    assert K.code_bits(x, Codec("elias_gamma")) == 65 + 1 + 65
    assert np.array_equal(K.decode(payload, 3, Codec("elias_gamma")), x)


def test_damage_is_an_error():
    x = sample(Codec("shared_gamma"), 100)
    for codec in (Codec("lane_byte_trim"), Codec("lane_byte_trim", mask_batch=2), Codec("shared_gamma"), Codec("shared_gamma0"), Codec("elias_gamma")):
        payload = K.encode(np.maximum(x, 1), codec)
        with pytest.raises(ValueError):
            K.decode(payload[: len(payload) // 2], 100, codec)


def test_codec_values_are_checked():
    for bad in ({"name": "huffman"}, {"name": "plain", "k": 0}, {"name": "plain", "width": 16}, {"name": "elias_gamma", "transform": "zigzag_gap"}, {"name": "plain", "transform": "x"}):
        with pytest.raises(ValueError):
            Codec(**bad)
    assert Codec.parse("shared_gamma(k=8, transform=gap)") == Codec("shared_gamma", k=8, transform="gap")
    assert Codec.parse("plain") == Codec("plain")


EDGES = [0, 1, 2, 255, 256, 2**31 - 1, 2**31, 2**32 - 2, 2**32 - 1]
WIDE = [2**32, 2**33 + 5, 2**53 - 1, 2**53 + 1, 2**62, 2**63 - 2, 2**63 - 1]


@pytest.mark.parametrize("name", NAMES)
@pytest.mark.parametrize("kind", TRANSFORMS)
@pytest.mark.parametrize("width", (32, 64))
def test_both_engines_keep_the_whole_domain(name, kind, width):
    if name == "elias_gamma" and kind not in ("none", "plus_one"):
        return
    rng = random.Random(1)
    values = EDGES + (WIDE if width == 64 else [])
    for batch in (0, 1, 4):
        for k in (1, 2, 4, 8):
            codec = Codec(name, k=k, width=width, mask_batch=batch, transform=kind)
            for picked in (values, values[::-1], rng.choices(values, k=67), [values[-1]] * 5, values[-1:], []):
                picked = sorted(picked) if kind == "gap" else [v for v in picked if v] if name == "elias_gamma" and kind == "none" else picked
                x = np.array(picked, np.int64)
                rows = [encode_chunk("s", 0, 0, x, None, codec, e) for e in ("vector", "scalar")]
                assert rows[0] == rows[1]
                row = dict(zip([f.split()[0] for f in CHUNK_SCHEMA.split(", ")], rows[0]))
                for engine in ("vector", "scalar"):
                    assert decode_chunk(row, engine)[0].tolist() == picked
                    assert sum_chunk(row, engine) == (len(picked), sum(picked))


def test_unknown_engines_are_errors():
    row = dict(zip([f.split()[0] for f in CHUNK_SCHEMA.split(", ")], encode_chunk("s", 0, 0, np.arange(5), None, Codec("plain"))))
    for engine in ("catalyst", "nonsense"):
        with pytest.raises(ValueError):
            decode_chunk(row, engine)
        with pytest.raises(ValueError):
            encode_chunk("s", 0, 0, np.arange(5), None, Codec("plain"), engine)
