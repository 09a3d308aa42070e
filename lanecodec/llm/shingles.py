"""Shingle sets of whole texts as sorted arrays of 64-bit fingerprints, computed for many texts at once.

A text costs about 30 bytes of NumPy arrays a byte while it is worked on, so a text of 100 MB needs a worker of some 3 GB.
"""

from __future__ import annotations

from hashlib import blake2b

import numpy as np

_U = np.uint64
_CHUNK = 1 << 20
#: Words of more bytes are hashed one by one.
_LONG_WORD = 256
#: Low bytes of a 64-bit word, by their number.
_LOW = np.array([(1 << (8 * i)) - 1 for i in range(9)], _U)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every bit."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
        return x ^ (x >> _U(31))


def word_fingerprints(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(fingerprint, start) of each word of ASCII-lower-cased bytes; a fingerprint depends on the word's bytes alone.

    The bytes go in by eights, each through a mixer that isn't linear; very long words go through BLAKE2.
    """
    raw = np.zeros(len(data) + 8, np.uint8)
    raw[: len(data)] = np.frombuffer(data, np.uint8)
    raw += ((raw >= 65) & (raw <= 90)).astype(np.uint8) * np.uint8(32)
    body = raw[: len(data)]
    solid = ~((body == 32) | ((body >= 9) & (body <= 13)))
    edge = np.diff(solid.astype(np.int8), prepend=np.int8(0), append=np.int8(0))
    start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    size = end - start
    eight = np.ndarray((len(data) + 1,), "<u8", raw.data, strides=(1,))  # the eight bytes from every place on
    with np.errstate(over="ignore"):
        out = mix((eight[start] & _LOW[np.minimum(size, 8)]) ^ (size.astype(_U) * _U(0xD6E8FEB86659FD93)))
        rest, at = np.flatnonzero((size > 8) & (size <= _LONG_WORD)), 8
        while len(rest):
            piece = eight[start[rest] + at] & _LOW[np.minimum(size[rest] - at, 8)]
            out[rest] = mix(out[rest] * _U(0x9E3779B97F4A7C15) ^ piece)
            at += 8
            rest = rest[size[rest] > at]
    for i in np.flatnonzero(size > _LONG_WORD):
        out[i] = int.from_bytes(blake2b(body[start[i] : end[i]].tobytes(), digest_size=8).digest(), "little")
    return out, start


def _shingle_chunk(texts: list[bytes], k: int) -> list[np.ndarray]:
    hashes, start = word_fingerprints(b" ".join(texts))
    ends = np.cumsum([len(t) + 1 for t in texts])
    last = np.searchsorted(start, ends, "left")
    first = np.concatenate([[0], last[:-1]])
    with np.errstate(over="ignore"):
        weight = [_U(pow(0xA0761D6478BD642F, i + 1, 2**64) | 1) for i in range(k)]
        whole = max(0, len(hashes) - k + 1)
        rows = np.zeros(whole, _U)
        for i in range(k):
            rows += hashes[i : i + whole] * weight[i]
        rows = mix(rows)
        out = []
        for a, b in zip(first.tolist(), last.tolist()):
            if b - a >= k:
                s = np.sort(rows[a : b - k + 1])
                out.append(s[np.concatenate([[True], s[1:] != s[:-1]])])
            elif b > a:
                short = sum((hashes[a + i] * weight[i] for i in range(b - a)), _U(b - a) * _U(0xE7037ED1A0B428DB))
                out.append(mix(np.array([short], _U)))
            else:
                out.append(np.zeros(0, _U))
    return out


def shingle_sets(texts: list[bytes | None], k: int = 3) -> list[np.ndarray]:
    """Sorted distinct fingerprints of the k-word shingles of each text; a shorter text is one shingle, an empty one has none."""
    out: list[np.ndarray] = []
    chunk: list[bytes] = []
    size = 0
    for t in texts:
        t = t or b""
        if chunk and size + len(t) > _CHUNK:
            out += _shingle_chunk(chunk, k)
            chunk, size = [], 0
        chunk.append(t)
        size += len(t) + 1
    return out + (_shingle_chunk(chunk, k) if chunk else [])


def set_fingerprint(s: np.ndarray) -> int:
    """One signed 64-bit number for a whole set."""
    return set_name(s)[0]


def set_name(s: np.ndarray) -> tuple[int, int]:
    """Two independent signed 64-bit numbers for a whole set; sets of one name count as equal."""
    with np.errstate(over="ignore"):
        first = mix(s + _U(0x2545F4914F6CDD1D)).sum(dtype=_U) + _U(len(s)) * _U(0x9FB21C651E98DF25)
        second = mix(mix(s ^ _U(0x5851F42D4C957F2D)) + _U(0x14057B7EF767814F)).sum(dtype=_U) ^ _U(len(s))
        a, b = mix(np.array([first, second], _U)).view(np.int64)
        return int(a), int(b)
