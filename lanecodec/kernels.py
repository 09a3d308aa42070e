"""Chunk payloads by NumPy ("vector") and by one value at a time ("scalar"); both give the same bytes.

Byte codes: the masks of mask_batch blocks (all blocks for 0), most significant bits first, then the kept bytes of these blocks.
Gamma codes with shared prefixes: 32-bit big-endian words, lane by lane within each word group, hold the values' low bits, a
block at the same bit address in every lane; the prefix bits stand at the end of the payload and are read backward.
Tail blocks are filled up with zeros, for which code_bits pays. Transformed values are unsigned and may need one or two bits
more than the values; ``fitted`` gives the codec that carries them.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np

from .codec import Codec
from .luts import LARGEST, ZERO, field_bits, len_lut, perm_lut

_U = np.uint64


def bit_lengths(x: np.ndarray) -> np.ndarray:
    """Effective bits of non-negative integers, 0 for 0: the exponent where doubles are exact, integer steps beyond; no logarithms."""
    if not x.size or int(x.max()) < 1 << 53:
        return np.frexp(x.astype(np.float64))[1].astype(np.int64)
    x = x.astype(_U)
    out = np.zeros(x.shape, np.int64)
    for step in (32, 16, 8, 4, 2, 1):
        big = (x >> _U(step)) > 0
        out += big * step
        x = np.where(big, x >> _U(step), x)
    return out + (x > 0)


def byte_lengths(x: np.ndarray) -> np.ndarray:
    """Effective bytes, at least one."""
    out = np.ones(x.shape, np.int64)
    top = int(x.max()) if x.size else 0
    for size in range(1, 8):
        if top >> (8 * size):
            out += x >= 1 << (8 * size)
    return out


def _blocks(x: np.ndarray, k: int) -> np.ndarray:
    """(blocks, k), the last block filled up with zeros."""
    n = -(-len(x) // k)
    if n * k == len(x):
        return x.reshape(n, k)
    out = np.zeros(n * k, x.dtype)
    out[: len(x)] = x
    return out.reshape(n, k)


# ---------------------------------------------------------------- transforms


def transform(x: np.ndarray, kind: str) -> tuple[np.ndarray, int]:
    """(transformed values as unsigned 64-bit integers, base). Gaps start with 0 after the base."""
    u = x.astype(np.int64, copy=False).view(_U)
    if kind == "none" or not len(x):
        return u, 0
    if kind == "plus_one":
        return u + _U(1), 0
    gap = np.diff(x, prepend=x[:1])
    if kind == "gap":
        if (gap < 0).any():
            raise ValueError("gaps need ascending values; use zigzag_gap")
        return gap.view(_U), int(x[0])
    return (gap.view(_U) << _U(1)) ^ (gap >> 63).view(_U), int(x[0])


def restore(x: np.ndarray, kind: str, base: int) -> np.ndarray:
    if kind == "none" or not len(x):
        return x
    u = x.view(_U)
    if kind == "plus_one":
        return (u - _U(1)).view(np.int64)
    if kind == "zigzag_gap":
        x = ((u >> _U(1)) ^ (_U(0) - (u & _U(1)))).view(np.int64)
    return np.cumsum(x) + base


def fitted(x: np.ndarray, codec: Codec) -> Codec:
    """The codec, with 64-bit words if some transformed value has more bits than its words."""
    return replace(codec, width=64) if codec.width == 32 and len(x) and int(x.max()) >> 32 else codec


# ---------------------------------------------------------------- bit fields in words


def _put(words: np.ndarray, x: np.ndarray, bits: np.ndarray, at: np.ndarray) -> None:
    """OR each row's low ``bits`` bits, at most 32, into bit ``at`` of every lane. Rows without bits are left out."""
    used = np.flatnonzero(bits > 0)
    if len(used):
        x, bits, at = x[used], bits[used], at[used]
        moved = x << (64 - (at & 31) - bits).astype(_U)[:, None]
        word = at >> 5
        first = np.flatnonzero(np.diff(word, prepend=-1))
        words[word[first]] |= np.bitwise_or.reduceat(moved >> _U(32), first, axis=0)
        words[word[first] + 1] |= np.bitwise_or.reduceat(moved & _U(0xFFFFFFFF), first, axis=0)


def _pack_words(x: np.ndarray, bits: np.ndarray, at: np.ndarray, total: int) -> np.ndarray:
    """(words, lanes): each row's low ``bits`` bits at bit ``at`` of every lane; more than 32 go in as two fields."""
    words = np.zeros((-(-total // 32) + 1, x.shape[1]), _U)
    x = x.astype(_U, copy=False)
    if len(bits) and int(bits.max()) > 32:
        high = np.maximum(bits - 32, 0)
        _put(words, x >> _U(32), high, at)
        x, bits, at = x & _U(0xFFFFFFFF), bits - high, at + high
    _put(words, x, bits, at)
    return words[:-1]


def _get(words: np.ndarray, bits: np.ndarray, at: np.ndarray) -> np.ndarray:
    word = at >> 5
    both = (words[np.minimum(word, len(words) - 1)] << _U(32)) | words[np.minimum(word + 1, len(words) - 1)]
    mask = (_U(1) << bits.astype(_U)) - _U(1)  # no bits: 0
    both >>= np.minimum(64 - (at & 31) - bits, 63).astype(_U)[:, None]
    both &= mask[:, None]
    return both


def _unpack_words(words: np.ndarray, bits: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The inverse: (rows, lanes) as int64. ``words`` has a guard row at its end."""
    if not len(bits) or int(bits.max()) <= 32:
        return _get(words, bits, at).view(np.int64)
    high = np.maximum(bits - 32, 0)
    return ((_get(words, high, at) << _U(32)) | _get(words, bits - high, at + high)).view(np.int64)


def _guarded(raw: bytes, lanes: int) -> np.ndarray:
    words = np.frombuffer(raw, ">u4").astype(_U).reshape(-1, lanes)
    return np.concatenate([words, np.zeros((1, lanes), _U)])


# ---------------------------------------------------------------- byte codes


def _mask_fields(x: np.ndarray, width: int) -> np.ndarray:
    return width // 8 - byte_lengths(x)


def _pack_fields(fields: np.ndarray, bits: int) -> np.ndarray:
    """Fields of 2 or 3 bits as bytes, most significant first, filled up with zero bits."""
    shifts = np.arange(bits - 1, -1, -1)
    return np.packbits(((fields[:, None] >> shifts) & 1).astype(np.uint8).ravel())


def _unpack_fields(raw: np.ndarray, bits: int, n: int) -> np.ndarray:
    wide = np.unpackbits(raw)[: n * bits].reshape(n, bits)
    return wide @ (1 << np.arange(bits - 1, -1, -1))


def _kept_bytes(x: np.ndarray, fields: np.ndarray, size: int, k: int) -> np.ndarray:
    """The kept bytes of all blocks back to back: by the permutation table where there is one, else by a mask of bytes."""
    raw = x.astype(f">u{size}").view(np.uint8).reshape(len(x), size)
    bits = field_bits(size * 8)
    if k * bits <= LARGEST and len(x) % k == 0:
        weight = 1 << (bits * np.arange(k - 1, -1, -1))
        mask = fields.reshape(-1, k) @ weight
        order = perm_lut(k, size * 8, "pack")[mask]
        first = np.repeat(np.arange(len(mask)) * (k * size), len_lut(k, size * 8)[mask])
        return raw.ravel()[order[order != ZERO] + first]
    return raw[np.arange(size) >= fields[:, None]]


def _byte_encode(x: np.ndarray, codec: Codec) -> bytes:
    size, k = codec.width // 8, codec.lanes
    x = _blocks(x, k).ravel()
    fields = _mask_fields(x, codec.width)
    bits = field_bits(codec.width)
    step = len(x) if codec.mask_batch == 0 else k * codec.mask_batch
    if step >= len(x):
        return _pack_fields(fields, bits).tobytes() + _kept_bytes(x, fields, size, k).tobytes()
    # Masks of full groups by rows; then masks and payloads are put at their places in one array.
    kept = _kept_bytes(x, fields, size, k)
    starts = np.arange(0, len(x), step)
    held = np.add.reduceat(size - fields, starts)
    mask_bytes = -(-(np.minimum(starts + step, len(x)) - starts) * bits // 8)
    begin = np.cumsum(mask_bytes + held) - held
    out = np.empty(int(mask_bytes.sum() + held.sum()), np.uint8)
    whole = len(x) // step
    grid = np.zeros((len(starts), int(mask_bytes.max())), np.uint8)
    wide = ((fields[:, None] >> np.arange(bits - 1, -1, -1)) & 1).astype(np.uint8)
    if whole:
        grid[:whole] = np.packbits(wide[: whole * step].reshape(whole, step * bits), axis=1)
    if whole < len(starts):
        tail = np.packbits(wide[whole * step :].ravel())
        grid[-1, : len(tail)] = tail
    place = (begin - mask_bytes)[:, None] + np.arange(grid.shape[1])
    inside = np.arange(grid.shape[1]) < mask_bytes[:, None]
    out[place[inside]] = grid[inside]
    out[np.arange(len(kept)) + np.repeat(begin - np.cumsum(held) + held, held)] = kept
    return out.tobytes()


def _restore_bytes(raw: np.ndarray, fields: np.ndarray, size: int, k: int) -> np.ndarray:
    """Values from their kept bytes back to back."""
    n = len(fields)
    bits = field_bits(size * 8)
    if k * bits <= LARGEST and n % k == 0 and n:
        mask = fields.reshape(-1, k) @ (1 << (bits * np.arange(k - 1, -1, -1)))
        length = len_lut(k, size * 8)[mask]
        start = np.cumsum(length) - length
        order = perm_lut(k, size * 8, "unpack")[mask].astype(np.int64)
        from_ = np.where(order == ZERO, len(raw), order + start[:, None])
        wide = np.append(raw, np.uint8(0))[from_]
    else:
        wide = np.zeros((n, size), np.uint8)
        wide[np.arange(size) >= fields[:, None]] = raw
    return np.ascontiguousarray(wide).reshape(n, size).view(f">u{size}").ravel().astype(_U).view(np.int64)


def _byte_decode(payload: bytes, n: int, codec: Codec) -> np.ndarray:
    raw, fields = _split_bytes(payload, n, codec)
    return _restore_bytes(raw, fields, codec.width // 8, codec.lanes)[:n]


def _split_bytes(payload: bytes, n: int, codec: Codec) -> tuple[np.ndarray, np.ndarray]:
    """(kept bytes back to back, dropped bytes of each value), of all blocks."""
    size, k, bits = codec.width // 8, codec.lanes, field_bits(codec.width)
    raw = np.frombuffer(payload, np.uint8)
    total = -(-n // k) * k
    step = total if codec.mask_batch == 0 else k * codec.mask_batch
    if step >= total:
        head = -(-total * bits // 8)
        fields = _unpack_fields(raw[:head], bits, total)
        return _exact(raw[head:], fields, size), fields
    # How long a group starting at each byte would be, for all bytes at once; then the real starts are followed.
    head = -(-step * bits // 8)
    if step * bits % 8:
        fields, kept, at = [], [], 0
        for first in range(0, total, step):
            m = min(step, total - first)
            own = -(-m * bits // 8)
            f = _unpack_fields(raw[at : at + own], bits, m)
            held = int(size * m - f.sum())
            fields.append(f)
            kept.append(raw[at + own : at + own + held])
            at += own + held
        fields = np.concatenate(fields)
        return _exact(np.concatenate(kept), fields, size), fields
    fields_of = np.array([sum((b >> i) & ((1 << bits) - 1) for i in range(0, 8, bits)) for b in range(256)], np.uint16) if 8 % bits == 0 else None
    end = max(0, len(raw) - head + 1)  # a group can't start in the last bytes
    if fields_of is None:
        weight = np.tile(1 << np.arange(bits - 1, -1, -1), head * 8 // bits)
        dropped = np.lib.stride_tricks.sliding_window_view(np.unpackbits(raw).astype(np.int64), head * 8)[::8] @ weight
    else:
        each = fields_of[raw]
        dropped = each[:end].copy()
        for i in range(1, head):
            dropped += each[i : i + end]
    length = memoryview((head + size * step - dropped).astype(np.uint32))
    starts, at = [], 0
    for _ in range(total // step):
        if at >= end:
            raise ValueError("payload ends inside a group")
        starts.append(at)
        at += length[at]
    begin = np.array(starts, np.int64)
    fields = _unpack_fields(raw[begin[:, None] + np.arange(head)].ravel(), bits, len(starts) * step)
    held = size * step - fields.reshape(-1, step).sum(1)
    from_ = np.arange(int(held.sum())) + np.repeat(begin + head - np.cumsum(held) + held, held)
    if len(from_) and from_[-1] >= len(raw):
        raise ValueError("payload ends inside a group")
    kept = raw[from_]
    if left := total % step:
        own = -(-left * bits // 8)
        tail = _unpack_fields(raw[at : at + own], bits, left)
        fields = np.concatenate([fields, tail])
        kept = np.concatenate([kept, raw[at + own :]])
    return _exact(kept, fields, size), fields


def _exact(raw: np.ndarray, fields: np.ndarray, size: int) -> np.ndarray:
    if len(raw) != size * len(fields) - int(fields.sum()):
        raise ValueError("payload and masks disagree in length")
    return raw


# ---------------------------------------------------------------- gamma codes


def _elias_encode(x: np.ndarray) -> bytes:
    if not x.all():
        raise ValueError("the gamma code has no codeword for 0; use the transform plus_one")
    b = bit_lengths(x)
    end = np.cumsum(2 * b - 1)
    total = int(end[-1]) if len(end) else 0
    words = _pack_words(x[:, None], b, end - b, total)
    return words.astype(">u4").tobytes()[: -(-total // 8)]


def _elias_decode(payload: bytes, n: int) -> np.ndarray:
    bits = np.unpackbits(np.frombuffer(payload, np.uint8)).tobytes()
    firsts, starts, at = [0] * n, [0] * n, 0
    find = bits.find
    for i in range(n):  # each start depends on the codeword before it
        one = find(1, at)
        if one < 0:
            raise ValueError("payload ends inside a codeword")
        starts[i], firsts[i] = at, one
        at = 2 * one - at + 1
    first = np.array(firsts, np.int64)
    b = first - np.array(starts, np.int64) + 1
    if at > len(bits):
        raise ValueError("payload ends inside a codeword")
    fill = payload + b"\0" * (-len(payload) % 4)
    return _unpack_words(_guarded(fill, 1), b, first).ravel()


def elias_decode_many(payloads: list[bytes], sizes: list[int]) -> list[np.ndarray]:
    """_elias_decode() of several payloads: the i-th codewords of all are found in one step, so many short payloads cost few steps."""
    n = np.array(sizes, np.int64)
    filled = [payload + b"\0" * (-len(payload) % 4) for payload in payloads]
    whole = b"".join(filled)
    kind = np.int32 if len(whole) < 1 << 26 else np.int64
    ones = np.append(np.flatnonzero(np.unpackbits(np.frombuffer(whole, np.uint8)).view(bool)), len(whole) * 8).astype(kind)
    order = np.argsort(-n, kind="stable")  # the payloads that still have codewords come first
    begin = np.cumsum([0, *(len(p) * 8 for p in filled[:-1])]).astype(kind)
    ends = (begin + np.array([len(p) * 8 for p in payloads], kind))[order]
    most = int(n.max(initial=0))
    left = len(n) - np.cumsum(np.bincount(n, minlength=most + 1))[:most]  # payloads with an i-th codeword
    starts, firsts = (np.zeros((most, len(n)), kind) for _ in range(2))
    at = begin[order]
    for start, first, alive in zip(starts, firsts, left.tolist()):
        at = at[:alive]
        start[:alive] = at
        first[:alive] = one = ones[np.searchsorted(ones, at)]  # past the last bit if there is none
        at = 2 * one - at + 1
        if (at > ends[:alive]).any():
            raise ValueError("payload ends inside a codeword")
    back = np.argsort(order)
    held = np.arange(most) < n[:, None]  # payloads in their own order, each one's codewords in theirs
    start, first = (x.T[back][held].astype(np.int64) for x in (starts, firsts))
    return np.split(_unpack_words(_guarded(whole, 1), first - start + 1, first).ravel(), np.cumsum(n)[:-1])


def _shared_encode(x: np.ndarray, codec: Codec) -> bytes:
    rows = _blocks(x, codec.k)
    top = np.bitwise_or.reduce(rows, axis=1) if len(rows) else np.zeros(0, np.int64)
    b = bit_lengths(top)
    zeros = codec.name == "shared_gamma0"
    if not zeros:
        b = np.maximum(b, 1)
    total = int(b.sum())
    words = _pack_words(rows, b, np.cumsum(b) - b, total)
    ends = np.cumsum(b + zeros)
    prefix = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    prefix[ends - 1] = 1
    prefix = np.concatenate([np.zeros(-len(prefix) % 8, np.uint8), prefix[::-1]])
    return words.astype(">u4").tobytes() + np.packbits(prefix).tobytes()


def _shared_decode(payload: bytes, n: int, codec: Codec) -> np.ndarray:
    return _shared_fields(payload, n, codec).ravel()[:n]


def _shared_fields(payload: bytes, n: int, codec: Codec) -> np.ndarray:
    """(blocks, lanes), tail lanes as zeros."""
    blocks = -(-n // codec.k)
    if not blocks:
        return np.zeros((0, codec.k), np.int64)
    zeros = codec.name == "shared_gamma0"
    tail = payload[-min(len(payload), (codec.width + 1 + zeros) * blocks // 8 + 1) :]
    ones = np.flatnonzero(np.unpackbits(np.frombuffer(tail, np.uint8))[::-1])[:blocks]
    if len(ones) < blocks:
        raise ValueError("payload has fewer prefixes than blocks")
    b = np.diff(ones, prepend=-1) - zeros
    if (b > codec.width).any():
        raise ValueError("a prefix is longer than any value")
    words = -(-int(b.sum()) // 32) * codec.k * 4
    if len(payload) != words + (int(ones[-1]) + 8) // 8:
        raise ValueError("payload and prefixes disagree in length")
    return _unpack_words(_guarded(payload[:words], codec.k), b, np.cumsum(b) - b)


# ---------------------------------------------------------------- entry points


def check_domain(x: np.ndarray, codec: Codec) -> None:
    if len(x) and (int(x.min()) < 0 or int(x.max()) >= codec.limit):
        raise ValueError(f"values must be in 0..{codec.limit - 1}")


def code_bits(x: np.ndarray, codec: Codec) -> int:
    """Exact code length of transformed values, filled-up tail blocks included, byte and word padding excluded."""
    if codec.name == "plain":
        return codec.width * len(x)
    if codec.name == "fixed_bytes":
        return 8 * len(x) * int(byte_lengths(x).max()) if len(x) else 0
    if codec.name == "bit_pack":
        return len(x) * int(bit_lengths(x).max()) if len(x) else 0
    if codec.name in ("byte_trim", "lane_byte_trim"):
        rows = _blocks(x, codec.lanes).ravel() if codec.name == "lane_byte_trim" else x
        return field_bits(codec.width) * len(rows) + 8 * int(byte_lengths(rows).sum())
    if codec.name == "elias_gamma":
        return int((2 * bit_lengths(x) - 1).sum())
    rows = _blocks(x, codec.k)
    b = bit_lengths(np.bitwise_or.reduce(rows, axis=1)) if len(rows) else np.zeros(0, np.int64)
    if codec.name == "shared_gamma":
        return int(((codec.k + 1) * np.maximum(b, 1)).sum())
    return int(((codec.k + 1) * b + 1).sum())


def encode(x: np.ndarray, codec: Codec) -> bytes:
    """The payload of transformed values."""
    size = codec.width // 8
    if codec.name == "plain":
        return x.astype(f">u{size}").tobytes()
    if codec.name == "fixed_bytes":
        most = int(byte_lengths(x).max()) if len(x) else 0
        return np.ascontiguousarray(x.astype(">u8").view(np.uint8).reshape(-1, 8)[:, 8 - most :]).tobytes() if most else b""
    if codec.name == "bit_pack":  # the number of bits, then all values back to back
        most = int(bit_lengths(x).max()) if len(x) else 0
        bits = np.full(len(x), most)
        words = _pack_words(x[:, None], bits, np.arange(len(x)) * most, most * len(x))
        return bytes([most]) + words.astype(">u4").tobytes()[: -(-most * len(x) // 8)]
    if codec.name in ("byte_trim", "lane_byte_trim"):
        return _byte_encode(x, codec)
    if codec.name == "elias_gamma":
        return _elias_encode(x)
    return _shared_encode(x, codec)


def decode(payload: bytes, n: int, codec: Codec) -> np.ndarray:
    """The transformed values of a payload as 64-bit patterns in int64."""
    if codec.name == "plain":
        return np.frombuffer(payload, f">u{codec.width // 8}").astype(_U).view(np.int64)
    if codec.name == "fixed_bytes":
        if not n:
            return np.zeros(0, np.int64)
        most, odd = divmod(len(payload), n)
        if odd or not 1 <= most <= 8:
            raise ValueError("payload and number of values disagree in length")
        wide = np.zeros((n, 8), np.uint8)
        wide[:, 8 - most :] = np.frombuffer(payload, np.uint8).reshape(n, most)
        return wide.view(">u8").ravel().astype(_U).view(np.int64)
    if codec.name == "bit_pack":
        most = payload[0]
        if most > 64 or len(payload) != 1 + -(-most * n // 8):
            raise ValueError("payload and number of values disagree in length")
        words = _guarded(payload[1:] + b"\0" * (-(len(payload) - 1) % 4), 1)
        return _unpack_words(words, np.full(n, most), np.arange(n) * most).ravel()
    if codec.name in ("byte_trim", "lane_byte_trim"):
        return _byte_decode(payload, n, codec)
    if codec.name == "elias_gamma":
        return _elias_decode(payload, n)
    return _shared_decode(payload, n, codec)


def _sum(x: np.ndarray) -> int:
    """Exact sum of unsigned integers of at most 2 ** 31 values."""
    if x.dtype.itemsize <= 4:
        return int(x.sum(dtype=_U))
    return (int((x >> _U(32)).sum(dtype=_U)) << 32) + int((x & _U(0xFFFFFFFF)).sum(dtype=_U))


def total(payload: bytes, n: int, codec: Codec) -> int:
    """Sum of the transformed values of a payload, without restoring them where the layout allows.

    Byte codes add up the kept bytes by their place within a value; shared prefixes add up the words' fields lane by lane.
    """
    size = codec.width // 8
    if codec.name == "plain":
        return _sum(np.frombuffer(payload, f">u{size}"))
    if codec.name == "fixed_bytes":
        if not n:
            return 0
        most, odd = divmod(len(payload), n)
        if odd:
            raise ValueError("payload and number of values disagree in length")
        planes = np.frombuffer(payload, np.uint8).reshape(n, most).sum(0, dtype=np.int64)
        return sum(int(s) << 8 * (most - 1 - i) for i, s in enumerate(planes))
    if codec.name in ("byte_trim", "lane_byte_trim"):
        raw, fields = _split_bytes(payload, n, codec)
        length = size - fields
        ends = np.cumsum(length)
        out = 0
        for place in range(size):
            if place:
                more = length > place
                ends, length = ends[more], length[more]
            out += int(raw[ends - 1 - place].sum(dtype=np.int64)) << 8 * place
        return out
    x = _shared_fields(payload, n, codec) if codec.name.startswith("shared") else decode(payload, n, codec)
    if codec.width == 32 and codec.name.startswith("shared"):
        return int(x.view(_U).sum(dtype=_U))
    return _sum(x.view(_U))


# ---------------------------------------------------------------- one value at a time


def encode_scalar(values: list[int], codec: Codec) -> bytes:
    size, bits, k = codec.width // 8, field_bits(codec.width), codec.lanes
    if codec.name == "plain":
        return b"".join(v.to_bytes(size, "big") for v in values)
    if codec.name == "fixed_bytes":
        most = max([(v.bit_length() + 7) // 8 or 1 for v in values], default=0)
        return b"".join(v.to_bytes(most, "big") for v in values)
    if codec.name == "bit_pack":
        most = max((v.bit_length() for v in values), default=0)
        out, word, held = bytearray([most]), 0, 0
        for v in values:
            word, held = word << most | v, held + most
            while held >= 8:
                held -= 8
                out.append(word >> held & 255)
            word &= (1 << held) - 1
        if held:
            out.append(word << (8 - held) & 255)
        return bytes(out)
    if codec.name == "elias_gamma":
        word = held = 0
        out = bytearray()
        for v in values:
            if v <= 0:
                raise ValueError("the gamma code has no codeword for 0; use the transform plus_one")
            n = 2 * v.bit_length() - 1
            word = word << n | v
            held += n
            while held >= 8:
                held -= 8
                out.append(word >> held & 255)
            word &= (1 << held) - 1
        if held:
            out.append(word << (8 - held) & 255)
        return bytes(out)
    values = values + [0] * (-len(values) % k)
    if codec.name in ("byte_trim", "lane_byte_trim"):
        step = len(values) if codec.mask_batch == 0 else k * codec.mask_batch
        out = bytearray()
        for first in range(0, len(values), step or 1):
            masks = used = 0
            kept = bytearray()
            for v in values[first : first + step]:
                n = (v.bit_length() + 7) // 8 or 1
                masks = masks << bits | (size - n)
                used += bits
                if used >= 8:
                    used -= 8
                    out.append(masks >> used)
                    masks &= (1 << used) - 1
                kept += v.to_bytes(n, "big")
            if used:
                out.append(masks << (8 - used))
            out += kept
        return bytes(out)
    zeros = codec.name == "shared_gamma0"
    lanes, prefix, total, backward = [0] * k, 0, 0, 0
    done: list[bytes] = []
    for first in range(0, len(values), k):
        top = 0
        for v in values[first : first + k]:
            top |= v
        b = top.bit_length() if zeros else top.bit_length() or 1
        prefix |= 1 << (backward + b + zeros - 1)
        backward += b + zeros
        for i in range(k):
            lanes[i] = lanes[i] << b | values[first + i]
        total += b
        while total >= 32:  # a whole word group: write it and keep the rest
            total -= 32
            done += [(lane >> total).to_bytes(4, "big") for lane in lanes]
            lanes = [lane & ((1 << total) - 1) for lane in lanes]
    if total:
        done += [(lane << (32 - total)).to_bytes(4, "big") for lane in lanes]
    return b"".join(done) + prefix.to_bytes(-(-backward // 8), "big")


def decode_scalar(payload: bytes, n: int, codec: Codec) -> list[int]:
    size, bits, k = codec.width // 8, field_bits(codec.width), codec.lanes
    if codec.name in ("plain", "fixed_bytes"):
        size = size if codec.name == "plain" else len(payload) // n if n else 1
        return [int.from_bytes(payload[i : i + size], "big") for i in range(0, n * size, size)]
    if codec.name == "bit_pack":
        most, out = payload[0], []
        for first in range(8, 8 + n * most, most) if most else ():
            last = first + most
            whole = int.from_bytes(payload[first >> 3 : (last + 7) >> 3], "big")
            out.append(whole >> (-last % 8) & ((1 << most) - 1))
        return out if most else [0] * n
    if codec.name == "elias_gamma":
        out, at, total = [], 0, len(payload) * 8
        for _ in range(n):
            b = 1
            while at < total and not payload[at >> 3] >> (7 - (at & 7)) & 1:
                b += 1
                at += 1
            if at + b > total:
                raise ValueError("payload ends inside a codeword")
            v = 0
            for _ in range(b):
                v = v << 1 | payload[at >> 3] >> (7 - (at & 7)) & 1
                at += 1
            out.append(v)
        return out
    blocks = -(-n // k)
    if codec.name in ("byte_trim", "lane_byte_trim"):
        out, at, total = [], 0, blocks * k
        step = total if codec.mask_batch == 0 else k * codec.mask_batch
        for first in range(0, total, step or 1):
            m = min(step, total - first)
            masks = at
            at += -(-m * bits // 8)
            for j in range(m):
                lo = j * bits
                field = int.from_bytes(payload[masks + lo // 8 : masks + lo // 8 + 2].ljust(2, b"\0"), "big") >> (16 - lo % 8 - bits) & ((1 << bits) - 1)
                length = size - field
                if at + length > len(payload):
                    raise ValueError("payload ends inside a value")
                out.append(int.from_bytes(payload[at : at + length], "big"))
                at += length
        return out[:n]
    zeros = codec.name == "shared_gamma0"
    out, at = [], 0
    back = len(payload) * 8
    for _ in range(blocks):
        b = 0
        while True:
            back -= 1
            if back < 0:
                raise ValueError("payload has fewer prefixes than blocks")
            b += 1
            if payload[back >> 3] >> (7 - (back & 7)) & 1:
                break
        b -= zeros
        for lane in range(k):
            v = 0
            for p in range(at, at + b):
                byte = ((p >> 5) * k + lane) * 4 + ((p & 31) >> 3)
                v = v << 1 | payload[byte] >> (7 - (p & 7)) & 1
            out.append(v)
        at += b
    return out[:n]
