"""Chunk tables: encode, decode and aggregate sequences as rows of self-contained chunks."""

from __future__ import annotations

import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .. import kernels
from ..codec import Codec
from .arrays import let, let_sql, offsets_sql, upto_sql
from .order import with_chunks, with_position

CHUNK_VALUES = 65_536
SPAN_VALUES = 16_384
CHUNK_SCHEMA = (
    "seq_id string, chunk_id long, first_pos long, n int, codec string, k int, width int, mask_batch int, base long, transform string, "
    "min_value long, max_value long, null_count int, code_bits long, payload binary, nulls binary, crc long"
)
_ARROW = pa.schema(
    [
        ("seq_id", pa.string()), ("chunk_id", pa.int64()), ("first_pos", pa.int64()), ("n", pa.int32()), ("codec", pa.string()), ("k", pa.int32()),
        ("width", pa.int32()), ("mask_batch", pa.int32()), ("base", pa.int64()), ("transform", pa.string()), ("min_value", pa.int64()), ("max_value", pa.int64()),
        ("null_count", pa.int32()), ("code_bits", pa.int64()), ("payload", pa.binary()), ("nulls", pa.binary()), ("crc", pa.int64()),
    ]
)
ENGINES = ("vector", "scalar", "catalyst")
#: Columns of a chunk row that decoding reads.
DECODED = ("seq_id", "chunk_id", "first_pos", "n", "codec", "k", "width", "mask_batch", "base", "transform", "null_count", "payload", "nulls", "crc")


def check_engine(engine: str, known: Sequence[str] = ENGINES) -> None:
    if engine not in known:
        raise ValueError(f"engine must be one of {', '.join(known)}, not {engine!r}")


def encode_chunk(seq_id: str, chunk_id: int, first_pos: int, values: np.ndarray, valid: np.ndarray | None, codec: Codec, engine: str = "vector") -> tuple:
    """One chunk row. ``values`` are the values that aren't null; ``valid`` tells their places, None if all are valid."""
    check_engine(engine, ("vector", "scalar"))
    kernels.check_domain(values, codec)
    x, base = kernels.transform(values, codec.transform)
    codec = kernels.fitted(x, codec)
    payload = kernels.encode(x, codec) if engine == "vector" else kernels.encode_scalar(x.tolist(), codec)
    n = len(values) if valid is None else len(valid)
    nulls = None if valid is None else np.packbits(valid).tobytes()
    low, high = (int(values.min()), int(values.max())) if len(values) else (None, None)
    bits = kernels.code_bits(x, codec)
    return (
        seq_id, chunk_id, first_pos, n, codec.name, codec.k, codec.width, codec.mask_batch, base, codec.transform,
        low, high, n - len(values), bits, payload, nulls, zlib.crc32(payload),
    )


def chunk_codec(row: dict) -> Codec:
    return Codec(row["codec"], row["k"], row["width"], row["mask_batch"], transform=row["transform"])


def _checked(row: dict, engine: str) -> tuple[bytes, Codec, int]:
    """(payload, codec, values that aren't null); an error if the payload isn't the one that was written."""
    check_engine(engine, ("vector", "scalar"))
    if zlib.crc32(row["payload"]) != row["crc"]:
        raise ValueError(f"chunk {row['chunk_id']} of {row['seq_id']}: checksum differs")
    return row["payload"], chunk_codec(row), row["n"] - row["null_count"]


def decode_chunk(row: dict, engine: str = "vector") -> tuple[np.ndarray, np.ndarray | None]:
    """(values, validity) of a chunk row."""
    payload, codec, n = _checked(row, engine)
    x = kernels.decode(payload, n, codec) if engine == "vector" else np.array(kernels.decode_scalar(payload, n, codec), np.uint64).view(np.int64)
    if len(x) != n:
        raise ValueError(f"chunk {row['chunk_id']} of {row['seq_id']}: {len(x)} values instead of {n}")
    return _restored(row, x)


def _restored(row: dict, x: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
    valid = None if row["nulls"] is None else np.unpackbits(np.frombuffer(row["nulls"], np.uint8))[: row["n"]].astype(bool)
    return kernels.restore(x, row["transform"], row["base"]), valid


def decode_many(rows: list[dict], engine: str = "vector") -> list[tuple[np.ndarray, np.ndarray | None]]:
    """decode_chunk() of each row; chunks of a code whose codewords must be followed one by one are followed side by side."""
    if engine != "vector" or len(rows) < 2 or any(row["codec"] != "elias_gamma" for row in rows):
        return [decode_chunk(row, engine) for row in rows]
    checked = [_checked(row, engine) for row in rows]
    found = kernels.elias_decode_many([c[0] for c in checked], [c[2] for c in checked])
    return [_restored(row, x) for row, x in zip(rows, found)]


def sum_chunk(row: dict, engine: str = "vector") -> tuple[int, int]:
    """(n, total) of the values of a chunk that aren't null. Values coded as they are, or plus one, are summed where they lie; gaps are restored."""
    payload, codec, n = _checked(row, engine)
    if codec.transform in ("none", "plus_one"):
        found = kernels.total(payload, n, codec) if engine == "vector" else sum(kernels.decode_scalar(payload, n, codec))
        return n, found - n * (codec.transform == "plus_one")
    return n, exact_sum(decode_chunk(row, engine)[0])


def exact_sum(values: np.ndarray) -> int:
    """By halves of 32 bits, so that sums of a chunk can't overflow."""
    return (int((values >> 32).sum()) << 32) + int((values & 0xFFFFFFFF).sum())


def chunked(df: DataFrame, chunk_values: int, presorted: bool = False) -> DataFrame:
    """(seq_id, pos, value), chunks whole in a task and in order; one shuffle by sequence and chunk, so hot sequences spread.

    Presorted rows stay where they are.
    """
    rows = with_chunks(df.select(F.col("seq_id").cast("string").alias("seq_id"), F.col("pos").cast("long").alias("pos"), F.col("value").cast("long").alias("value")), chunk_values)
    if presorted:
        return rows.select("seq_id", "pos", "value")
    return rows.repartition("seq_id", "chunk_id").sortWithinPartitions("seq_id", "pos").select("seq_id", "pos", "value")


def encode(df: DataFrame, codec: Codec, engine: str = "vector", chunk_values: int = CHUNK_VALUES, order_by: Sequence[str] | None = None, presorted: bool = False, part: str | None = None) -> DataFrame:
    """Chunk rows of (seq_id, pos, value); pos must count without gaps. Memory per task: the values of one chunk.

    order_by sorts each sequence anew before coding, for instance by value, which shortens shared prefixes; the old positions
    are then lost, see encode_reordered. presorted: each partition holds its rows by sequence and position
    without gaps, so nothing is shuffled; a chunk cut by the end of a partition becomes two rows. part, for the catalyst engine:
    a column whose values cut each sequence into runs of positions without gaps; a chunk cut by it becomes two rows, and rows
    that are dealt out by it are not shuffled.
    """
    if part is not None and (order_by or engine != "catalyst"):
        raise ValueError("part is for the catalyst engine, with rows in their own order")
    if order_by:
        df = with_position(df.drop("pos"), list(order_by), ["seq_id"])
    if codec.accounting != "separator":
        raise ValueError("prefixes without separators can't be stored apart from their codewords")
    if engine == "catalyst":
        return encode_sql(df, codec, chunk_values, part)
    check_engine(engine)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key: tuple | None = None
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

        def finished() -> tuple:
            pos, value, valid = (np.concatenate(x) for x in zip(*held))
            if pos[-1] - pos[0] + 1 != len(pos):
                raise ValueError(f"positions of sequence {key[0]} have gaps or repeat in chunk {key[1]}")
            good = bool(valid.all())
            return encode_chunk(*key, int(pos[0]), value if good else value[valid], None if good else valid, codec, engine)

        for batch in batches:
            out = []
            ids, pos, value = batch.column(0), batch.column(1).to_numpy(), batch.column(2)
            chunks = pos // chunk_values
            valid = np.asarray(value.is_valid())
            value = value.fill_null(0).to_numpy()
            names = ids.dictionary_encode().indices.to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero((np.diff(chunks) != 0) | (np.diff(names) != 0)) + 1
            for a, b in zip([0, *cuts], [*cuts, len(chunks)]):
                if a == b:
                    continue
                own = (ids[int(a)].as_py(), int(chunks[a]))
                if own != key and held:
                    out.append(finished())
                    held = []
                key = own
                held.append((pos[a:b], value[a:b], valid[a:b]))
            if out:
                yield _batch(out)
        if held:
            yield _batch([finished()])

    return chunked(df, chunk_values, presorted).mapInArrow(run, CHUNK_SCHEMA)


ORDER_SUFFIX = "#order"


def encode_reordered(df: DataFrame, codec: Codec, engine: str = "vector", chunk_values: int = CHUNK_VALUES, order_by: Sequence[str] = ("value",)) -> DataFrame:
    """Chunk rows of each sequence in the order of order_by, ties by old position, and of its old positions as a second sequence.

    The companion is named seq_id#order; names that end so are taken. Nulls come first and keep their positions; a null seq_id
    is an error, as its companion has no name.
    """
    placed = with_position(df.withColumn("_old", F.col("pos").cast("long")).drop("pos"), [*order_by, "_old"], ["seq_id"])
    old = placed.select(F.concat(F.coalesce("seq_id", F.raise_error(F.lit("a sequence has no name"))), F.lit(ORDER_SUFFIX)).alias("seq_id"), "pos", F.col("_old").alias("value"))
    return encode(placed, codec, engine, chunk_values).unionByName(encode(old, Codec("lane_byte_trim", width=64), engine, chunk_values))


def decode_reordered(chunks: DataFrame, engine: str = "vector") -> DataFrame:
    """(seq_id, pos, value) at the positions before encode_reordered; one shuffle join by sequence and place."""
    companion = F.col("seq_id").endswith(ORDER_SUFFIX)
    values = decode(chunks.where(~companion), engine)
    old = decode(chunks.where(companion), engine)
    old = old.select(F.expr(f"left(seq_id, length(seq_id) - {len(ORDER_SUFFIX)})").alias("seq_id"), "pos", F.col("value").alias("_old"))
    return values.join(old, ["seq_id", "pos"]).select("seq_id", F.col("_old").alias("pos"), "value")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _ARROW)], schema=_ARROW)


def _decoded(rows: list[dict], engine: str) -> Iterator[tuple[np.ndarray, np.ndarray | None]]:
    """By groups of about CHUNK_VALUES values, which bound the memory."""
    group: list[dict] = []
    size = 0
    for row in rows:
        group.append(row)
        size += row["n"]
        if size >= CHUNK_VALUES:
            yield from decode_many(group, engine)
            group, size = [], 0
    yield from decode_many(group, engine)


def decode(chunks: DataFrame, engine: str = "vector", positions: tuple[int, int] | None = None) -> DataFrame:
    """(seq_id, pos, value); ``positions`` = (first, last + 1) reads the chunks that overlap it only. No shuffle but for the catalyst engine."""
    check_engine(engine)
    if engine == "catalyst":
        rows = decode_sql(chunks)
        return rows.where((F.col("pos") >= positions[0]) & (F.col("pos") < positions[1])) if positions else rows
    if positions:
        low, high = positions
        chunks = chunks.where((F.col("first_pos") < high) & (F.col("first_pos") + F.col("n") > low))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[str, np.ndarray, np.ndarray, np.ndarray]] = []
        size = 0

        def flush() -> pa.RecordBatch:
            names, pos, full, null = zip(*held)
            index = np.repeat(np.arange(len(names), dtype=np.int32), [len(p) for p in pos])
            ids = pa.DictionaryArray.from_arrays(pa.array(index), pa.array(names, pa.string())).dictionary_decode()
            mask = np.concatenate(null)
            value = pa.array(np.concatenate(full), pa.int64(), mask=mask if mask.any() else None)
            return pa.RecordBatch.from_arrays([ids, pa.array(np.concatenate(pos)), value], names=["seq_id", "pos", "value"])

        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                rows = batch.slice(at, 1024).to_pylist()
                for row, (values, valid) in zip(rows, _decoded(rows, engine)):
                    full, null = values, np.zeros(row["n"], bool)
                    if valid is not None:
                        full, null = np.zeros(row["n"], np.int64), ~valid
                        full[valid] = values
                    held.append((row["seq_id"], np.arange(row["n"]) + row["first_pos"], full, null))
                    size += row["n"]
                    if size >= CHUNK_VALUES:  # many short chunks make one batch
                        yield flush()
                        held, size = [], 0
        if held:
            yield flush()

    rows = chunks.select(*DECODED).mapInArrow(run, "seq_id string, pos long, value long")
    return rows.where((F.col("pos") >= positions[0]) & (F.col("pos") < positions[1])) if positions else rows


def sum_encoded(chunks: DataFrame, engine: str = "vector", low: int | None = None, high: int | None = None) -> DataFrame:
    """(seq_id, n, total) without writing values back: each chunk is summed in its coded form, and its two numbers are merged.

    With bounds, chunks that can't hold a value in low..high are pruned by their stored extremes and the rest are checked value
    by value. Partial sums are decimals, as totals can exceed 64 bits.
    """
    check_engine(engine)
    if low is not None:
        chunks = chunks.where(F.col("max_value") >= low)
    if high is not None:
        chunks = chunks.where(F.col("min_value") <= high)
    if engine == "catalyst":
        rows = decode_sql(chunks)
        if low is not None or high is not None:
            rows = rows.where(F.col("value").between(F.lit(0 if low is None else low), F.lit(2**63 - 1 if high is None else high)))
        # Values have 32 bits here: two sums of 16 each stay in 64 bits, and no value becomes a decimal.
        halves = rows.groupBy("seq_id").agg(F.count("value").alias("n"), F.sum(F.shiftright("value", 16)).alias("_high"), F.sum(F.col("value").bitwiseAND(F.lit(0xFFFF))).alias("_low"))
        return halves.select("seq_id", "n", (F.col("_high").cast("decimal(38,0)") * 65_536 + F.col("_low")).cast("decimal(38,0)").alias("total"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sums: dict[str, list[int]] = {}
            for row in (r for at in range(0, batch.num_rows, 1024) for r in batch.slice(at, 1024).to_pylist()):
                if low is None and high is None:
                    n, total = sum_chunk(row, engine)
                else:
                    values, _ = decode_chunk(row, engine)
                    values = values[(values >= (low or 0)) & (values <= (2**63 - 1 if high is None else high))]
                    n, total = len(values), exact_sum(values)
                s = sums.setdefault(row["seq_id"], [0, 0])
                s[0] += n
                s[1] += total
            yield pa.RecordBatch.from_arrays(
                [pa.array(sums, pa.string()), pa.array([s[0] for s in sums.values()], pa.int64()), pa.array([str(s[1]) for s in sums.values()], pa.string())],
                names=["seq_id", "n", "total"],
            )

    parts = chunks.select(*DECODED).mapInArrow(run, "seq_id string, n long, total string")
    return parts.groupBy("seq_id").agg(F.sum("n").alias("n"), F.sum(F.col("total").cast("decimal(38,0)")).cast("decimal(38,0)").alias("total"))


def write_chunks(chunks: DataFrame, path: str, buckets: int = 16, mode: str = "errorifexists") -> None:
    """A chunk table in Parquet, in folders by a hash bucket of seq_id, so that many short sequences don't make many folders."""
    placed = chunks.withColumn("bucket", F.pmod(F.xxhash64("seq_id"), F.lit(buckets)).cast("int"))
    placed.sortWithinPartitions("bucket", "seq_id", "chunk_id").write.mode(mode).partitionBy("bucket").parquet(path)


def read_chunks(spark: SparkSession, path: str, seq_id: str | None = None, buckets: int = 16) -> DataFrame:
    """A chunk table; for one sequence only its folder is listed and its rows are found by their statistics."""
    rows = spark.read.schema(CHUNK_SCHEMA + ", bucket int").parquet(path)
    if seq_id is not None:
        bucket = spark.range(1).select(F.pmod(F.xxhash64(F.lit(seq_id)), F.lit(buckets)).cast("int")).first()[0]
        rows = rows.where((F.col("bucket") == bucket) & (F.col("seq_id") == seq_id))
    return rows.drop("bucket")


def stored_bits(chunks: DataFrame) -> DataFrame:
    """(seq_id, n, code_bits, payload_bits): exact code length and bits stored with padding."""
    return chunks.groupBy("seq_id").agg(
        F.sum(F.col("n").cast("long")).alias("n"), F.sum("code_bits").alias("code_bits"), F.sum(F.octet_length("payload").cast("long") * 8).alias("payload_bits")
    )


def verify_roundtrip(df: DataFrame, codec: Codec, engine: str = "vector", chunk_values: int = CHUNK_VALUES) -> DataFrame:
    """Rows that differ after encoding and decoding; empty if the code is lossless on df."""
    a = df.select(F.col("seq_id").cast("string").alias("seq_id"), "pos", F.col("value").cast("long").alias("value"))
    back = decode(encode(df, codec, engine, chunk_values), engine).select("seq_id", "pos", F.col("value").alias("decoded"), F.lit(True).alias("there"))
    both = a.withColumn("here", F.lit(True)).join(back, ["seq_id", "pos"], "full_outer")
    return both.where(F.col("here").isNull() | F.col("there").isNull() | ~F.col("value").eqNullSafe(F.col("decoded"))).select("seq_id", "pos", "value", "decoded")


# ---------------------------------------------------------------- built-in functions only


def _upto(n: Column) -> Column:
    """0, 1, .. n - 1."""
    return F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))


def _pieces(text: Column, size: int) -> Column:
    """Text of ASCII characters in pieces of ``size``, the last filled up with 0; by bytes, whose places need no search."""
    n = lambda t: F.ceil(F.octet_length(t) / size).cast("int")
    full = let(text, lambda t: F.rpad(t, n(t) * size, F.lit("0")).cast("binary"))
    return let(full, lambda b: F.transform(_upto(n(b)), lambda i: F.substring(b, i * size + 1, F.lit(size)).cast("string")))


def _unbits(bits: Column) -> Column:
    """Binary from a text of 0 and 1, the last byte filled up with 0."""
    return let(bits, lambda b: F.substring(F.unhex(F.array_join(F.transform(_pieces(b, 32), lambda w: F.lpad(F.conv(w, 2, 16), 8, "0")), "")), F.lit(1), F.ceil(F.octet_length(b) / 8).cast("int")))


_ZEROS = f"'{'0' * 16}'"  # padding is copied by whole texts, so one of a single 0 is slow


def _hex_sql(full: str, at: str, size: int) -> str:
    """Hex digits of a piece of a binary of 0 and 1; by bytes, whose places need no search."""
    return f"lpad(conv(CAST(substring({full}, {at} * {size} + 1, {size}) AS string), 2, 16), {size // 4}, {_ZEROS})"


def _filled_sql(bits: str, size: int) -> str:
    return f"CAST(rpad({bits}, CAST((octet_length({bits}) + {size - 1}) div {size} * {size} AS int), {_ZEROS}) AS binary)"


def _unbits_sql(bits: str) -> str:
    """_unbits() of the text named ``bits``."""
    pieces = f"transform({upto_sql('octet_length(_full) div 64')}, _w -> {_hex_sql('_full', '_w', 64)})"
    return let_sql("_full", _filled_sql(bits, 64), f"substring(unhex(array_join({pieces}, '')), 1, CAST((octet_length({bits}) + 7) div 8 AS int))")


def _gamma_sql(codec: Codec) -> str:
    """(code_bits, payload) of the array in column values under elias_gamma or shared prefixes, of any length in linear time.

    The column functions of so long an expression take a second to call, so it is text.
    """
    k, zeros = codec.lanes, int(codec.name == "shared_gamma0")
    both = lambda bits, payload: f"named_struct('code_bits', CAST({bits} AS bigint), 'payload', {payload})"
    text = lambda array, one: f"array_join(transform({array}, {one}), '')"
    if codec.name == "elias_gamma":
        x = "bin(x + 1)" if codec.transform == "plus_one" else "bin(x)"
        words = text(f"transform(`values`, x -> {x})", f"x -> lpad(x, length(x) * 2 - 1, {_ZEROS})")
        if codec.transform != "plus_one":
            words = f"CASE WHEN array_min(`values`) = 0 THEN CAST(raise_error('the gamma code has no codeword for 0') AS string) ELSE {words} END"
        return let_sql("_bits", words, both("octet_length(_bits)", _unbits_sql("_bits")))
    full = f"concat(`values`, array_repeat(CAST(0 AS bigint), pmod(-size(`values`), {k})))"  # tail blocks are filled up
    block = " | ".join(f"get(_v, _b * {k} + {at})" for at in range(k))
    tops = f"transform(transform({upto_sql(f'size(_v) div {k}')}, _b -> {block}), x -> length(bin(x)){' - CAST(x = 0 AS int)' if zeros else ''})"
    head = text("_widths", f"_b -> lpad('1', _b + {zeros}, {_ZEROS})")
    held = f"(octet_length(_head) - {zeros} * size(_widths))"  # bits of a lane
    lane = lambda at: f"CAST(rpad({text('_widths', f'(_b, _i) -> lpad(bin(get(_v, _i * {k} + {at})), _b, {_ZEROS})')}, _groups * 32, {_ZEROS}) AS binary)"
    group = f"concat({', '.join(_hex_sql(f'get(_lanes, {at})', '_g', 32) for at in range(k))})"
    body = let_sql("_lanes", f"array({', '.join(map(lane, range(k)))})", f"unhex({text(upto_sql('_groups'), f'_g -> {group}')})")
    body = let_sql("_groups", f"CAST(({held} + 31) div 32 AS int)", body)
    back = let_sql("_back", f"lpad(reverse(_head), CAST((octet_length(_head) + 7) div 8 * 8 AS int), {_ZEROS})", _unbits_sql("_back"))
    coded = let_sql("_head", head, both(f"octet_length(_head) + {held} * {k}", f"concat({body}, {back})"))
    return let_sql("_v", full, let_sql("_widths", tops, coded))


def _coded(values: Column, codec: Codec) -> Column:
    """(code_bits, payload) of an array of values, plain or in byte codes. Every array and text is made once, in time linear in the chunk."""
    from ..functions.bits import eff_bytes, lead_zero_bytes

    k = codec.lanes
    n = F.size(values)
    text = lambda array, one: F.array_join(F.transform(array, one), "")
    both = lambda bits, payload: F.struct(bits.cast("long").alias("code_bits"), payload.alias("payload"))
    if codec.name == "plain":
        return both(n * 32, F.unhex(text(values, lambda x: F.lpad(F.hex(x), 8, "0"))))
    full = F.concat(values, F.array_repeat(F.lit(0).cast("long"), F.pmod(-n, F.lit(k))))  # tail blocks are filled up
    field = lambda x: F.lpad(F.bin(lead_zero_bytes(x).cast("long")), 2, "0")
    kept = lambda x: F.lpad(F.hex(x), eff_bytes(x) * 2, F.lit("0"))
    # Fill-up zeros of byte_trim, ten bits each, are stored but aren't part of the code.
    unpaid = F.pmod(-n, F.lit(k)) * (10 if codec.name == "byte_trim" else 0)
    bits = lambda head, body: F.octet_length(head) + F.octet_length(body) * 4 - unpaid
    return let(full, lambda v: let(text(v, field), lambda head: let(text(v, kept), lambda body: both(bits(head, body), F.concat(_unbits(head), F.unhex(body))))))


def encode_sql(df: DataFrame, codec: Codec, chunk_values: int = CHUNK_VALUES, part: str | None = None) -> DataFrame:
    """The same chunk rows by built-in functions: plain, byte codes with all masks ahead, elias_gamma and shared prefixes.

    One shuffle by sequence and chunk; text of bits or hex digits is built per chunk, so this is a partner to compare with, and a
    fallback without Python. Values must not be null. With a column ``part``, see encode(), chunks are cut from runs of up to
    SPAN_VALUES values of a part, as few groups are gathered without sorting rows.
    """
    plus_one = codec.name == "elias_gamma" and codec.transform == "plus_one"
    if (codec.transform != "none" and not plus_one) or codec.width != 32:
        raise ValueError("the catalyst engine codes 32-bit values without transforms, and elias_gamma of x + 1")
    if chunk_values % codec.lanes:
        raise ValueError("chunk_values must be a multiple of k")
    if codec.name not in ("plain", "byte_trim", "lane_byte_trim", "elias_gamma", "shared_gamma", "shared_gamma0"):
        raise ValueError(f"the catalyst engine has no {codec.name}")
    if codec.mask_batch and codec.name in ("byte_trim", "lane_byte_trim"):
        raise ValueError("the catalyst engine stores all masks of a chunk ahead")
    from ..functions.bits import validate_domain

    known = F.coalesce(validate_domain(F.col("value")), F.raise_error(F.lit("the catalyst engine codes no nulls")).cast("long"))
    rows = df.select(F.col("seq_id").cast("string").alias("seq_id"), F.col("pos").cast("long").alias("pos"), known.alias("value"), *([part] if part else []))
    ids = ["seq_id", "chunk_id"]
    # One number holds the place in the chunk or span and the value, so these are gathered and sorted as arrays of numbers.
    span = chunk_values * max(SPAN_VALUES // chunk_values, 1) if part else chunk_values
    origin = F.col("chunk_id") * F.lit(span)
    packed = F.shiftleft(F.col("pos") - origin, 32).bitwiseOR(F.col("value"))
    placed = with_chunks(rows, span).groupBy(*ids, *([part] if part else [])).agg(F.sort_array(F.collect_list(packed)).alias("rows"))
    place = lambda at: F.shiftright(F.element_at("rows", at), 32)
    gaps = F.raise_error(F.concat(F.lit("positions of sequence "), F.coalesce("seq_id", F.lit("null")), F.lit(" have gaps or repeat in chunk "), F.col("chunk_id").cast("string")))
    whole = F.when(place(-1) - place(1) + 1 == F.size("rows"), F.size("rows")).otherwise(gaps.cast("int"))
    if part:
        first, cut = "shiftright(rows[0], 32)", f"_c * {chunk_values}"
        piece = f"slice(rows, CAST(greatest({cut} - {first}, 0) AS int) + 1, CAST(least({cut} + {chunk_values} - {first}, {chunk_values}) AS int))"
        pieces = f"inline(transform(sequence({first} div {chunk_values}, ({first} + _n - 1) div {chunk_values}), _c -> named_struct('_c', _c, '_rows', {piece})))"
        placed = placed.select(*ids, "rows", whole.alias("_n")).select(*ids, F.expr(pieces))
        placed = placed.select("seq_id", (F.col("chunk_id") * (span // chunk_values) + F.col("_c")).alias("chunk_id"), F.col("_rows").alias("rows"))
        origin, whole = F.col("chunk_id") * F.lit(chunk_values), F.size("rows")
        place = lambda at: F.shiftright(F.element_at("rows", at), 32) % chunk_values
    values = F.transform("rows", lambda r: r.bitwiseAND(F.lit(0xFFFFFFFF)))
    chunks = placed.select(*ids, (origin + place(1)).alias("first_pos"), whole.alias("n"), values.alias("values"))
    coded = F.expr(_gamma_sql(codec)) if "gamma" in codec.name else let(F.col("values"), lambda v: _coded(v, codec))
    chunks = chunks.select(*ids, "first_pos", "n", F.array_min("values").alias("min_value"), F.array_max("values").alias("max_value"), coded.alias("c"))
    return chunks.select(
        "seq_id", "chunk_id", "first_pos", "n", F.lit(codec.name).alias("codec"), F.lit(codec.k).alias("k"), F.lit(32).alias("width"), F.lit(0).alias("mask_batch"),
        F.lit(0).cast("long").alias("base"), F.lit(codec.transform).alias("transform"), "min_value", "max_value", F.lit(0).alias("null_count"),
        "c.code_bits", "c.payload", F.lit(None).cast("binary").alias("nulls"), F.crc32("c.payload").alias("crc"),
    )


def decode_sql(chunks: DataFrame) -> DataFrame:
    """(seq_id, pos, value) by built-in functions, in time linear in the chunk: per chunk an array of its payload's 32-bit words,
    one of sizes and one of places, from which each value is taken by shifts.

    Any byte code with all masks ahead, plain values and shared prefixes, of 32 bits, without nulls or transforms.
    """
    byte = F.col("codec").isin("byte_trim", "lane_byte_trim")
    shared = F.col("codec").isin("shared_gamma", "shared_gamma0")
    plain = (F.col("transform") == "none") & (F.col("width") == 32) & (F.col("null_count") == 0) & ((F.col("mask_batch") == 0) | ~byte)
    same = F.crc32("payload") == F.col("crc")
    checked = F.when((byte | shared | (F.col("codec") == "plain")) & plain & same, F.col("payload")).otherwise(
        F.raise_error(F.concat(F.lit("the catalyst engine can't decode a chunk of "), F.col("seq_id"))).cast("binary")
    )
    lanes = F.when(F.col("codec") == "byte_trim", F.lit(4)).otherwise(F.col("k"))
    least = F.when(F.col("codec") == "shared_gamma0", F.lit(0)).otherwise(F.lit(1))  # bits of a value at least
    rows = chunks.select("seq_id", "first_pos", "n", "codec", lanes.alias("k"), F.ceil(F.col("n") / lanes).cast("int").alias("blocks"), least.alias("least"), checked.alias("payload"))
    number = lambda binary: F.conv(F.hex(binary), 16, 10).cast("long")
    held = F.col("blocks") * F.col("k")

    # Bytes kept of each value, from the masks.
    mask = "shiftright(get(_words, shiftright(i, 4)), 30 - 2 * (i & 15))"
    kept = f"transform({upto_sql('blocks * k')}, i -> CAST(4 - ({mask} & 3) AS int))"
    # Bits of each block's values, from the prefixes, which are read backward from the payload's end. Words take k bits for each
    # bit of a block's size, so prefixes are one of k + 1 bits at most, and one more a block in shared_gamma0: only that end is
    # made into text.
    bits = f"array_join(transform(slice(_words, _skipped + 1, size(_words)), w -> lpad(bin(w), 32, {_ZEROS})), '')"
    backward = f"reverse(substring({bits}, 1, (octet_length(payload) - _skipped * 4) * 8))"
    widths = f"transform(slice(split({backward}, '1', blocks + 1), 1, blocks), z -> length(z) + least)"
    skipped = "greatest(CAST((octet_length(payload) + 3) div 4 - (octet_length(payload) * 8 div (k + 1) + blocks) div 32 - 2 AS int), 0)"
    sizes = f"CASE WHEN codec LIKE '%byte_trim' THEN {kept} WHEN codec LIKE 'shared%' THEN {let_sql('_skipped', skipped, widths)} ELSE CAST(array() AS array<int>) END"
    parts = let_sql("_sizes", sizes, f"named_struct('words', _words, 'sizes', _sizes, 'at', {offsets_sql('_sizes')})")
    words = f"transform({upto_sql('octet_length(_p) div 4')}, i -> CAST(conv(hex(substring(_p, i * 4 + 1, 4)), 16, 10) AS bigint))"
    whole = "concat(payload, unhex('000000'))"  # the last word may be short
    rows = rows.withColumn("p", F.expr(let_sql("_words", let_sql("_p", whole, words), parts)))
    # From here on all is in generated code, one step a projection, so that no part is worked out twice.
    rows = rows.select("seq_id", "first_pos", "codec", "k", "blocks", "payload", "p", F.explode(_upto(F.col("n"))).alias("i"))
    i, k = F.col("i"), F.col("k")
    word = lambda at: F.coalesce(F.get(F.col("p.words"), at), F.lit(0).cast("long"))
    shift = lambda name, c, by: F.call_function(name, c, by)
    rows = rows.withColumn("block", F.expr("cast(i div k AS int)"))
    place = F.when(byte, i).otherwise(F.col("block"))
    rows = rows.withColumns({"size": F.get(F.col("p.sizes"), place), "start": F.get(F.col("p.at"), place), "lane": i - F.col("block") * k})
    rows = rows.withColumn("word_at", F.shiftright("start", 5) * k + F.col("lane"))
    # Kept bytes follow the masks of two bits.
    trimmed = number(F.substring("payload", F.ceil(held / 4).cast("int") + F.col("start") + 1, F.col("size")))
    # A field may run over word groups: the lane's own words, side by side.
    side = shift("shiftleft", word(F.col("word_at")), F.lit(32)).bitwiseOR(word(F.col("word_at") + k))
    field = shift("shiftrightunsigned", shift("shiftleft", side, F.col("start").bitwiseAND(F.lit(31))), 64 - F.col("size"))
    value = F.when(F.col("codec") == "plain", word(i)).when(byte, trimmed).when(F.col("size") == 0, F.lit(0).cast("long")).otherwise(field)
    return rows.select("seq_id", (F.col("first_pos") + i).alias("pos"), value.alias("value"))
