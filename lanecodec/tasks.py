"""The three timed tasks and their uncompressed baselines."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from statistics import median

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .codec import Codec
from .operators.chunkstore import CHUNK_VALUES, check_engine, decode, encode, stored_bits, sum_encoded

TASKS = ("compress", "decompress", "sum")


def _noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def copy_plain(df: DataFrame, engine: str = "vector") -> DataFrame:
    """The uncompressed counterpart of (de)compression: pass Arrow batches through, or copy value by value."""

    check_engine(engine)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if engine == "vector":
                out = pa.array(batch.column(0).to_numpy(zero_copy_only=False).copy())
            else:
                out = pa.array([v for v in batch.column(0).to_pylist()], pa.int64())
            yield pa.RecordBatch.from_arrays([out], names=["value"])

    return df.select("value") if engine == "catalyst" else df.select("value").mapInArrow(run, "value long")


def sum_plain(df: DataFrame, engine: str = "vector") -> DataFrame:
    """The uncompressed counterpart of the sum over compressed values."""
    if engine == "catalyst":
        return df.agg(F.sum(F.col("value").cast("decimal(20,0)")).cast("decimal(38,0)").alias("total"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = 0
        for batch in batches:
            if engine == "vector":
                x = batch.column(0).to_numpy(zero_copy_only=False)
                total += (int((x >> 32).sum()) << 32) + int((x & 0xFFFFFFFF).sum())
            else:
                for v in batch.column(0).to_pylist():
                    total += v
        yield pa.RecordBatch.from_arrays([pa.array([str(total)])], names=["total"])

    parts = df.select("value").mapInArrow(run, "total string")
    return parts.agg(F.sum(F.col("total").cast("decimal(38,0)")).cast("decimal(38,0)").alias("total"))


def timed(action: Callable[[], None], repeats: int = 5, warm: bool = True) -> float:
    """Median seconds of repeated runs, after one to warm up unless told otherwise."""
    if warm:
        action()
    out = []
    for _ in range(repeats):
        begin = time.perf_counter()
        action()
        out.append(time.perf_counter() - begin)
    return median(out)


def run_task(task: str, codec: Codec, engine: str, df: DataFrame, chunk_values: int = CHUNK_VALUES, repeats: int = 3, presorted: bool = False, warm: bool = True) -> dict:
    """{task, codec, engine, n, stored_bits, seconds, mb_per_s} for a cached (seq_id, pos, value); MB of 4-byte values."""
    if task not in TASKS:
        raise ValueError(f"task must be one of {TASKS}")
    check_engine(engine)
    n = df.count()
    chunks = encode(df, codec, "vector" if engine == "catalyst" else engine, chunk_values, presorted=presorted).cache()
    bits = stored_bits(chunks).agg(F.sum("payload_bits")).first()[0]
    if task == "compress":
        chunks.unpersist()  # nothing of it may answer the timed runs
        seconds = timed(lambda: _noop(encode(df, codec, engine, chunk_values, presorted=presorted)), repeats, warm)
    elif task == "decompress":
        seconds = timed(lambda: _noop(decode(chunks, engine)), repeats, warm)
    else:
        seconds = timed(lambda: sum_encoded(chunks, engine).collect(), repeats, warm)
    chunks.unpersist()
    return {"task": task, "codec": str(codec), "engine": engine, "n": n, "stored_bits": bits, "seconds": seconds, "mb_per_s": 4 * n / seconds / 1e6}


def run_baseline(task: str, engine: str, df: DataFrame, repeats: int = 3) -> dict:
    """The same figures for plain values: a copy for (de)compression, a sum for the sum."""
    n = df.count()
    action = (lambda: sum_plain(df, engine).collect()) if task == "sum" else (lambda: _noop(copy_plain(df, engine)))
    seconds = timed(action, repeats)
    return {"task": task, "codec": "none", "engine": engine, "n": n, "stored_bits": 32 * n, "seconds": seconds, "mb_per_s": 4 * n / seconds / 1e6}


def speedups(rows: list[dict]) -> list[dict]:
    """Per task and codec: vector over scalar and catalyst bandwidth, vector over the plain baseline in Python and in the JVM.

    Rows of one task and codec must be of the same values; others are an error.
    """
    sizes: dict[str, set[int]] = {}
    for r in rows:
        sizes.setdefault(r["task"], set()).add(r["n"])
    if any(len(s) > 1 for s in sizes.values()):
        raise ValueError("rates of unequal samples aren't comparable")
    rate = {(r["task"], r["codec"], r["engine"]): r["mb_per_s"] for r in rows}
    over = lambda a, b: a / b if a and b else None
    out = []
    for task, codec in dict.fromkeys((t, c) for t, c, _ in rate if c != "none"):
        v = rate.get((task, codec, "vector"))
        row = {"task": task, "codec": codec}
        row |= {f"vector_over_{e}": over(v, rate.get((task, codec, e))) for e in ("scalar", "catalyst")}
        out.append(row | {"vector_over_plain": over(v, rate.get((task, "none", "vector"))), "vector_over_jvm_plain": over(v, rate.get((task, "none", "catalyst")))})
    return out


def kernel_bandwidth(task: str, codec: Codec, engine: str, values: np.ndarray, chunk_values: int = CHUNK_VALUES, repeats: int = 3) -> float:
    """MB/s of the kernels alone on one core, without Spark or transfer."""
    from . import kernels

    parts = [kernels.transform(values[i : i + chunk_values], codec.transform)[0] for i in range(0, len(values), chunk_values)]
    coded = [kernels.encode(p, codec) for p in parts]
    lists = [p.tolist() for p in parts]

    def compress() -> None:
        for p, q in zip(parts, lists):
            kernels.encode(p, codec) if engine == "vector" else kernels.encode_scalar(q, codec)

    def decompress() -> int:
        total = 0
        for p, c in zip(parts, coded):
            if engine == "vector":
                if task == "sum":
                    total += kernels.total(c, len(p), codec)
                else:
                    kernels.decode(c, len(p), codec)
            else:
                x = kernels.decode_scalar(c, len(p), codec)
                total += sum(x) if task == "sum" else 0
        return total

    return 4 * len(values) / timed(compress if task == "compress" else decompress, repeats) / 1e6
