"""Code lengths over windows of a stream, and chunks built from a stream.

Rows without a time are in no window; rows later than the watermark are dropped; an empty stream gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..codec import Codec
from ..functions.bits import cents, value_bits
from ..operators.chunkstore import CHUNK_SCHEMA, encode_chunk
from ..sources.tables import SCHEMAS

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def read_events(spark: SparkSession, folder: str, max_files: int | None = None) -> DataFrame:
    """A file stream of event rows in Parquet; ts is read as UTC, whatever the session's zone."""
    reader = spark.readStream.schema(SCHEMAS["events"])
    if max_files:
        reader = reader.option("maxFilesPerTrigger", max_files)
    micros = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)")
    return reader.parquet(folder).withColumn("ts", F.timestamp_micros(micros))


def window_cost(events: DataFrame, codec: Codec, kind: str = "tumbling", delay: str = "1 hour") -> DataFrame:
    """(start, end, n, bits) of the events' values in cents: "tumbling" days, "sliding" days every six hours, or a user's "session".

    Code lengths of single values need no order, so the state is one row of counts per window. Rows later than the watermark go.
    """
    rows = events.withWatermark("ts", delay).withColumn("bits", value_bits(F.greatest(cents(F.col("value")), F.lit(0).cast("long")), codec))
    sums = [F.count(F.lit(1)).alias("n"), F.sum("bits").alias("bits")]
    if kind == "session":
        grouped = rows.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(*sums)
        return grouped.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "bits")
    window = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "1 day", "6 hours")
    return rows.groupBy(window.alias("w")).agg(*sums).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "bits")


def distinct_events(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Events without repeats of event_id that arrive within the watermark; the state forgets ids after it."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


class ChunkBuilder(StatefulProcessor):
    """Keeps fewer than chunk_values pending values per key; a full buffer becomes a chunk, and a timer flushes a quiet one."""

    def __init__(self, codec: Codec, chunk_values: int, flush_ms: int):
        self.codec, self.chunk_values, self.flush_ms = codec, chunk_values, flush_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.pending = handle.getListState("pending", "value long")
        self.done = handle.getValueState("done", "chunks long, values long")

    def _emit(self, key: Any, values: list[int], chunks: int, first: int) -> tuple:
        return encode_chunk(str(key[0]), chunks, first, np.array(values, np.int64), None, self.codec)

    def _state(self) -> tuple[list[int], int, int]:
        chunks, first = self.done.get() if self.done.exists() else (0, 0)
        return [r[0] for r in self.pending.get()], chunks, first

    def _frame(self, rows: list[tuple]) -> pd.DataFrame:
        return pd.DataFrame(rows, columns=[c.split()[0] for c in CHUNK_SCHEMA.split(", ")])

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        held, chunks, first = self._state()
        out = []
        for frame in rows:
            ordered = frame.sort_values(["ts", "event_id"])
            held += ordered["value"].astype("int64").tolist()
            while len(held) >= self.chunk_values:
                part, held = held[: self.chunk_values], held[self.chunk_values :]
                out.append(self._emit(key, part, chunks, first))
                chunks, first = chunks + 1, first + len(part)
        self.pending.clear()
        for v in held:
            self.pending.appendValue((v,))
        self.done.update((chunks, first))
        for t in list(self.handle.listTimers()):
            self.handle.deleteTimer(t)
        if held:
            self.handle.registerTimer(timerValues.getCurrentWatermarkInMs() + self.flush_ms)
        if out:
            yield self._frame(out)

    def handleExpiredTimer(self, key: Any, timerValues: Any, expiredTimerInfo: Any) -> Iterator[pd.DataFrame]:
        held, chunks, first = self._state()
        if held:
            self.pending.clear()
            self.done.update((chunks + 1, first + len(held)))
            yield self._frame([self._emit(key, held, chunks, first)])


def stream_encode(events: DataFrame, codec: Codec, chunk_values: int = 4096, buckets: int = 64, flush_ms: int = 3_600_000, delay: str = "1 hour") -> DataFrame:
    """Chunk rows of the values in cents, by buckets of user_id. Needs the RocksDB state store."""
    value = F.greatest(cents(F.col("value")), F.lit(0).cast("long"))
    rows = events.withWatermark("ts", delay).select("ts", "event_id", value.alias("value"), F.pmod("user_id", F.lit(buckets)).alias("bucket"))
    return rows.groupBy("bucket").transformWithStateInPandas(ChunkBuilder(codec, chunk_values, flush_ms), CHUNK_SCHEMA, "Append", "eventTime")


def run_available(stream: DataFrame, folder: str, mode: str = "append", sink: str = "parquet") -> None:
    """Process what is there and stop; results in folder/out, progress in folder/progress, both shared and restartable."""
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/progress").trigger(availableNow=True)
    writer.format(sink).option("path", f"{folder}/out").start().awaitTermination()


def run_to_batches(stream: DataFrame, folder: str, mode: str = "complete") -> None:
    """As run_available for modes that replace rows: each batch overwrites the result, so a repeated batch changes nothing."""

    def put(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/progress").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
