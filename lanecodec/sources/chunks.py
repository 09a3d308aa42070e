"""A Python data source for chunk tables: ``spark.read.format("intchunks")`` decodes as it reads.

Files hold chunk rows in Arrow IPC with a footer of extremes per file; ranges of value and equality of seq_id that Spark pushes
down skip files and chunks (needs spark.sql.python.filterPushdown.enabled). Filters are applied again by Spark.

Each commit adds an index of its own, so concurrent appends keep each other's rows. An overwrite names the indexes that it
replaces; of two at once both stay. ``vacuum`` removes replaced files and those of lost tasks. Empty tables read as no rows; null
values stay null; a chunk's seq_id may be null; repeated chunks give repeated rows. Paths are folders that are mounted everywhere
or addresses of a store that Arrow's file systems know.
"""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.ipc as ipc
from pyarrow import fs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage

from ..operators.chunkstore import CHUNK_SCHEMA, decode_chunk

VALUES = "seq_id string, pos long, value long"


def _store(path: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path or address, and the folder in it."""
    if path.startswith("file:") and not path.startswith("file://"):
        path = "file://" + path.removeprefix("file:")
    if "://" in path:
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), path


def _names(store: fs.FileSystem, folder: str) -> dict[str, float]:
    """Files of the folder with the second of their last change."""
    found = store.get_file_info(fs.FileSelector(folder, allow_not_found=True))
    return {f.base_name: (f.mtime_ns or 0) / 1e9 for f in found if f.type == fs.FileType.File}


def _indexes(names) -> list[str]:
    return sorted(x for x in names if x.startswith("_index-") and x.endswith(".json"))


def _live(store: fs.FileSystem, folder: str, names) -> dict[str, dict]:
    """The indexes that no other one replaces, by name."""
    found = {}
    for name in _indexes(names):
        with store.open_input_stream(f"{folder}/{name}") as f:
            found[name] = json.loads(f.read())
    gone = {x for index in found.values() for x in index["replaces"]}
    return {name: index for name, index in found.items() if name not in gone}


def vacuum(path: str, older_than: float = 86_400) -> list[str]:
    """Removes files that no live index names and that are older than so many seconds; returns their names.

    Younger files may belong to a write that hasn't committed yet.
    """
    store, folder = _store(path)
    names = _names(store, folder)
    live = _live(store, folder, names)
    kept = {x["path"] for index in live.values() for x in index["files"]} | set(live)
    gone = sorted(x for x, changed in names.items() if x not in kept and x.startswith(("chunks-", "_index-")) and time.time() - changed >= older_than)
    for x in gone:
        store.delete_file(f"{folder}/{x}")
    return gone


@dataclass
class _File(InputPartition):
    path: str


@dataclass
class _Written(WriterCommitMessage):
    path: str | None
    stats: dict | None


class ChunkReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"]
        self.low, self.high, self.seq_ids = None, None, None

    def pushFilters(self, filters: list) -> Iterator:
        for f in filters:
            column = getattr(f, "attribute", ("",))
            if column == ("value",) and isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                self.low = f.value if self.low is None else max(self.low, f.value)
            elif column == ("value",) and isinstance(f, (LessThan, LessThanOrEqual)):
                self.high = f.value if self.high is None else min(self.high, f.value)
            elif column == ("seq_id",) and isinstance(f, EqualTo):
                self.seq_ids = {f.value} if self.seq_ids is None else self.seq_ids & {f.value}
            yield f  # all are checked again after the read

    def _skips(self, stats: dict) -> bool:
        if self.seq_ids is not None and not self.seq_ids & set(stats["seq_ids"]):
            return True
        if self.low is None and self.high is None:
            return False
        if stats["max"] is None:
            return True
        return (self.low is not None and stats["max"] < self.low) or (self.high is not None and stats["min"] > self.high)

    def partitions(self) -> list[InputPartition]:
        store, folder = _store(self.path)
        live = _live(store, folder, _names(store, folder))
        if not live:
            raise FileNotFoundError(f"{self.path} holds no committed chunks")
        files = [x for index in live.values() for x in index["files"]]
        return [_File(x["path"]) for x in files if not self._skips(x)] or [_File("")]

    def read(self, partition: _File) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        store, folder = _store(self.path)
        with store.open_input_file(f"{folder}/{partition.path}") as f, ipc.open_file(f) as reader:
            for i in range(reader.num_record_batches):
                for row in reader.get_batch(i).to_pylist():
                    if self._skips({"seq_ids": [row["seq_id"]], "min": row["min_value"], "max": row["max_value"]}):
                        continue
                    values, valid = decode_chunk(row)
                    full, mask = values, None
                    if valid is not None:
                        full, mask = np.zeros(row["n"], np.int64), ~valid
                        full[valid] = values
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([row["seq_id"]] * row["n"], pa.string()), pa.array(np.arange(row["n"]) + row["first_pos"], pa.int64()), pa.array(full, pa.int64(), mask=mask)],
                        names=["seq_id", "pos", "value"],
                    )


class ChunkWriter(DataSourceArrowWriter):
    """Writes chunk rows; the index of files appears only when all tasks have succeeded, so lost tasks leave nothing visible."""

    def __init__(self, options: dict, overwrite: bool):
        self.path, self.overwrite = options["path"], overwrite

    def write(self, batches: Iterator[pa.RecordBatch]) -> _Written:
        store, folder = _store(self.path)
        store.create_dir(folder)
        name, stats, sink, file = f"chunks-{uuid.uuid4().hex}.arrow", None, None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            if sink is None:
                file = store.open_output_stream(f"{folder}/{name}")
                sink = ipc.new_file(file, batch.schema)
                stats = {"path": name, "seq_ids": set(), "min": None, "max": None}
            sink.write_batch(batch)
            rows = batch.select(["seq_id", "min_value", "max_value"]).to_pydict()
            stats["seq_ids"] |= set(rows["seq_id"])
            lows = [x for x in [stats["min"], *rows["min_value"]] if x is not None]
            highs = [x for x in [stats["max"], *rows["max_value"]] if x is not None]
            stats["min"], stats["max"] = min(lows, default=None), max(highs, default=None)
        if sink:
            sink.close()
            file.close()
            stats["seq_ids"] = sorted(stats["seq_ids"], key=lambda x: (x is not None, x or ""))
        return _Written(name if sink else None, stats)

    def commit(self, messages: list) -> None:
        store, folder = _store(self.path)
        store.create_dir(folder)
        index = {"replaces": _indexes(_names(store, folder)) if self.overwrite else [], "files": [m.stats for m in messages if m and m.path]}
        name = f"{folder}/_index-{uuid.uuid4().hex}.json"
        with store.open_output_stream(f"{name}.tmp") as f:
            f.write(json.dumps(index).encode())
        store.move(f"{name}.tmp", name)

    def abort(self, messages: list) -> None:
        store, folder = _store(self.path)
        for m in messages:
            if m and m.path:
                store.delete_file(f"{folder}/{m.path}")


class ChunkSource(DataSource):
    """Reading gives values (seq_id, pos, value); writing takes chunk rows."""

    @classmethod
    def name(cls) -> str:
        return "intchunks"

    def schema(self) -> str:
        return VALUES

    def reader(self, schema) -> ChunkReader:
        return ChunkReader(self.options)

    def writer(self, schema, overwrite: bool) -> ChunkWriter:
        return ChunkWriter(self.options, overwrite)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ChunkSource)


__all__ = ["CHUNK_SCHEMA", "ChunkSource", "register", "vacuum"]
