"""Trace files: fixed-size binary records of chunk references, as a Python data source that reads and writes.

A file holds records in the order they were written and is named by the lowest
and highest file_id inside, so that a filter on file_id skips whole files. Empty
partitions write no file; null fields are refused, as records have no room for them.
"""

from __future__ import annotations

import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage

SCHEMA = "file_id long, pos long, size int, fp string"
#: file_id, pos, size, SHA-1.
RECORD = struct.Struct("<qqi20s")
BATCH = 65_536


class TraceFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class TraceReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.low, self.high = path, None, None

    def partitions(self) -> list[InputPartition]:
        store, root = fs.FileSystem.from_uri(self.path)
        found = []
        for info in store.get_file_info(fs.FileSelector(root)):
            if info.base_name.startswith("trace_"):
                low, high = (int(x) for x in info.base_name.split("_")[1:3])
                if (self.high is None or low <= self.high) and (self.low is None or high >= self.low):
                    found.append(TraceFile(info.path))
        return found or [TraceFile("")]

    def read(self, partition: TraceFile) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        store, _ = fs.FileSystem.from_uri(self.path)
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.string()]
        with store.open_input_stream(partition.path) as f:
            while data := f.read(RECORD.size * BATCH):
                rows = [(i, p, s, h.hex()) for i, p, s, h in RECORD.iter_unpack(data)]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["file_id", "pos", "size", "fp"])


class PushingReader(TraceReader):
    """For sessions that offer filters to Python sources (spark.sql.python.filterPushdown.enabled)."""

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:  # noqa: N802, named by Spark
        """Bounds on file_id choose files; Spark still applies every filter to the rows."""
        for f in filters:
            if getattr(f, "attribute", None) == ("file_id",):
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual)):
                    self.low = f.value if self.low is None else max(self.low, f.value)
                if isinstance(f, (EqualTo, LessThan, LessThanOrEqual)):
                    self.high = f.value if self.high is None else min(self.high, f.value)
            yield f


class TraceWriter(DataSourceArrowWriter):
    def __init__(self, path: str):
        self.path = path

    def write(self, batches: Iterator[pa.RecordBatch]) -> WriterCommitMessage:
        store, root = fs.FileSystem.from_uri(self.path)
        store.create_dir(root, recursive=True)
        part, low, high = f"{root}/part_{uuid.uuid4().hex}", None, None
        with store.open_output_stream(part, compression=None) as f:
            for batch in batches:
                ids, pos, size, fp = (batch.column(c).to_pylist() for c in ("file_id", "pos", "size", "fp"))
                f.write(b"".join(RECORD.pack(i, p, s, bytes.fromhex(h)) for i, p, s, h in zip(ids, pos, size, fp)))
                if ids:
                    low, high = min(ids) if low is None else min(low, *ids), max(ids) if high is None else max(high, *ids)
        if low is None:
            store.delete_file(part)
        else:
            store.move(part, f"{root}/trace_{low}_{high}_{uuid.uuid4().hex}")
        return WriterCommitMessage()


class TraceSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "trace_files"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        """With option pushdown=true, one that takes filters; Spark refuses such a reader where sessions don't offer them."""
        kind = PushingReader if self.options.get("pushdown", "").lower() == "true" else TraceReader
        return kind(self.options["path"])

    def writer(self, schema, overwrite: bool) -> DataSourceArrowWriter:
        return TraceWriter(self.options["path"])
