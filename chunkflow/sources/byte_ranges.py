"""A data source for files as segment rows: ``spark.read.format("byte_ranges").option("path", ..)``.

Each input partition is a batch of adjacent segments of one file and reads its own bytes and one halo; the driver only asks for file sizes. Option ``body``
= false reads no bytes: one row per file, for the lengths. Paths
may carry any scheme that pyarrow's filesystems know (no scheme: local, seen by all executors)."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SHAPE = "stream_id string, seg_no int, seg_start long, seg_len long, base long, n_bytes long, body binary"


@dataclass
class ByteRange(InputPartition):
    path: str
    n_bytes: int
    start: int
    length: int
    seg_no: int


def open_path(path: str):
    from pyarrow import fs

    if "://" not in path and not path.startswith("file:"):
        return fs.LocalFileSystem(), path
    if path.startswith("file:") and "://" not in path:
        path = path.replace("file:", "file://", 1)
    return fs.FileSystem.from_uri(path)


class ByteRangeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"]
        self.segment = int(options.get("segmentbytes", options.get("segmentBytes", 1 << 20)))
        self.batch = int(options.get("batch", 4))
        self.halo = int(options.get("halo", 255))
        self.body = str(options.get("body", "true")).lower() != "false"

    def partitions(self):
        from pyarrow import fs

        system, root = open_path(self.path)
        info = system.get_file_info(root)
        files = [info] if info.type == fs.FileType.File else sorted((f for f in system.get_file_info(fs.FileSelector(root, recursive=True)) if f.type == fs.FileType.File and not f.base_name.startswith((".", "_"))), key=lambda f: f.path)
        step = self.segment * self.batch if self.body else max([1, *(f.size for f in files)])
        prefix = self.path[: self.path.index(root)] if root in self.path else ""
        return [ByteRange(prefix + f.path, f.size, at, min(step, f.size - at), at // self.segment) for f in files for at in range(0, f.size, step)]

    def read(self, part: ByteRange):
        if not self.body:
            yield self._row(part, b"")
            return
        system, root = open_path(part.path)
        with system.open_input_file(root) as f:
            f.seek(part.start)
            body = f.read(part.length + self.halo)
        yield self._row(part, body)

    @staticmethod
    def _row(part: ByteRange, body: bytes) -> pa.RecordBatch:
        cols = [[part.path], [part.seg_no], [part.start], [part.length], [part.start], [part.n_bytes], [body]]
        kinds = [pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["stream_id", "seg_no", "seg_start", "seg_len", "base", "n_bytes", "body"])


class ByteRanges(DataSource):
    @classmethod
    def name(cls) -> str:
        return "byte_ranges"

    def schema(self) -> str:
        return SHAPE

    def reader(self, schema) -> ByteRangeReader:
        return ByteRangeReader(dict(self.options))
