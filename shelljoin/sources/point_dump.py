"""Points in flat binary files, as simulations dump them: `point_dump` as a Spark data source.

A record is 20 bytes, little-endian: id as a 64-bit integer, then x, y, z as 32-bit
floats. Files are read in ranges of whole records, from any file system that Arrow
knows. A task writes to a name of its own; only names of committed tasks are kept."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

RECORD = np.dtype([("id", "<i8"), ("x", "<f4"), ("y", "<f4"), ("z", "<f4")])
#: Records that a task reads, and that it holds at once.
SPLIT = 8 << 20
BATCH = 1 << 17
SUFFIX = ".points"


def _at(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path if ":" in path else f"file://{path}")


class Part(InputPartition):
    def __init__(self, path: str, start: int, count: int):
        super().__init__((path, start, count))


class Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        system, base = _at(self.path)
        out = []
        for file in sorted(system.get_file_info(fs.FileSelector(base)), key=lambda f: f.path):
            if file.path.endswith(SUFFIX):
                if file.size % RECORD.itemsize:
                    raise ValueError(f"{file.path} has part of a record at its end")
                n = file.size // RECORD.itemsize
                out += [Part(file.path, i, min(SPLIT, n - i)) for i in range(0, n, SPLIT)]
        return out

    def read(self, partition):
        path, start, count = partition.value
        with _at(self.path)[0].open_input_file(path) as file:
            for i in range(start, start + count, BATCH):
                n = min(BATCH, start + count - i)
                rows = np.frombuffer(file.read_at(n * RECORD.itemsize, i * RECORD.itemsize), RECORD)
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(rows[c])) for c in RECORD.names], list(RECORD.names))


class Written(WriterCommitMessage):
    def __init__(self, path: str):
        self.path = path


class Writer(DataSourceArrowWriter):
    def __init__(self, path: str):
        self.path = path

    def write(self, iterator):
        system, base = _at(self.path)
        system.create_dir(base, recursive=True)
        name = f"{base}/{uuid.uuid4().hex}.part"
        with system.open_output_stream(name) as file:
            for batch in iterator:
                rows = np.empty(batch.num_rows, RECORD)
                for c in RECORD.names:
                    rows[c] = batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False)
                file.write(rows.tobytes())
        return Written(name)

    def commit(self, messages):
        system, _ = _at(self.path)
        for m in messages:
            if m is not None:
                system.move(m.path, m.path.removesuffix(".part") + SUFFIX)

    def abort(self, messages):
        system, _ = _at(self.path)
        for m in messages:
            if m is not None:
                system.delete_file(m.path)


class PointDump(DataSource):
    @classmethod
    def name(cls):
        return "point_dump"

    def schema(self):
        return "id long, x float, y float, z float"

    def reader(self, schema):
        return Reader(self.options["path"])

    def writer(self, schema, overwrite):
        return Writer(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PointDump)
