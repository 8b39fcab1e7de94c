"""What the training-data operators share: scratch tables, Arrow views, sizes."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import time
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder the cluster names; a folder of our own only in one process (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = tempfile.mkdtemp(prefix="scratch-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


#: Paths of scratch tables that were made and not discarded, oldest first.
scratch_made: list[str] = []


def scratch_path(spark: SparkSession) -> str:
    scratch_made.append(f"{scratch_root(spark)}/table-{uuid.uuid4().hex}")
    return scratch_made[-1]


def materialize(df: DataFrame) -> DataFrame:
    """Cut the lineage: write df to the shared scratch folder and read it again.

    A lost executor later costs a re-read of files, never a rerun of the work behind them."""
    spark = df.sparkSession
    path = scratch_path(spark)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch = path
    return out


def forget(*tables: DataFrame) -> None:
    """Deletes materialized tables that nothing reads any more."""
    for df in tables:
        discard(df.sparkSession, df.scratch)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, with underscores before those that df has, in whatever case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def without(df: DataFrame, *names: str) -> DataFrame:
    """df less the columns of these names, in whatever case: what an operator returns takes their place."""
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c.lower() not in {n.lower() for n in names}])


def discard(spark: SparkSession, path: str) -> None:
    """Deletes a scratch table that nothing reads any more."""
    if path in scratch_made:
        scratch_made.remove(path)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def sweep(spark: SparkSession) -> None:
    """Lets the cluster delete shuffle files and broadcasts of plans that are gone; it does so when the driver collects its garbage.

    Python's hold on a plan ends first, and its end reaches the JVM a moment later."""
    for _ in range(2):
        gc.collect()
        time.sleep(0.2)
        spark._jvm.System.gc()


#: A key is hot with more than this share of the rows, so there are fewer hot keys than its inverse.
SHARE = 1000


def join_by_share(left: DataFrame, right: DataFrame, keys: list[str], total: int) -> DataFrame:
    """left joined with right on keys, without right's k.

    right has one row for each key, and in k how many rows left has of it; total is the
    number of left's rows. Rows with a hot key stay where they are and get right's row by
    a broadcast of fewer than SHARE rows, so that no task gets all of a key."""
    hot = F.col("k") * SHARE > total
    often, seldom = right.filter(hot).drop("k"), right.filter(~hot).drop("k")
    here = left.join(F.broadcast(often), keys)
    return here.unionByName(left.join(F.broadcast(often.select(*keys)), keys, "left_anti").join(seldom, keys))


#: Estimated bytes from which an estimate is checked.
UNLIKELY = 1 << 44


def input_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of df; file sizes where df is a plain scan. No job runs."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def chunk_count(df: DataFrame, bytes_per_chunk: int = 2 << 20, least: int = 8) -> int:
    """How many chunks to deal the rows of df into, from its stored size; grows with the input.

    An estimate beyond UNLIKELY comes from joins or from rows without files; then texts are measured."""
    size = input_bytes(df)
    if size >= UNLIKELY:
        text = [F.coalesce(F.octet_length(f.name), F.lit(0)).cast("long") for f in df.schema if f.dataType.simpleString() == "string"]
        size = (df.agg(F.sum(sum(text, F.lit(0).cast("long")))).first()[0] or 0) // 2
    return int(max(least, size // bytes_per_chunk))


def task_count(df: DataFrame, bytes_per_task: int = 8 << 20, least: int = 12) -> int:
    """Tasks for a shuffle of about what df stores, so that no task's share grows with the input."""
    return max(least, chunk_count(df, bytes_per_task, 1))


def release() -> None:
    """Gives a worker's free memory back, for workers go on to other tasks."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


_libc = ctypes.CDLL(None)
_trim = getattr(_libc, "malloc_trim", None)
if hasattr(_libc, "mallopt"):  # large arrays go back to the system as soon as they are freed
    _libc.mallopt(-3, 4 << 20)  # M_MMAP_THRESHOLD
    _libc.mallopt(-1, 16 << 20)  # M_TRIM_THRESHOLD
    pa.set_memory_pool(pa.system_memory_pool())


def utf8_view(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string column without copying them: (data, offsets); null counts as empty."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if len(column) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def texts(column: pa.Array) -> list[str]:
    return [x or "" for x in column.to_pylist()]


def with_columns(batch: pa.RecordBatch, names: list[str]) -> list[pa.Array]:
    return [batch.column(batch.schema.get_field_index(n)) for n in names]


def slices(batch: pa.RecordBatch, text_at: int, most_bytes: int) -> Iterator[pa.RecordBatch]:
    """Parts of batch with at most most_bytes of text each, but at least one row."""
    _, off = utf8_view(batch.column(text_at))
    n, i = batch.num_rows, 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + most_bytes, side="right")) - 1)
        yield batch.slice(i, j - i)
        i = j


def extended(schema: T.StructType, ddl: str) -> T.StructType:
    """schema with more columns behind it."""
    return T.StructType([*schema.fields, *T.StructType.fromDDL(ddl).fields])


def remainder(column, modulus: int):
    """crc32 of the decimal text of an id, modulo."""
    return F.crc32(column.cast("string")) % modulus
