"""A stated query set against all rows, in blocks.

Queries are packed into blocks, the blocks into groups of a bounded number of
bytes, and each group is broadcast to one map-only pass over the candidates.
Candidates are never shuffled; each partition hands back at most k rows a query,
which merge by query. Beyond one group the passes' results go to scratch tables,
so neither the broadcast nor the plan grows with the number of queries."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import scratch_path

#: Bound of one broadcast of queries.
GROUP_BYTES = 32 << 20
BLOCK_ROWS = 1024


def vectors(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix of doubles) for each vector length in a batch of (id, vector).

    Rows with a null id or vector, or a null or non-finite component, are left out."""
    ids, vec = batch.column(0), batch.column(1)
    keep = np.asarray(ids.is_valid()) & np.asarray(vec.is_valid())
    ids, vec = ids.filter(pa.array(keep)), vec.filter(pa.array(keep))
    if not len(ids):
        return
    ids = ids.to_numpy(zero_copy_only=False).astype(np.int64)
    flat = vec.flatten().to_numpy(zero_copy_only=False).astype(np.float64)  # a null component becomes NaN
    length = vec.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    start = np.concatenate(([0], np.cumsum(length)[:-1]))
    for d in np.unique(length):
        at = np.flatnonzero(length == d)
        m = flat[start[at][:, None] + np.arange(d)]
        good = np.isfinite(m).all(axis=1)
        if good.any():
            yield ids[at[good]], m[good]


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for ids, m in vectors(batch):
            for i in range(0, len(ids), BLOCK_ROWS):
                blob = pickle.dumps((ids[i : i + BLOCK_ROWS], m[i : i + BLOCK_ROWS]))
                yield pa.RecordBatch.from_arrays([pa.array([blob], pa.binary())], ["block"])


def query_groups(queries: DataFrame, most_bytes: int = GROUP_BYTES) -> Iterator[dict[int, tuple[np.ndarray, np.ndarray]]]:
    """Groups of query blocks, each {vector length: (ids, matrix)} and at most most_bytes and one block large."""
    held, size = [], 0
    for row in queries.mapInArrow(_packed, "block binary").toLocalIterator():
        held.append(pickle.loads(row.block))
        size += len(row.block)
        if size >= most_bytes:
            yield _grouped(held)
            held, size = [], 0
    if held:
        yield _grouped(held)


def _grouped(held):
    dims = sorted({m.shape[1] for _, m in held})
    return {d: tuple(np.concatenate(x) for x in zip(*(b for b in held if b[1].shape[1] == d), strict=True)) for d in dims}


class TopK:
    """The k best of what has been offered to each of n queries; ties go to the smaller id."""

    def __init__(self, n: int, k: int, dtype):
        self.k, self.ids, self.scores = k, [np.zeros(0, np.int64)] * n, [np.zeros(0, dtype)] * n

    def threshold(self, q: int):
        s = self.scores[q]
        return s[-1] if len(s) == self.k else None

    def offer(self, q: int, ids: np.ndarray, scores: np.ndarray) -> None:
        ids, scores = np.concatenate((self.ids[q], ids)), np.concatenate((self.scores[q], scores))
        best = np.lexsort((ids, -scores))[: self.k]
        self.ids[q], self.scores[q] = ids[best], scores[best]


def search(candidates: DataFrame, queries: DataFrame, k: int, score_type: str, shard: Callable) -> DataFrame:
    """query_id, rank, vec_id, score of the k best candidates of each query.

    shard(group, batches) -> {dim: TopK} scans one partition's batches for a group of queries."""
    spark, kind = candidates.sparkSession, pa.int64() if score_type == "long" else pa.float64()
    out, path = None, None
    schema = f"query long, query_id long, vec_id long, score {score_type}"
    for number, group in enumerate(query_groups(queries)):
        held = spark.sparkContext.broadcast(group)

        def scan(batches, held=held):
            group, base = held.value, 0
            for d, top in shard(group, batches).items():
                n = [len(x) for x in top.ids]
                if sum(n):
                    q = np.repeat(np.arange(len(n)), n)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(base + q), pa.array(group[d][0][q]), pa.array(np.concatenate(top.ids)), pa.array(np.concatenate(top.scores), kind)],
                        ["query", "query_id", "vec_id", "score"],
                    )
                base += len(n)

        found = candidates.mapInArrow(scan, schema)
        best = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")
        found = found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
        if number == 1:
            path = scratch_path(spark)
            out.write.parquet(path)
            before.unpersist()
        if number:
            found.write.mode("append").parquet(path)
            held.unpersist()
        out, before = found, held
    if out is None:
        return spark.createDataFrame([], f"query_id long, rank int, vec_id long, score {score_type}")
    return spark.read.parquet(path) if path else out
