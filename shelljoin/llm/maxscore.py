"""Exact top-k inner-product search by MaxScore over term-major postings.

Vector components are terms. Each shard (a block of a partition's rows) keeps one
posting list a term with the least and greatest value in it. For a query, each
term's contribution is bounded from those; terms in order of the width of their
bounds split into non-essential ones, whose widths together cannot lift a row over
the k-th best score so far, and essential ones. Essential postings are traversed
for all rows; the others are probed, widest first, only for rows that can still
compete. Shards of a partition share the heap, so that the bar rises as they go;
partitions merge by query.

Defined results: a null id or vector, or a null or non-finite component, takes no
part. Repeated rows each count as a row; a query's own row is any with its id.
Vectors of other lengths than the query's do not score. Fewer than k candidates:
all of them. Empty tables: no rows. Components beyond the range of a long saturate."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import TopK, search, vectors

SHARD_ROWS = 4096
PROBE_TERMS = 8


def quantized(m: np.ndarray, scale: float) -> np.ndarray:
    with np.errstate(over="ignore"):
        return np.clip(np.floor(m * scale), -(2.0**63), 2.0**63 - 1024)


def scan_shard(postings: np.ndarray, ids: np.ndarray, queries: np.ndarray, own: np.ndarray, top: TopK) -> int:
    """Offers one shard's rows to every query; returns the number of postings read.

    postings: terms x rows; queries: queries x terms; own: the queries' ids."""
    terms, rows = postings.shape
    high, low, read = postings.max(axis=1), postings.min(axis=1), 0
    for q, weights in enumerate(queries):
        a, b = weights * high, weights * low
        floor, width = np.minimum(a, b), np.abs(a - b)
        bar, base = top.threshold(q), floor.sum()
        order = np.argsort(width, kind="stable")
        reach = np.cumsum(width[order])
        split = 0 if bar is None else int(np.searchsorted(reach, bar - base, side="left"))
        essential, rest = order[split:], order[:split][::-1]
        partial = weights[essential] @ postings[essential]
        read += len(essential) * rows
        live = np.flatnonzero(ids != own[q])
        score = partial[live]
        for i in range(0, len(rest), PROBE_TERMS):
            ahead = rest[i:]
            fits = score + (np.maximum(a, b)[ahead]).sum() >= bar
            live, score = live[fits], score[fits]
            if not len(live):
                break
            probe = ahead[:PROBE_TERMS]
            score = score + weights[probe] @ postings[np.ix_(probe, live)]
            read += len(probe) * len(live)
        if bar is not None:
            fits = score >= bar
            live, score = live[fits], score[fits]
        if len(live) > 4 * top.k:
            cut = np.partition(score, len(score) - top.k)[len(score) - top.k]
            fits = score >= cut
            live, score = live[fits], score[fits]
        if len(live):
            top.offer(q, ids[live], score)
    return read


def _exact_type(most: float):
    """Doubles hold the sums exactly below 2^53; beyond, Python's integers do."""
    return np.float64 if most < 2.0**53 else object


def topk(candidates: DataFrame, queries: DataFrame, k: int = 5, scale: float = 256.0, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: the k largest integer inner products of floor(scale * x)."""
    pick = lambda df: df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("v"))

    def shard(group, batches):
        asked = {d: (ids, quantized(m, scale)) for d, (ids, m) in group.items()}
        peak = {d: np.abs(m).max(initial=0.0) for d, (_, m) in asked.items()}
        top = {d: TopK(len(ids), k, object) for d, (ids, _) in asked.items()}
        for batch in batches:
            for ids, m in vectors(batch):
                d = m.shape[1]
                if d not in asked:
                    continue
                own, q = asked[d]
                for i in range(0, len(ids), SHARD_ROWS):
                    rows = quantized(m[i : i + SHARD_ROWS], scale)
                    kind = _exact_type(max(d, 1) * peak[d] * np.abs(rows).max(initial=0.0))
                    as_kind = (lambda x: x) if kind is np.float64 else np.vectorize(int, otypes=[object])
                    if d == 0:
                        for n in range(len(own)):
                            other = ids[i : i + SHARD_ROWS][ids[i : i + SHARD_ROWS] != own[n]]
                            top[d].offer(n, other, np.zeros(len(other), object))
                        continue
                    scan_shard(np.ascontiguousarray(as_kind(rows).T), ids[i : i + SHARD_ROWS], as_kind(q), own, top[d])
        for t in top.values():
            t.scores = [np.array([max(-(2**63), min(2**63 - 1, int(x))) for x in s], np.int64) for s in t.scores]
        return top

    return search(pick(candidates), pick(queries), k, "long", shard)
