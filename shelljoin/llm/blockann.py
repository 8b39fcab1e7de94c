"""Nearest neighbours by cosine: a block matrix join on int8 with error bounds.

Every vector is scaled to unit length and rounded to int8 with a scale of its own;
the length of what rounding lost is kept. For a tile of candidates against all
queries of a group, the int8 products give each cosine within a bound that follows
from those two lengths. A pair survives if its upper bound reaches the k-th best
lower bound; survivors are recomputed in double precision from the original
vectors and merged into the query's heap. So nothing within reach is lost: the
answer is exact, recall 1.

Defined results: null, zero or non-finite vectors and null ids take no part.
Repeated rows each count; a query's own row is any with its id. Other lengths than
the query's do not score. Fewer than k candidates: all. Empty tables: no rows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import TopK, search, vectors

TILE_ROWS = 2048
#: Rounding of the double arithmetic in the bounds themselves.
SLACK = 1e-9
#: Float products of int8 values add exactly up to so many terms (127 * 127 * 1024 < 2^24).
EXACT_TERMS = 1024


def scaled(m: np.ndarray) -> np.ndarray:
    """Rows divided by their largest component, so that squares neither overflow nor vanish."""
    return m / np.abs(m).max(axis=1, keepdims=True)


def int8_form(m: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(int8 values as floats, scale, length of the rounded vector, length of the error) of each row."""
    x = scaled(m)
    unit = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
    scale = np.abs(unit).max(axis=1) / 127
    q = np.rint(unit / scale[:, None])
    back = q * scale[:, None]
    return q.astype(np.float32), scale, np.sqrt((back**2).sum(axis=1)), np.sqrt(((unit - back) ** 2).sum(axis=1))


def products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a @ b.T of int8 values, exact, in doubles."""
    out = np.zeros((len(a), len(b)))
    for i in range(0, a.shape[1], EXACT_TERMS):
        out += a[:, i : i + EXACT_TERMS] @ b[:, i : i + EXACT_TERMS].T
    return out


def cosines(x: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Cosines of one vector with some others, each in the same order of additions."""
    x = x / np.abs(x).max()
    rows = scaled(rows)
    return (rows * x).sum(axis=1) / (np.sqrt((x * x).sum()) * np.sqrt((rows * rows).sum(axis=1)))


def nearest(candidates: DataFrame, queries: DataFrame, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: the k largest cosines of each query."""
    pick = lambda df: df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("v"))
    alive = lambda ids, m: (ids[z], m[z]) if m.shape[1] and (z := np.abs(m).max(axis=1) > 0).any() else (ids[:0], m[:0])

    def shard(group, batches):
        asked = {d: alive(*x) for d, x in group.items()}
        forms = {d: int8_form(m) for d, (ids, m) in asked.items() if len(ids)}
        # Queries without length keep their place, with nothing found.
        where = {d: np.flatnonzero(np.abs(group[d][1]).max(axis=1) > 0) for d in forms}
        top = {d: TopK(len(ids), k, np.float64) for d, (ids, _) in group.items()}
        for batch in batches:
            for all_ids, all_m in vectors(batch):
                d = all_m.shape[1]
                if d not in forms:
                    continue
                all_ids, all_m = alive(all_ids, all_m)
                own, asked_m = asked[d]
                qi, qs, ql, qe = forms[d]
                for i in range(0, len(all_ids), TILE_ROWS):
                    ids, m = all_ids[i : i + TILE_ROWS], all_m[i : i + TILE_ROWS]
                    ci, cs, cl, ce = int8_form(m)
                    near = products(qi, ci)
                    near *= qs[:, None]
                    near *= cs[None, :]
                    near[own[:, None] == ids[None, :]] = -np.inf
                    # |x.y - x'y'| <= |x - x'| |y| + |x'| |y - y'|
                    error = qe[:, None] + ql[:, None] * ce[None, :] + SLACK
                    for q in range(len(own)):
                        upper = near[q] + error[q]
                        bar = top[d].threshold(where[d][q])
                        if bar is None:
                            lower = near[q] - error[q]
                            bar = np.partition(lower, len(lower) - k)[len(lower) - k] if len(lower) > k else -np.inf
                        live = np.flatnonzero((upper >= bar - SLACK) & (near[q] > -np.inf))
                        if len(live):
                            top[d].offer(where[d][q], ids[live], cosines(asked_m[q], m[live]))
        return top

    return search(pick(candidates), pick(queries), k, "double", shard)
