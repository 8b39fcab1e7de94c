"""Connected components by alternating large and small stars, as joins and aggregates."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, join_by_share, materialize

#: Edges up to which one task ends what is left; beyond, rounds of joins do.
SMALL = 1 << 14


def small_components(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and the smallest node of each one's component."""
    node, at = np.unique(np.concatenate((u, v)), return_inverse=True)
    a, b, root = at[: len(u)], at[len(u) :], np.arange(len(node))
    while True:
        least = np.minimum(root[a], root[b])
        np.minimum.at(root, root[a], least)
        np.minimum.at(root, root[b], least)
        if (root == root[root]).all() and (root[a] == root[b]).all():
            return node, node[root]
        root = root[root]


def _end(batches):
    u, v = [], []
    for batch in batches:
        u.append(batch.column(0).to_numpy())
        v.append(batch.column(1).to_numpy())
    if u:
        node, root = small_components(np.concatenate(u), np.concatenate(v))
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(root)], ["node", "root"])


def components(edges: DataFrame) -> DataFrame:
    """node, root (the smallest node reachable) for every node of edges (u, v).

    Each round is cut off in the shared scratch folder. Minima aggregate before they
    shuffle, and what joins a hub's edges is broadcast, so no task gets all of a hub.
    Edges without a node are left out, repeated ones and loops count for nothing, and no
    edges give no rows."""
    e = materialize(edges.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    mark = None
    while True:
        now = e.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long")), F.bit_xor(F.xxhash64("u", "v"))).first()
        if now[0] <= SMALL:
            return e.repartition(1).mapInArrow(_end, "node long, root long")
        if now == mark:
            return e.select(F.col("u").alias("node"), F.col("v").alias("root")).union(e.select("v", "v").distinct())
        mark, total = now, now[0]
        both = e.union(e.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("k")).select("u", F.least("u", "m").alias("m"), "k")
        large = materialize(join_by_share(both, low, ["u"], 2 * total).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct())
        low = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("k"))
        small = join_by_share(large, low, ["u"], total).filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", "m"))
        before, e = e, materialize(small.filter("u <> v").distinct())
        forget(before, large)
