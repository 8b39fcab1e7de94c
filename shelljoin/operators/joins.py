"""Distance joins and the other joins around them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..geometry import sq_dist, sq_dist_min_image
from ..points import AXES, Box
from ..session import materialize
from ..shells import ShellSpec
from .periodic import check_radius, query_images
from .tiles import REACH, cell_counts, tree_pairs, with_reach


def _axes(prefix: str) -> list[str]:
    return [f"{prefix}{a}" for a in AXES]


def distance(box: Box | None, a: str = "h", b: str = "p") -> Column:
    if box is not None and box.periodic:
        return sq_dist_min_image(_axes(a), _axes(b), box.side)
    return sq_dist(_axes(a), _axes(b))


def prefixed(df: DataFrame, prefix: str, keep: tuple[str, ...]) -> DataFrame:
    return df.select(*keep, *[F.col(a).alias(f"{prefix}{a}") for a in AXES])


#: Pairs of a halo and a point that a nested loop may look at.
NESTED_PAIRS = 10**11


def too_many(halos: DataFrame, points: DataFrame) -> bool:
    """Whether a nested loop would look at more than NESTED_PAIRS pairs."""
    return halos.count() * points.count() > NESTED_PAIRS


def spread(points: DataFrame) -> DataFrame:
    """A small table over all cores, for a nested loop has as many tasks as the side that isn't broadcast."""
    return points.repartition(points.sparkSession.sparkContext.defaultParallelism)


def theta_pairs(halos: DataFrame, points: DataFrame, r, box: Box | None, keep: tuple[str, ...] = ()) -> DataFrame:
    """All pairs closer than r, by a nested loop: for small inputs and as the yardstick.

    Beyond NESTED_PAIRS the loops run over cells: all halos of a block with all points of the cells in its reach."""
    check_radius(r, box)
    if too_many(halos, points):
        return grid_pairs(halos, points, r, box, keep)
    h, p = prefixed(halos, "h", ("halo_id",)), spread(prefixed(points, "p", keep))
    d2 = distance(box)
    return h.join(p, d2 < r * r).select("halo_id", *keep, d2.alias("d2"))


def _cells(box: Box, r) -> int:
    """Cells along an axis, as many as leave each at least r wide."""
    return max(1, int(box.side // r))


def cell_index(column: Column, box: Box, n: int) -> Column:
    return F.floor((column - box.lo) * n / box.side).cast("int")


def joined_cells(halos: DataFrame, points: DataFrame, r, box: Box, keep: tuple[str, ...] = ()) -> DataFrame:
    """The same pairs by an equi-join on cubic cells at least r wide, also of a stream of points.

    Points stay one row; each halo is dealt to the at most 27 cells around it. A crowded cell
    is a skewed join key, which adaptive execution splits. Spark doesn't see that halos become 27
    times as many, so it must not choose to send them to all tasks through the driver."""
    check_radius(r, box)
    n = _cells(box, r)
    h, p = prefixed(halos, "h", ("halo_id",)), prefixed(points, "p", keep)
    for a in AXES:
        p = p.withColumn(f"c{a}", cell_index(F.col(f"p{a}"), box, n))
        near = [cell_index(F.col(f"h{a}"), box, n) + d for d in (-1, 0, 1)]
        if box.periodic:
            cells = F.array_distinct(F.array(*[F.pmod(c, F.lit(n)) for c in near]))
        else:
            cells = F.filter(F.array(*near), lambda c: (c >= 0) & (c < n))
        h = h.withColumn(f"c{a}", F.explode(cells))
    d2 = distance(box)
    return h.hint("merge").join(p, [f"c{a}" for a in AXES]).withColumn("d2", d2).filter(F.col("d2") < r * r).select("halo_id", *keep, "d2")


def images_of(halos: DataFrame, r, box: Box | None) -> DataFrame:
    """The halos' centres, in a periodic cell with their copies a side away."""
    check_radius(r, box)
    if box is not None and box.periodic:
        return query_images(halos, r, box)
    return halos.select("halo_id", *[F.col(a).alias(f"q{a}") for a in AXES], *[c for c in (REACH,) if c in halos.columns])


def grid_pairs(halos: DataFrame, points: DataFrame, r, box: Box | None, keep: tuple[str, ...] = (), nearest: int = 0) -> DataFrame:
    """The same pairs by cubic cells: points go to the tasks of a coarse division, halos to all that they reach, and
    a task compares blocks of halos with the cells around them. Nothing is sent through the driver but the division.

    With nearest, halos go only as far as their so many nearest can be, and rows beyond are left out."""
    if points.isStreaming:
        return joined_cells(halos, points, r, box, keep)
    if nearest and box is not None:
        halos = with_reach(points, halos, r, nearest, box)
    images = images_of(halos, r, box)
    if nearest and box is not None and box.periodic:
        for a in AXES:
            images = images.filter((F.col(f"q{a}") + F.col(REACH) >= box.lo) & (F.col(f"q{a}") - F.col(REACH) <= box.hi))
    return tree_pairs(points, images, r, keep, index="cells", nearest=nearest)


def grid_counts(halos: DataFrame, points: DataFrame, shells: ShellSpec, box: Box | None, wide: bool = False) -> DataFrame:
    """halo_id, shell, n by the same cells, without the pairs as rows; with wide the tasks' counts, a column for each shell."""
    found = cell_counts(points, images_of(halos, shells.outer, box), shells.outer, shells.int_r2, wide=wide)
    return found if wide else found.groupBy("halo_id", "shell").agg(F.sum("n").alias("n"))


def pairs_between(halos: DataFrame, points: DataFrame, r, box: Box | None, edges: list[int]) -> DataFrame:
    """d2, n: the pairs closer than r by squared distance, those between two edges next to each other added up at the lower one.

    For a join with ranges that begin and end at the edges: all pairs of a row fall in the same ranges. edges: whole numbers, r * r the largest."""
    edges = sorted({0, *edges})
    if edges[-1] != r * r:
        raise ValueError("the last edge must be the square of r")
    found = cell_counts(points, images_of(halos, r, box), r, edges[1:], whole=True).groupBy("shell").agg(F.sum("n").alias("n"))
    return found.select(F.element_at(F.lit(edges[:-1]).cast("array<long>"), F.col("shell") + 1).alias("d2"), "n")


def searched_pairs(halos: DataFrame, points: DataFrame, r, box: Box | None, keep: tuple[str, ...] = ()) -> DataFrame:
    """The same pairs by range searches in the packed tree, for each halo and its images in a periodic cell."""
    return tree_pairs(points, images_of(halos, r, box), r, keep)


def distance_join(halos: DataFrame, points: DataFrame, r, box: Box, how: str = "inner", method: str = "packed_tree", keep: tuple[str, ...] = ()) -> DataFrame:
    """Pairs closer than r; left keeps lone halos, semi and anti return halos with and without a pair."""
    make = {"packed_tree": searched_pairs, "cell_grid": grid_pairs, "merged_theta": theta_pairs}.get(method)
    if make is None:
        raise ValueError(f"unknown method {method}")
    pairs = make(halos, points, r, box, keep)
    if how == "inner":
        return pairs
    if how == "left":
        if method == "merged_theta" and not too_many(halos, points):
            return halos.select("halo_id").join(pairs, "halo_id", "left")
        return with_lone(halos, points, pairs, r, box)
    if how in ("semi", "anti"):
        return halos.join(pairs.select("halo_id").distinct(), "halo_id", f"left_{how}")
    raise ValueError(f"unknown join {how}")


def with_lone(halos: DataFrame, points: DataFrame, pairs: DataFrame, r, box: Box | None) -> DataFrame:
    """The left join of halos and their pairs by halo_id: the pairs as they leave their tasks, and the halos of which a count finds none.

    Where several halos have one halo_id each has the pairs of all; a halo without one has none."""
    often = halos.groupBy("halo_id").agg(F.count("*").alias("_times")).filter("halo_id IS NOT NULL AND _times > 1")
    out = pairs.filter("halo_id IS NOT NULL")
    if not often.isEmpty():
        out = out.join(often, "halo_id", "left").withColumn("_time", F.explode(F.sequence(F.lit(1), F.coalesce("_times", F.lit(1)).cast("int")))).select(*pairs.columns)
    some = cell_counts(points, images_of(halos.dropna(subset=["halo_id"]), r, box), r, [r * r]).select("halo_id").distinct()
    return out.unionByName(halos.select("halo_id").join(some, "halo_id", "left_anti"), allowMissingColumns=True)


def nearest_k(halos: DataFrame, points: DataFrame, k: int, r, box: Box, keep: tuple[str, ...]) -> DataFrame:
    """The k nearest points within r of each halo; ties by the kept columns."""
    order = Window.partitionBy("halo_id").orderBy("d2", *keep)
    return grid_pairs(halos, points, r, box, keep, k).withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


#: Vectors in one broadcast, and sides of the tiles of pairs that are looked at together.
VECTORS, TILE = 65_536, (256, 8192)


def _matrices(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix) for each vector length; rows with a null or a component that isn't finite are close to nothing."""
    batch = batch.filter(pa.array(np.asarray(batch.column(0).is_valid()) & np.asarray(batch.column(1).is_valid())))
    ids, v = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1)
    size, flat = v.value_lengths().to_numpy(zero_copy_only=False), v.flatten().to_numpy(zero_copy_only=False)
    start = np.cumsum(size) - size
    for n in np.unique(size).tolist():
        at = np.flatnonzero(size == n)
        m = flat[start[at][:, None] + np.arange(n)].astype(np.float64)
        good = np.isfinite(m).all(axis=1)
        yield ids[at[good]], m[good]


def _close(ids, m, others, n, limit: float) -> Iterator[pa.RecordBatch]:
    """Rows of pairs closer than limit: products of whole tiles leave few, whose components are then summed in order."""
    with np.errstate(over="ignore"):
        own, theirs = (m * m).sum(axis=1), (n * n).sum(axis=1)
    for i in range(0, len(m), TILE[0]):
        for j in range(0, len(n), TILE[1]):
            rows, columns = slice(i, i + TILE[0]), slice(j, j + TILE[1])
            size = own[rows, None] + theirs[columns]
            with np.errstate(over="ignore", invalid="ignore"):
                far = size - 2 * (m[rows] @ n[columns].T) >= limit + 1e-12 * m.shape[1] * size
            p, q = np.nonzero(~far)
            p, q = p + i, q + j
            keep = ids[p] != others[q]
            p, q, d2 = p[keep], q[keep], np.zeros(int(keep.sum()))
            with np.errstate(over="ignore"):
                for x, y in zip(m.T, n.T, strict=True):
                    d2 += (x[p] - y[q]) ** 2
            keep = d2 < limit
            yield pa.RecordBatch.from_arrays([pa.array(ids[p[keep]], pa.int64()), pa.array(others[q[keep]], pa.int64()), pa.array(d2[keep], pa.float64())], ["a", "b", "d2"])


def close_vectors(vectors: DataFrame, limit: float) -> DataFrame:
    """(a, b, d2) of all pairs of rows (id, array of double) with a squared distance below limit, both ways round.

    Too many axes for a tree: every pair is looked at, in tiles. One side is broadcast in groups of
    a bounded size, a pass over the other side each."""
    spark, rows = vectors.sparkSession, vectors.select(F.col(vectors.columns[0]).cast("long"), F.col(vectors.columns[1]).cast("array<double>"))

    def blocks(batches):
        for batch in batches:
            for ids, m in _matrices(batch):
                packed = [pa.array([x.tobytes()], pa.binary()) for x in (ids.astype(np.int64), m)]
                yield pa.RecordBatch.from_arrays([pa.array([len(ids)], pa.int64()), *packed], ["n", "ids", "m"])

    def one_pass(group: list) -> DataFrame:
        held = spark.sparkContext.broadcast(group)

        def run(batches):
            others = [(np.frombuffer(i, np.int64), np.frombuffer(m).reshape(n, -1)) for n, i, m in held.value]
            for batch in batches:
                for ids, m in _matrices(batch):
                    for their_ids, n in others:
                        if m.shape[1] == n.shape[1]:
                            yield from _close(ids, m, their_ids, n, limit)

        return rows.mapInArrow(run, "a long, b long, d2 double")

    out, group = spark.createDataFrame([], "a long, b long, d2 double"), []
    for row in rows.mapInArrow(blocks, "n long, ids binary, m binary").toLocalIterator():
        if row.n:
            group.append((row.n, bytes(row.ids), bytes(row.m)))
        if sum(x[0] for x in group) >= VECTORS:
            out, group = out.union(one_pass(group)), []
    return out.union(one_pass(group)) if group else out


def range_bucket_join(left: DataFrame, right: DataFrame, lkey: str, rkey: str, width: int) -> DataFrame:
    """Rows with abs(lkey - rkey) < width, as an equi-join on buckets of that width."""
    a = left.withColumn("_b", F.explode(F.array(*[F.floor(F.col(lkey) / width) + d for d in (-1, 0, 1)])))
    b = right.withColumn("_b", F.floor(F.col(rkey) / width))
    return a.join(b, "_b").filter(F.abs(F.col(lkey) - F.col(rkey)) < width).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, ltime: str, rtime: str, values: list[str], ties: list[str] | None = None) -> DataFrame:
    """left with the values of the last right row at or before its time; no pairs.

    Of right rows of one time the last by ties (values, if none are given) counts. Rows are dealt by
    ranges of time that follow their number, however many a day has, and each range starts from
    what the ranges before it end with: one row a range reaches the driver."""
    spark, order = left.sparkSession, ties or values
    rows = right.select(F.col(rtime).alias("_t"), F.lit(0).alias("_s"), F.struct(*order).alias("_o"), F.struct(*values).alias("_v"), *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns])
    asks = left.select(F.col(ltime).alias("_t"), F.lit(1).alias("_s"), F.lit(None).cast(rows.schema["_o"].dataType).alias("_o"), F.lit(None).cast(rows.schema["_v"].dataType).alias("_v"), *left.columns)
    both = rows.unionByName(asks)
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # A time of very many rows is cut by what else the row has.
    dealt = materialize(both.repartitionByRange(n, "_t", "_s", "_o", F.xxhash64(*left.columns)).withColumn("_part", F.spark_partition_id()))
    ends = dealt.filter("_s = 0").groupBy("_part").agg(F.max(F.struct("_t", "_o", "_v")).alias("_e")).select("_part", F.col("_e._v").alias("_v"))
    last, starts = None, []
    found = {row["_part"]: row["_v"] for row in ends.collect()}
    for part in range(n):
        starts.append((part, last))
        last = found.get(part, last)
    before = F.broadcast(spark.createDataFrame(starts, T.StructType([T.StructField("_part", T.IntegerType()), T.StructField("_before", rows.schema["_v"].dataType)])))
    window = Window.partitionBy("_part").orderBy("_t", "_s", "_o").rowsBetween(Window.unboundedPreceding, 0)
    own = dealt.withColumn("_own", F.last("_v", ignorenulls=True).over(window)).filter("_s = 1").join(before, "_part")
    return own.withColumn("_f", F.coalesce("_own", "_before")).select(*left.columns, *[F.col(f"_f.{v}").alias(v) for v in values])
