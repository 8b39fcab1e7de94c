"""Tiles: the top of the packed tree, drawn from a sample in proportion, and its tasks.

Points go to their tile in one shuffle; halo images to every tile their query box
meets. Tiles hold disjoint points, so a halo's counts add over tiles. A tile that
the sample finds too full (equal points can't be cut apart) is salted: its points are
dealt to several tasks by a hash of the whole row, so that a task that runs again deals
them alike, and its images to all of them. A tile that very many images meet gets
several tasks too, each with all its points and some of the images."""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.insertion import build_insertion
from ..plans.packing import ceil_root
from ..plans.pages import all_pages, cell_pages, count_in_pages, pairs_in_pages, tree_pages
from ..plans.tree import build_arrays, build_scalar, count_shells_kernel, count_shells_scalar, frontier_descend
from ..points import AXES
from ..session import materialize
from ..shells import shell_names

#: Points in a tile, of all tiles that share a task, and points of a tile that the sample should have.
TILE_POINTS = 250_000
TASK_POINTS = 1_500_000
SAMPLED = 64
#: Images of a tile in one task where counts come out. Fewer lie less densely, and blocks of them reach more points.
IMAGE_ROWS = 300_000
#: The same where pairs come out, at least and at most: each further task of a tile has all its points again, so tiles
#: are cut in fewer tasks while these have over AGAIN times the points more, and more such tasks than two a core.
PAIR_IMAGES, PAIR_IMAGES_MOST, AGAIN = 25_000, 800_000, 0.25
#: Rows of counts in a batch that a task gives out.
COUNT_ROWS = 1 << 14
#: Pairs in a batch that a task gives out.
PAIR_ROWS = 1 << 16


@dataclass
class TileEdges:
    """Inner edges: of slabs, of each slab's strips, of each strip's cells; and tasks for each tile."""

    x: np.ndarray
    y: np.ndarray
    z: np.ndarray
    salts: np.ndarray

    @property
    def tiles(self) -> int:
        return len(self.salts)

    def _number(self, slab, strip, cell):
        return (slab * (self.y.shape[1] + 1) + strip) * (self.z.shape[2] + 1) + cell

    def tile_of(self, p: np.ndarray) -> np.ndarray:
        slab = np.searchsorted(self.x, p[:, 0], side="right")
        strip = (self.y[slab] <= p[:, 1:2]).sum(axis=1)
        return self._number(slab, strip, (self.z[slab, strip] <= p[:, 2:3]).sum(axis=1))

    def tiles_meeting(self, c: np.ndarray, r) -> tuple[np.ndarray, np.ndarray]:
        """(query, tile) for each tile that a query box meets."""
        q = np.arange(len(c))

        def spread(lo, hi):
            n = hi - lo + 1
            which = np.repeat(np.arange(len(n)), n)
            return which, np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)

        r = np.broadcast_to(np.asarray(r), len(c))
        which, slab = spread(np.searchsorted(self.x, c[:, 0] - r, side="right"), np.searchsorted(self.x, c[:, 0] + r, side="right"))
        q = q[which]
        count = lambda edges, v: (edges <= v[:, None]).sum(axis=1)
        which, strip = spread(count(self.y[slab], c[q, 1] - r[q]), count(self.y[slab], c[q, 1] + r[q]))
        q, slab = q[which], slab[which]
        which, cell = spread(count(self.z[slab, strip], c[q, 2] - r[q]), count(self.z[slab, strip], c[q, 2] + r[q]))
        return q[which], self._number(slab[which], strip[which], cell)

    def joined(self, each: int) -> JoinedTiles:
        """The same tiles, of which up to each along every axis go to one task; a salted tile goes alone."""
        shape = (len(self.x) + 1, self.y.shape[1] + 1, self.z.shape[2] + 1)
        cube = np.ravel_multi_index(tuple(i * -(-n // each) // n for i, n in zip(np.indices(shape).reshape(3, -1), shape, strict=True)), shape)
        task = np.unique(np.where(self.salts > 1, self.tiles + np.arange(self.tiles), cube), return_inverse=True)[1].reshape(-1)
        salts = np.ones(int(task.max()) + 1, np.int64)
        salts[task] = self.salts
        return JoinedTiles(self.x, self.y, self.z, salts, task)


@dataclass
class JoinedTiles(TileEdges):
    """Tiles that share tasks: an image goes once to each task of which it meets a tile. Salts are those of the tasks."""

    task: np.ndarray

    def tiles_meeting(self, c: np.ndarray, r) -> tuple[np.ndarray, np.ndarray]:
        q, tile = super().tiles_meeting(c, r)
        return np.divmod(np.unique(q * self.tiles + self.task[tile]), self.tiles)


def neighbours(spark, edges: TileEdges, points: int) -> int:
    """Tiles along an axis that share a task: no more points than TASK_POINTS, and still some tasks for each core."""
    most = min(TASK_POINTS * edges.tiles / max(points, 1), edges.tiles / (4 * spark.sparkContext.defaultParallelism))
    return next(n for n in range(max(1, int(most)), 0, -1) if n == 1 or n**3 <= most)


def sampled_tiles(points: DataFrame, tile_points: int = TILE_POINTS) -> TileEdges:
    """Edges for tiles of about tile_points. The sample is drawn and cut in tasks; the driver gets numbers by tile."""
    n = points.count()
    tiles = -(-n // tile_points)
    if tiles <= 1:
        return TileEdges(np.zeros(0), np.zeros((1, 0)), np.zeros((1, 1, 0)), np.ones(1, np.int64))
    each = ceil_root(tiles, 1, 3)
    cut = np.arange(1, each) / each
    sample = materialize(points.select(*AXES).sample(min(1.0, SAMPLED * each**3 / n), seed=7))
    x = np.array(sample.approxQuantile("x", cut.tolist(), 0.1 / each)) if each > 1 else np.zeros(0)

    def edges(v):
        return np.quantile(v, cut, method="lower") if len(v) else np.zeros(each - 1)

    def with_slab(batches):
        for batch in batches:
            slab = np.searchsorted(x, batch.column(0).to_numpy(), side="right")
            yield pa.RecordBatch.from_arrays([pa.array(slab), *batch.columns], ["slab", *AXES])

    def cut_slab(group: pa.Table) -> pa.Table:
        p = _matrix(group, AXES)
        y = edges(p[:, 1])
        strip = (y <= p[:, 1:2]).sum(axis=1)
        z = [edges(p[strip == j][:, 2]) for j in range(each)]
        cell = (np.array(z)[strip] <= p[:, 2:3]).sum(axis=1)
        n = np.bincount(strip * each + cell, minlength=each * each)
        return pa.table({"slab": group.column("slab")[:1], "y": pa.array([y.tolist()], pa.list_(pa.float64())), "z": pa.array([np.concatenate(z).tolist()], pa.list_(pa.float64())), "n": pa.array([n.tolist()], pa.list_(pa.int64()))})

    kind = points.schema["x"].dataType.simpleString()
    slabs = sample.mapInArrow(with_slab, f"slab long, x {kind}, y {kind}, z {kind}").groupBy("slab").applyInArrow(cut_slab, "slab long, y array<double>, z array<double>, n array<long>")
    ys, zs, found = np.zeros((each, each - 1)), np.zeros((each, each, each - 1)), np.zeros((each, each * each))
    for row in slabs.toLocalIterator():
        ys[row.slab], zs[row.slab], found[row.slab] = row.y, np.reshape(row.z, (each, each - 1)), row.n
    share = found.reshape(-1) / max(found.sum(), 1)
    return TileEdges(x, ys, zs, np.maximum(1, np.ceil(share * n / (2 * tile_points))).astype(np.int64))


def _matrix(batch, names) -> np.ndarray:
    return np.column_stack([batch.column(n).to_numpy(zero_copy_only=False) if isinstance(batch, pa.RecordBatch) else batch.column(n).to_numpy() for n in names])


def deal_points(points: DataFrame, edges: TileEdges, keep: tuple[str, ...] = ()) -> DataFrame:
    """tile, salt, x, y, z and the kept columns."""
    held = points.sparkSession.sparkContext.broadcast(edges)
    rows = points.dropna(subset=[*AXES]).select(F.xxhash64(*points.columns).alias("_hash"), *AXES, *keep)

    def run(batches):
        edges = held.value
        for batch in batches:
            tile = edges.tile_of(_matrix(batch, AXES))
            salt = (batch.column(0).to_numpy().view(np.uint64) % edges.salts[tile].astype(np.uint64)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(tile), pa.array(salt), *batch.columns[1:]], ["tile", "salt", *batch.schema.names[1:]])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[1:])
    return rows.mapInArrow(run, f"tile long, salt long, {kinds}")


def crowded(images: DataFrame, r, edges: TileEdges, least: int, most: int = 0) -> dict[int, int]:
    """{tile: tasks} of the tiles that more than least images meet; no more rows than images by least.

    With most, tiles get fewer tasks while these have too many of the points again, but none more than most images."""
    held = images.sparkSession.sparkContext.broadcast(edges)
    names = [f"q{a}" for a in AXES]

    def run(batches):
        edges = held.value
        for batch in batches:
            tile, n = np.unique(edges.tiles_meeting(_matrix(batch, names), _reach(batch, r))[1], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(tile, pa.int64()), pa.array(n, pa.int64())], ["tile", "n"])

    asked = images.select(*names, *_reaching(images)).dropna(subset=names)
    met = asked.mapInArrow(run, "tile long, n long").groupBy("tile").agg(F.sum("n").alias("n"))
    found = {row.tile: row.n for row in met.filter(F.col("n") > least).toLocalIterator()}
    again = max(AGAIN * edges.tiles, 2 * images.sparkSession.sparkContext.defaultParallelism)
    while 2 * least <= most and sum(-(-n // least) - 1 for n in found.values()) > again:
        least *= 2
    return {tile: -(-n // least) for tile, n in found.items() if n > least}


#: Column of images that look no further than so far, at most the join's radius.
REACH = "_reach"


def _reaching(images: DataFrame) -> list[str]:
    return [REACH] if REACH in images.columns else []


def _reach(batch, r):
    """How far each row of images looks: r for all, if they don't say."""
    return batch.column(REACH).to_numpy() if REACH in batch.schema.names else r


def deal_images(images: DataFrame, r, edges: TileEdges, parts: dict[int, int]) -> DataFrame:
    """tile, salt, part, halo_id, qx, qy, qz for every task that an image concerns, and its reach, if images have one."""
    names = [f"q{a}" for a in AXES]
    held = images.sparkSession.sparkContext.broadcast((edges, parts))
    rows = images.dropna(subset=names).select(F.xxhash64("halo_id", *names).alias("_hash"), "halo_id", *names, *_reaching(images))

    def run(batches):
        edges, parts = held.value
        many = np.ones(edges.tiles, np.int64)
        many[list(parts)] = list(parts.values())
        for batch in batches:
            q, tile = edges.tiles_meeting(_matrix(batch, names), _reach(batch, r))
            part = (batch.column(0).to_numpy().view(np.uint64)[q] % many[tile].astype(np.uint64)).astype(np.int64)
            n = edges.salts[tile]
            salt = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(tile, n)), pa.array(salt), pa.array(np.repeat(part, n)), *(x.take(pa.array(np.repeat(q, n))) for x in batch.columns[1:])], ["tile", "salt", "part", *batch.schema.names[1:]])

    kind = images.schema["qx"].dataType.simpleString()
    return rows.mapInArrow(run, f"tile long, salt long, part long, halo_id long, qx {kind}, qy {kind}, qz {kind}" + f", {REACH} double" * len(_reaching(images)))


def with_parts(tiled: DataFrame, parts: dict[int, int]) -> DataFrame:
    """tiled with a part, each row once for each of its tile's parts."""
    if not parts:
        return tiled.withColumn("part", F.lit(0).cast("long"))
    many = F.broadcast(tiled.sparkSession.createDataFrame(list(parts.items()), "tile long, parts long"))
    last = F.coalesce(F.col("parts"), F.lit(1)) - 1
    return tiled.join(many, "tile", "left").withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), last))).drop("parts")


def _dealt(df: DataFrame, tasks: int, *columns: str) -> DataFrame:
    return df.repartition(tasks, *columns)


def _tasks(spark, edges: TileEdges, parts: dict[int, int] | None = None) -> int:
    """Tasks for the tiles: their work doesn't show in bytes, by which adaptive execution would join them to a few."""
    many = np.ones(edges.tiles, np.int64)
    many[list(parts or ())] = list((parts or {}).values())
    return int(min(max(3 * (edges.salts * many).sum(), spark.sparkContext.defaultParallelism), 10_000))


def build_trees(points: DataFrame, edges: TileEdges, fanout: int = 10, tile_rule: str = "balanced", sort_algo: str = "comparison", index: str = "packed", split: str = "quadratic", tasks: int = 0, kernel: str = "vector", joined: JoinedTiles | None = None) -> DataFrame:
    """tile, salt, tree: one serialized tree a tile and salt; no more than tasks at once, if that is given. With joined, tile is its task's number."""

    def run(group: pa.Table) -> pa.Table:
        p = _matrix(group, AXES)
        if index == "insertion":
            tree = build_insertion(p, fanout, split)
        else:
            tree = build_scalar(p, fanout, tile_rule) if kernel == "scalar" else build_arrays(p, fanout, tile_rule, sort_algo)
        tree.rows = None
        tile = group.column("tile")[:1]
        if task is not None:
            tile = pa.array(task[tile.to_numpy()])
        return pa.table({"tile": tile, "salt": group.column("salt")[:1], "tree": pa.array([pickle.dumps(tree)], pa.binary())})

    task = None if joined is None else joined.task
    return _dealt(deal_points(points, edges), tasks or _tasks(points.sparkSession, joined or edges), "tile", "salt").groupBy("tile", "salt").applyInArrow(run, "tile long, salt long, tree binary")


_TASK = ["tile", "salt", "part"]


def _searched(trees: DataFrame, images: DataFrame, r, edges: TileEdges, most: int, run, schema: str, tasks: int = 0) -> DataFrame:
    parts = crowded(images, r, edges, most)
    tasks = tasks or _tasks(images.sparkSession, edges, parts)
    asked = _dealt(deal_images(images, r, edges, parts), tasks, *_TASK)
    return _dealt(with_parts(trees, parts), tasks, *_TASK).groupBy(*_TASK).cogroup(asked.groupBy(*_TASK)).applyInArrow(run, schema)


def _counted(ids: np.ndarray, out: np.ndarray, wide: bool) -> pa.Table:
    """Counts as rows: of those that are not zero, or of images with any, a column for each shell."""
    if wide:
        found, names = np.flatnonzero(out.any(axis=1)), ["halo_id", *shell_names(out.shape[1])]
        some = (found[a : a + COUNT_ROWS] for a in range(0, len(found) or 1, COUNT_ROWS))
        return pa.Table.from_batches([pa.RecordBatch.from_arrays([pa.array(ids[q], pa.int64()), *(pa.array(v, pa.int64()) for v in out[q].T.astype(np.int64))], names) for q in some])
    q, shell = np.nonzero(out)
    return pa.table({"halo_id": pa.array(ids[q], pa.int64()), "shell": pa.array(shell, pa.int32()), "n": pa.array(out[q, shell], pa.int64())})


def _counts_schema(shells: int, wide: bool) -> str:
    return ", ".join(["halo_id long", *(f"{c} long" for c in shell_names(shells))]) if wide else "halo_id long, shell int, n long"


def search_trees(trees: DataFrame, images: DataFrame, shells, edges: TileEdges, kernel: str = "vector", contained_shortcut: bool = False, tasks: int = 0, wide: bool = False) -> DataFrame:
    """halo_id, shell, n: counts that are not zero, one row a task and shell; with wide one row a task and image, a column for each shell."""
    r, r2 = shells.outer, np.array(shells.int_r2)

    def run(trees: pa.Table, asked: pa.Table) -> pa.Table:
        ids, c = asked.column("halo_id").to_numpy(), _matrix(asked, [f"q{a}" for a in AXES])
        held = (pickle.loads(blob.as_buffer()) for blob in (trees.column("tree") if len(ids) else ()))
        if kernel == "vector" and not contained_shortcut:
            return _counted(ids, count_in_pages(all_pages([tree_pages(tree, r) for tree in held]), c, r, r2), wide)
        out = np.zeros((len(ids), len(r2)), np.int64)
        for tree in held:
            out += count_shells_scalar(tree, c, r, r2) if kernel == "scalar" else count_shells_kernel(tree, c, r, r2, contained_shortcut)
        return _counted(ids, out, wide)

    return _searched(trees, images, r, edges, IMAGE_ROWS, run, _counts_schema(len(r2), wide), tasks)


def search_stats(trees: DataFrame, images: DataFrame, r, edges: TileEdges) -> DataFrame:
    """tile, salt, searches, visited, tested, false_alarms: nodes looked at, records tested, and those of them out of reach."""

    def run(trees: pa.Table, asked: pa.Table) -> pa.Table:
        c, rows = _matrix(asked, [f"q{a}" for a in AXES]), []
        for tile, salt, blob in zip(*(trees.column(x).to_pylist() for x in ("tile", "salt", "tree")), strict=True):
            tree = pickle.loads(blob)
            frontier_descend(tree, c, r)
            rows.append((tile, salt, len(c), tree.stats["visited"], tree.stats["tested"], tree.stats["false_alarms"]))
        names = ["tile", "salt", "searches", "visited", "tested", "false_alarms"]
        return pa.table([pa.array([x[i] for x in rows], pa.int64()) for i in range(6)], names=names)

    found = _searched(trees, images, r, edges, PAIR_IMAGES, run, "tile long, salt long, searches long, visited long, tested long, false_alarms long")
    return found.groupBy("tile", "salt").agg(*[F.sum(x).alias(x) for x in ("searches", "visited", "tested", "false_alarms")])


def tree_pairs(points: DataFrame, images: DataFrame, r, keep: tuple[str, ...] = (), fanout: int = 10, tile_points: int = TILE_POINTS, index: str = "tree", nearest: int = 0) -> DataFrame:
    """halo_id, the points' kept columns and d2 of all pairs closer than r, by a search of its tile's tree (or cells) for each block of images.

    A task holds its tile and images, and gives pairs out as it finds them. With nearest, a task gives
    each image's so many nearest points and those that tie with the last."""
    edges = sampled_tiles(points, tile_points)
    kinds = [points.schema[k].dataType.simpleString() for k in keep]
    distance = points.schema["x"].dataType.simpleString()
    names, whole = ["halo_id", *keep, "d2"], distance != "double"

    def rows_of(ids, some, found) -> pa.RecordBatch:
        q, node, d2 = (np.concatenate(x) for x in zip(*found, strict=True))
        columns = [ids.take(pa.array(q)), *(some.column(k).take(pa.array(node)) for k in keep)]
        return pa.RecordBatch.from_arrays([*(x.combine_chunks() for x in columns), pa.array(d2.astype(np.int64) if whole else d2)], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = ([], [])  # of points and images only the columns that each has
        for batch in batches:
            asks = batch.column("asks").to_numpy(zero_copy_only=False) == 1
            for of, which, columns in ((held[0], ~asks, [*AXES, *keep]), (held[1], asks, ["halo_id", *AXES, *reaching])):
                if which.any():
                    of.append(batch.select(columns).filter(pa.array(which)))
        if not held[0] or not held[1]:
            return
        some, asked = (pa.Table.from_batches(x) for x in held)
        held = None
        p, found, n = _matrix(some, AXES), [], 0
        pages = cell_pages(p, r) if index == "cells" else tree_pages(tree := build_arrays(p, fanout), r)
        if index != "cells":
            pages.rows = tree.rows[pages.rows]
        some, ids, c, reach = some.select(keep), asked.column("halo_id"), _matrix(asked, AXES), _reach(asked, r)
        asked = None
        for pairs in pairs_in_pages(pages, c, r, nearest, reach):
            found.append(pairs)
            n += len(pairs[0])
            if n >= PAIR_ROWS:
                yield rows_of(ids, some, found)
                found, n = [], 0
        if n:
            yield rows_of(ids, some, found)

    reaching = _reaching(images)
    schema = ", ".join(["halo_id long", *(f"`{k}` {t}" for k, t in zip(keep, kinds, strict=True)), f"d2 {distance}"])
    parts = crowded(images, r, edges, PAIR_IMAGES, PAIR_IMAGES_MOST)
    asked = deal_images(images, r, edges, parts).select(*_TASK, F.lit(1).alias("asks"), "halo_id", *[F.col(f"q{a}").alias(a) for a in AXES], *reaching)
    some = with_parts(deal_points(points, edges, keep), parts).withColumn("asks", F.lit(0))
    return _dealt(some.unionByName(asked, allowMissingColumns=True), _tasks(points.sparkSession, edges, parts), *_TASK).groupBy(*_TASK).applyInArrow(run, schema)


#: Cells along an axis, at most, whose points bound how far a halo's nearest are.
REACH_CELLS = 128


def with_reach(points: DataFrame, halos: DataFrame, r, k: int, box) -> DataFrame:
    """halo_id, x, y, z and how far the k nearest points are at most: the far corner of the smallest cell around the halo that has so many, or r.

    Cells are halved along every axis from the whole box; only whether each has k points is broadcast."""
    spark, n, each = points.sparkSession, points.count(), 1
    while each < REACH_CELLS and n >= 2 * k * (2 * each) ** 3:
        each *= 2

    def cells(p: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray]:
        cell = np.floor((p - box.lo) * (m / box.side)).astype(np.int64)
        inside = np.flatnonzero(((cell >= 0) & (cell < m)).all(axis=1))
        return inside, cell[inside]

    def count(batches):
        found = np.zeros(each**3, np.int64)
        for batch in batches:
            np.add.at(found, np.ravel_multi_index(cells(_matrix(batch, AXES), each)[1].T, (each,) * 3), 1)
        at = np.flatnonzero(found)
        for own in np.split(at, np.flatnonzero(np.diff(at // each**2)) + 1):
            if len(own):
                packed = np.stack((own % each**2, found[own])).tobytes()
                yield pa.RecordBatch.from_arrays([pa.array(own[:1] // each**2), pa.array([packed], pa.binary())], ["slab", "n"])

    def add(group: pa.Table) -> pa.Table:
        found = np.zeros(each**2, np.int64)
        for packed in group.column("n"):
            cell, n = np.frombuffer(packed.as_py(), np.int64).reshape(2, -1)
            found[cell] += n
        return pa.table({"slab": group.column("slab")[:1], "n": pa.array([np.minimum(found, k).astype(np.int32).tobytes()], pa.binary())})

    level = np.zeros((each,) * 3, np.int64)
    counted = points.select(*AXES).dropna().mapInArrow(count, "slab long, n binary").groupBy("slab").applyInArrow(add, "slab long, n binary")
    for row in counted.collect():
        level[row.slab] = np.frombuffer(row.n, np.int32).reshape(each, each)
    enough = [level >= k]
    while (m := len(level) // 2) > 0:
        level = level.reshape(m, 2, m, 2, m, 2).sum(axis=(1, 3, 5))
        enough.append(level >= k)
    held = spark.sparkContext.broadcast(enough)

    def bound(batches):
        for batch in batches:
            c, reach = _matrix(batch, AXES), np.full(batch.num_rows, float(r))
            for full in held.value:
                inside, cell = cells(c, len(full))
                some = full[tuple(cell.T)]
                at, low, wide = inside[some], box.lo + cell[some] * (box.side / len(full)), box.side / len(full)
                far = np.maximum(c[at] - low, low + wide - c[at])
                reach[at] = np.minimum(reach[at], np.sqrt((far * far).sum(axis=1)) * (1 + 1e-9) + 1e-9 * box.side)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(reach)], [*batch.schema.names, REACH])

    rows, kind = halos.select("halo_id", *AXES).dropna(subset=[*AXES]), halos.schema["x"].dataType.simpleString()
    return rows.mapInArrow(bound, f"halo_id {halos.schema['halo_id'].dataType.simpleString()}, x {kind}, y {kind}, z {kind}, {REACH} double")


def cell_counts(points: DataFrame, images: DataFrame, r, r2, tile_points: int = TILE_POINTS, wide: bool = False, whole: bool = False) -> DataFrame:
    """halo_id, shell, n: counts that are not zero, of points in cubic cells; rows as of search_trees. With whole, shell, n: a task's images added up."""
    edges, r2 = sampled_tiles(points, tile_points), np.array(r2)

    def run(some: pa.Table, asked: pa.Table) -> pa.Table:
        ids, p = asked.column("halo_id").to_numpy(), _matrix(some, AXES)
        out = count_in_pages(cell_pages(p, r), _matrix(asked, [f"q{a}" for a in AXES]), r, r2) if len(p) else np.zeros((0, len(r2)), np.int64)
        if whole:
            n = out.sum(axis=0, dtype=np.int64)
            return pa.table({"shell": pa.array(np.flatnonzero(n), pa.int32()), "n": pa.array(n[n > 0], pa.int64())})
        return _counted(ids, out, wide)

    return _searched(deal_points(points, edges), images, r, edges, IMAGE_ROWS, run, "shell int, n long" if whole else _counts_schema(len(r2), wide))


#: Images that are broadcast as one tree at a time.
BROADCAST_IMAGES = 100_000


def count_over_halo_tree(points: DataFrame, images: DataFrame, shells, fanout: int = 10) -> DataFrame:
    """The tree on the halos' side: points stream past without a shuffle.

    Images go in groups of at most BROADCAST_IMAGES, each a tree that is built once and broadcast, and
    a pass over the points; so this is for few images, and any number gives the same counts."""
    spark, r, r2 = points.sparkSession, shells.outer, np.array(shells.int_r2)
    rows, out, held = images.select("halo_id", *[f"q{a}" for a in AXES]), None, []

    def one_pass(group: list) -> DataFrame:
        ids, c = np.array([x[0] for x in group], np.int64), np.array([x[1:] for x in group]).reshape(-1, 3)
        tree = build_arrays(c, fanout)
        built = spark.sparkContext.broadcast((ids[tree.rows], tree))

        def run(batches):
            ids, tree = built.value
            counts = np.zeros((len(ids), len(r2)), np.int64)
            for batch in batches:
                _, node, d2 = frontier_descend(tree, _matrix(batch, AXES), r)
                shell = np.searchsorted(r2, d2, side="right")
                good = shell < len(r2)
                np.add.at(counts, (node[good], shell[good]), 1)
            q, shell = np.nonzero(counts)
            for a in range(0, len(q), 1 << 16):
                some = slice(a, a + (1 << 16))
                yield pa.RecordBatch.from_arrays([pa.array(ids[q[some]], pa.int64()), pa.array(shell[some], pa.int32()), pa.array(counts[q[some], shell[some]], pa.int64())], ["halo_id", "shell", "n"])

        return points.select(*AXES).mapInArrow(run, "halo_id long, shell int, n long")

    for row in rows.toLocalIterator():
        held.append(tuple(row))
        if len(held) == BROADCAST_IMAGES:
            found = one_pass(held)
            out, held = found if out is None else out.union(found), []
    if held or out is None:
        found = one_pass(held)
        out = found if out is None else out.union(found)
    return out
