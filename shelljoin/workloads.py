"""The published experiments on the given tables; each returns timings or measures as rows.

Times are of forced stages: a tree is built when it is persisted, a search ends when all its
counts are made, a tree is destroyed when its blocks are gone. Threads are the tasks that a
stage may run at once. Runs repeat and rotate, and medians count."""

from __future__ import annotations

from statistics import median

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics
from .operators import periodic, tiles
from .operators.catalog import load, particles
from .operators.segments import SCHEDULES, StageThreads, segmented_shell_count
from .operators.shell_count import long_to_wide, shell_count
from .plans import packing
from .points import CELL, clumped_halos, uniform_halos
from .shells import ShellSpec, scaled_shells

#: Points in a tile: small enough that a build has tasks for every core.
TILE = 20_000


def small_halos(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """One halo for ten points, as published for the small run."""
    return (uniform_halos if kind == "u" else clumped_halos)(load(spark, sf_dir, "orders"), F.col("o_orderkey") % 5 < 2)


def large_halos(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One halo for about 130 points, as published for the large run."""
    return clumped_halos(load(spark, sf_dir, "orders"), F.col("o_orderkey") % 32 == 0)


def _shells(spark: SparkSession, sf_dir: str, k: int = 40) -> ShellSpec:
    return scaled_shells(k, load(spark, sf_dir, "lineitem").count())


def staged_run(points: DataFrame, halos: DataFrame, shells: ShellSpec, log: list, method: str, dataset: str, threads: StageThreads = StageThreads(), kernel: str = "vector", index: str = "packed", fanout: int = 10, tile_points: int = TILE, contained_shortcut: bool = False) -> DataFrame:
    """Build, search and destroy apart, timed into log; the wide counts."""
    edges = tiles.sampled_tiles(points, tile_points)
    images = periodic.query_images(halos, shells.outer, CELL)
    with metrics.timed_stage(log, method, dataset, "build", threads=threads.build):
        trees = tiles.build_trees(points, edges, fanout, index=index, tasks=threads.build, kernel=kernel).persist(StorageLevel.MEMORY_AND_DISK)
        trees.count()
    with metrics.timed_stage(log, method, dataset, "search", threads=threads.search):
        found = tiles.search_trees(trees, images, shells, edges, kernel, contained_shortcut, threads.search).groupBy("halo_id", "shell").agg(F.sum("n").alias("n")).persist()
        found.count()
    with metrics.timed_stage(log, method, dataset, "destroy", threads=threads.destroy):
        trees.unpersist(blocking=True)
    return long_to_wide(found, halos, shells)


def run_w1(spark: SparkSession, sf_dir: str, repeat: int = 3, baseline: bool = True) -> DataFrame:
    """Both trees on both small sets, stages apart: the medians of some rounds."""
    shells, rounds = _shells(spark, sf_dir), []
    sets = {k: (particles(spark, sf_dir, k), small_halos(spark, sf_dir, k)) for k in ("u", "k")}
    for _ in range(repeat):
        log: list = []
        for kind, (p, h) in sets.items():
            for method, index in (("packed", "packed"), ("insertion", "insertion"))[: 1 + baseline]:
                staged_run(p, h, shells, log, method, kind, index=index)
        rounds.append(log)
    rows = [(*rows[0][:5], median(r[5] for r in rows)) for rows in zip(*rounds, strict=True)]
    return spark.createDataFrame(rows, metrics.TIMINGS)


def thread_sweep(spark: SparkSession, sf_dir: str, threads: tuple[int, ...] = (1, 2, 4), kinds: tuple[str, ...] = ("k",), baseline: bool = True) -> DataFrame:
    """Stage times of both trees against threads."""
    shells, log = _shells(spark, sf_dir), []
    for kind in kinds:
        p, h = particles(spark, sf_dir, kind), small_halos(spark, sf_dir, kind)
        for n in threads:
            for method, index in (("packed", "packed"), ("insertion", "insertion"))[: 1 + baseline]:
                staged_run(p, h, shells, log, method, kind, StageThreads(n, n, 1), index=index)
    return spark.createDataFrame(log, metrics.TIMINGS)


def run_w2(spark: SparkSession, sf_dir: str, timings: DataFrame | None = None) -> DataFrame:
    """Construction against threads."""
    return metrics.thread_scaling((timings or thread_sweep(spark, sf_dir)).filter("stage = 'build'"))


def run_w3(spark: SparkSession, sf_dir: str, timings: DataFrame | None = None) -> DataFrame:
    """Search against threads."""
    return metrics.thread_scaling((timings or thread_sweep(spark, sf_dir)).filter("stage = 'search'"))


def run_w4(spark: SparkSession, sf_dir: str, timings: DataFrame | None = None) -> DataFrame:
    """Destruction, as times faster than the baseline."""
    return metrics.speedup((timings or run_w1(spark, sf_dir)).filter("stage = 'destroy'"), "insertion")


def run_w5(spark: SparkSession, sf_dir: str, timings: DataFrame | None = None) -> DataFrame:
    """Where the time goes, for each tree and set."""
    return metrics.breakdown(timings or run_w1(spark, sf_dir))


def run_w6(spark: SparkSession, sf_dir: str, every: int = 1) -> DataFrame:
    """What arrays gain over numbers one at a time, building and searching, on the clumped set."""
    shells, log = _shells(spark, sf_dir), []
    p, h = particles(spark, sf_dir, "k"), small_halos(spark, sf_dir, "k").filter(F.pmod("halo_id", F.lit(every)) == 0)
    for method, kernel in (("packed", "vector"), ("packed_scalar", "scalar")):
        staged_run(p, h, shells, log, method, "k", kernel=kernel)
    return metrics.vector_gain(spark.createDataFrame(log, metrics.TIMINGS))


def run_w7(spark: SparkSession, sf_dir: str, n_segments: int = 10, schedules: tuple[str, ...] = tuple(SCHEDULES), baseline: bool = False, repeat: int = 1) -> DataFrame:
    """The large run in segments: total seconds of each schedule, of the baseline's, and the ideal from one run in memory."""
    import time

    shells, p, h = _shells(spark, sf_dir), particles(spark, sf_dir, "k"), large_halos(spark, sf_dir)
    runs = [("packed_tree", s) for s in schedules] + ([("insertion_tree", "two_ahead")] if baseline else [])
    seconds: dict[tuple[str, str], list[float]] = {}
    for i in range(repeat):
        for method, schedule in runs[i % len(runs) :] + runs[: i % len(runs)]:
            began = time.perf_counter()
            metrics.force(segmented_shell_count(p, h, shells, n_segments=n_segments, schedule=schedule, segment_by="column", column="l_orderkey", method=method))
            seconds.setdefault((method, schedule), []).append(time.perf_counter() - began)
    log: list = []
    part = p.filter(F.pmod("l_orderkey", F.lit(n_segments)) == 0)
    staged_run(part.persist(), h, shells, log, "ideal", "k")
    part.unpersist()
    rows = [(m, s, median(x)) for (m, s), x in seconds.items()]
    rows.append(("packed_tree", "ideal", metrics.ideal_reference(sum(x[5] for x in log), n_segments)))
    return spark.createDataFrame(rows, "method string, schedule string, seconds double")


def run_w8(spark: SparkSession, sf_dir: str, n_segments: int = 50) -> DataFrame:
    """Five times as many segments, and what the full size would hold: points, nodes, bytes of index a segment."""
    timings = run_w7(spark, sf_dir, n_segments, ("two_ahead",))
    n = 8 * 10**9
    projected = spark.createDataFrame([(n, packing.tree_size(n).total, packing.index_bytes(n), packing.index_bytes(n // n_segments))], "points long, nodes long, index_bytes long, segment_bytes long")
    return timings.crossJoin(F.broadcast(projected))


def run_w10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Images, ghosts and nearest images: rows that each adds, and seconds."""
    import time

    shells, rows = _shells(spark, sf_dir), []
    p, h = particles(spark, sf_dir, "k"), large_halos(spark, sf_dir)
    images = periodic.query_images(h, shells.outer, CELL).count()
    ghosts = periodic.ghost_points(p, shells.outer, CELL).count()
    n, m = p.count(), h.count()
    for strategy, method, points, queries in (("images", "packed_tree", n, images), ("ghosts", "packed_tree", ghosts, m), ("min_image", "cell_grid", n, m)):
        began = time.perf_counter()
        total = shell_count(p, h, shells, method=method, periodic=strategy, output="long").agg(F.sum("n")).first()[0]
        rows.append((strategy, points, queries, total, time.perf_counter() - began))
    return spark.createDataFrame(rows, "strategy string, points long, queries long, counted long, seconds double")


def run_w12(spark: SparkSession, n: int = 10**8, fanout: int = 10) -> DataFrame:
    plan = packing.tile_plan(n, fanout)
    return spark.createDataFrame([(n, fanout, plan.slabs, plan.slab_width)], "n long, fanout int, slabs long, slab_width long")


def run_w13(spark: SparkSession, sf_dir: str, fanouts: tuple[int, ...] = (4, 10, 64, 256), counts: tuple[int, ...] = (1, 3, 40)) -> DataFrame:
    """Sensitivity to fanout and to the number of shells: seconds by stage."""
    log: list = []
    p, h = particles(spark, sf_dir, "k"), large_halos(spark, sf_dir)
    for c in fanouts:
        staged_run(p, h, _shells(spark, sf_dir), log, f"fanout_{c}", "k", fanout=c)
    for k in counts:
        staged_run(p, h, _shells(spark, sf_dir, k), log, f"shells_{k}", "k")
    return metrics.breakdown(spark.createDataFrame(log, metrics.TIMINGS))


def traversals(spark: SparkSession, sf_dir: str, tile_points: int = TILE) -> DataFrame:
    """Nodes visited and false alarms of both trees on both sets: why searches differ."""
    shells, out = _shells(spark, sf_dir), None
    for kind in ("u", "k"):
        p, h = particles(spark, sf_dir, kind), small_halos(spark, sf_dir, kind)
        edges, images = tiles.sampled_tiles(p, tile_points), periodic.query_images(h, shells.outer, CELL)
        for index in ("packed", "insertion"):
            one = tiles.search_stats(tiles.build_trees(p, edges, index=index), images, shells.outer, edges).agg(*[F.sum(x).alias(x) for x in ("searches", "visited", "tested", "false_alarms")])
            one = one.select(F.lit(index).alias("method"), F.lit(kind).alias("dataset"), "*")
            out = one if out is None else out.union(one)
    return out


def per_tile_sorts(points: DataFrame, fanout: int = 10) -> int:
    """The rejected way to sort: first all points, then each tile by a parallel sort of its own. The number of stages."""
    spark, n = points.sparkSession, points.count()
    plan = packing.tile_plan(n, fanout)

    def run() -> None:
        ranked = packing.global_rank(points, ["x", *packing.KEY], "rank")
        for slab in range(plan.slabs):
            metrics.force(ranked.filter((F.col("rank") >= slab * plan.slab_width) & (F.col("rank") < (slab + 1) * plan.slab_width)).orderBy("y"))

    return metrics.count_stages(spark, run)


def sort_barriers(spark: SparkSession, sf_dir: str, every: int = 20) -> DataFrame:
    """Stages of both ways to sort, on some of the points: one grows with the tiles, the other doesn't."""
    p = particles(spark, sf_dir, "k").filter(F.pmod("l_orderkey", F.lit(every)) == 0)
    n = p.count()
    ours = metrics.count_stages(spark, lambda: metrics.force(packing.packed_positions(packing.make_leaves(p), n, 10)))
    rows = [("tile_by_tile", packing.tile_plan(n).slabs, ours), ("sort_per_tile", packing.tile_plan(n).slabs, per_tile_sorts(p))]
    return spark.createDataFrame(rows, "method string, tiles long, stages long")


RUNS = {"w1": run_w1, "w2": run_w2, "w3": run_w3, "w4": run_w4, "w5": run_w5, "w6": run_w6, "w7": run_w7, "w8": run_w8, "w10": run_w10, "w12": lambda spark, _: run_w12(spark), "w13": run_w13}
