"""Segments: points in parts, each built, searched and dropped, with stages that overlap.

Counts add over segments. A schedule says how far builds run ahead of searches; what a
search doesn't need is done by other driver threads, whose jobs share the cluster
through the scheduler: with FAIR pools, by the policy's weights and least shares. A
stage's cores go to the other pools as its tasks end, so idle ones help. No more trees
are alive than the schedule looks ahead, plus the one searched and the one being
dropped."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark import StorageLevel, inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..points import CELL, Box
from ..session import scratch_path
from ..shells import ShellSpec
from . import tiles
from .periodic import check_radius
from .shell_count import _images, long_to_wide

STAGES = ("build", "search", "destroy")
SCHEDULES = {"sequential": 0, "one_ahead": 1, "two_ahead": 2}


@dataclass(frozen=True)
class Share:
    """A pool's weight among pools, and the cores it gets before weights count."""

    weight: int = 1
    least: int = 0


@dataclass(frozen=True)
class PoolPolicy:
    """Shares of the stages' scheduler pools. A build that runs ahead keeps a few cores; searches get the rest."""

    build: Share = Share(1, 3)
    search: Share = Share(3)
    destroy: Share = Share(1)

    def name(self, stage: str) -> str:
        """A pool's name tells its shares, for a session's pools can't change."""
        share = getattr(self, stage)
        return f"{stage}-{share.weight}-{share.least}"

    def allocation(self) -> str:
        """Spark's allocation file with these pools, for sessions that are started with one."""
        pools = "".join(f'<pool name="{self.name(s)}"><schedulingMode>FIFO</schedulingMode><weight>{getattr(self, s).weight}</weight><minShare>{getattr(self, s).least}</minShare></pool>' for s in STAGES)
        return f'<?xml version="1.0"?><allocations>{pools}</allocations>'

    def apply(self, spark: SparkSession) -> bool:
        """Makes the pools in a running session; False where its scheduler has none."""
        sc, jvm = spark.sparkContext, spark._jvm
        if sc.getConf().get("spark.scheduler.mode", "FIFO").upper() != "FAIR":
            return False
        root = sc._jsc.sc().taskScheduler().rootPool()
        for stage in STAGES:
            share = getattr(self, stage)
            if root.getSchedulableByName(self.name(stage)) is None:
                fifo = jvm.org.apache.spark.scheduler.SchedulingMode.FIFO()
                root.addSchedulable(jvm.org.apache.spark.scheduler.Pool(self.name(stage), fifo, share.least, share.weight))
        return True


@dataclass(frozen=True)
class StageThreads:
    """How many tasks a stage may run at once, from its shuffle on; 0 for as many as there are."""

    build: int = 0
    search: int = 0
    destroy: int = 1


def assign_segments(points: DataFrame, n: int, by: str = "hash", column: str | None = None) -> DataFrame:
    if by == "column":
        return points.withColumn("segment", F.pmod(F.col(column), n).cast("int"))
    if by == "hash":
        return points.withColumn("segment", F.pmod(F.xxhash64("x", "y", "z"), n).cast("int"))
    if by == "range":
        edges = points.approxQuantile("x", [i / n for i in range(1, n)], 0.001)
        return points.withColumn("segment", sum((F.col("x") >= e).cast("int") for e in edges) if edges else F.lit(0))
    if by == "files":  # as files are read, which costs no shuffle: whole files go to one segment
        return points.withColumn("segment", F.pmod(F.xxhash64(F.col("_metadata.file_path")), n).cast("int"))
    raise ValueError(f"unknown segmentation {by}")


def segmented_files(points: DataFrame, halos: DataFrame, shells: ShellSpec, n_files: int, **options) -> DataFrame:
    """Points written as one folder a segment; each build then reads its own files only."""
    path = scratch_path(points.sparkSession)
    assign_segments(points, n_files).write.partitionBy("segment").parquet(path)
    stored = points.sparkSession.read.parquet(path)
    return segmented_shell_count(stored, halos, shells, n_segments=n_files, **options)


def segmented_shell_count(points: DataFrame, halos: DataFrame, shells: ShellSpec, box: Box = CELL, n_segments: int = 10, schedule: str = "sequential", segment_by: str = "hash", column: str | None = None, method: str = "packed_tree", fanout: int = 10, pools: PoolPolicy = PoolPolicy(), threads: StageThreads = StageThreads(), timings: list | None = None, partials: bool = False, resume: str | None = None) -> DataFrame:
    """Wide counts, or with partials one row a halo, segment and shell.

    resume is a folder for the segments' counts; a run with the same folder goes on with the
    segments that are not there yet. timings gets (method, dataset, stage, segment, threads, seconds)."""
    if schedule not in SCHEDULES:
        raise ValueError(f"unknown schedule {schedule}")
    check_radius(shells.outer, box)
    spark, ahead = points.sparkSession, SCHEDULES[schedule]
    if "segment" not in points.columns:
        points = assign_segments(points, n_segments, segment_by, column)
    periodic = "images" if box.periodic else None
    images = _images(halos, shells, box, periodic).persist(StorageLevel.MEMORY_AND_DISK)
    edges = tiles.sampled_tiles(points)
    path, log = resume or scratch_path(spark), timings if timings is not None else []
    index = "packed" if method == "packed_tree" else "insertion"
    fair = pools.apply(spark)
    todo = [i for i in range(n_segments) if not _done(spark, f"{path}/segment={i}")]

    def staged(stage: str, i: int, work):
        if fair:
            spark.sparkContext.setLocalProperty("spark.scheduler.pool", pools.name(stage))
        began = time.time()
        out = work()
        log.append((method, schedule, stage, i, getattr(threads, stage), time.time() - began))
        return out

    def build(i: int) -> DataFrame:
        def work():
            trees = tiles.build_trees(points.filter(F.col("segment") == i).drop("segment"), edges, fanout, index=index, tasks=threads.build)
            trees = trees.persist(StorageLevel.MEMORY_AND_DISK)
            trees.count()
            return trees

        return staged("build", i, work)

    def search(i: int, trees: DataFrame) -> None:
        def work():
            found = tiles.search_trees(trees, images, shells, edges, tasks=threads.search).groupBy("halo_id", "shell").agg(F.sum("n").alias("n"))
            found.write.mode("overwrite").parquet(f"{path}/segment={i}")

        staged("search", i, work)

    def destroy(i: int, trees: DataFrame) -> None:
        staged("destroy", i, lambda: trees.unpersist(blocking=True))

    with ThreadPoolExecutor(ahead + 2) as pool:
        submit = lambda f, *a: pool.submit(inheritable_thread_target(f), *a)
        builds = {i: submit(build, i) for i in todo[:ahead]}
        dying = None
        for at, i in enumerate(todo):
            trees = builds.pop(i).result() if i in builds else build(i)
            if ahead and at + ahead < len(todo):
                builds[todo[at + ahead]] = submit(build, todo[at + ahead])
            search(i, trees)
            if dying is not None:
                dying.result()
            if ahead:
                dying = submit(destroy, i, trees)
            else:
                destroy(i, trees)
        if dying is not None:
            dying.result()
    images.unpersist()
    if fair:
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", None)
    found = spark.read.schema("halo_id long, shell int, n long, segment int").parquet(path)
    if partials:
        return found.select("segment", "halo_id", "shell", "n")
    return long_to_wide(found.groupBy("halo_id", "shell").agg(F.sum("n").alias("n")), halos, shells)


def _done(spark: SparkSession, path: str) -> bool:
    place = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    return place.getFileSystem(spark._jsc.hadoopConfiguration()).exists(place)


def schedule_model(build: list[float], search: list[float], destroy: list[float], kind: str) -> float:
    """The makespan if stages that overlap don't slow each other down."""
    n = len(build)
    if kind == "sequential":
        return sum(build) + sum(search) + sum(destroy)
    ahead = SCHEDULES[kind]
    total = max(build[:ahead])
    for i in range(n):
        beside = [search[i]]
        if i + ahead < n:
            beside.append(build[i + ahead])
        if i:
            beside.append(destroy[i - 1])
        total += max(beside)
    return total + destroy[-1]
