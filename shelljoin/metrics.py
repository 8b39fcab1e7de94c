"""Measures: stage times, speedups, tree sizes."""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TIMINGS = "method string, dataset string, stage string, segment int, threads int, seconds double"


@contextmanager
def timed_stage(log: list, method: str, dataset: str, stage: str, segment: int = 0, threads: int = 0):
    began = time.perf_counter()
    yield
    log.append((method, dataset, stage, segment, threads, time.perf_counter() - began))


def force(df: DataFrame) -> None:
    """Runs df without keeping its rows."""
    df.write.format("noop").mode("overwrite").save()


def breakdown(timings: DataFrame) -> DataFrame:
    """Seconds of each stage and in all, a row for each method and dataset."""
    return timings.groupBy("method", "dataset").pivot("stage", ["build", "search", "destroy"]).agg(F.sum("seconds")).fillna(0.0).withColumn("total", F.col("build") + F.col("search") + F.col("destroy"))


def speedup(timings: DataFrame, base: str) -> DataFrame:
    """How many times faster than base each method is, by stage."""
    sums = timings.groupBy("method", "dataset", "stage").agg(F.sum("seconds").alias("seconds"))
    slow = sums.filter(F.col("method") == base).select("dataset", "stage", F.col("seconds").alias("base_seconds"))
    return sums.filter(F.col("method") != base).join(slow, ["dataset", "stage"]).withColumn("speedup", F.col("base_seconds") / F.col("seconds"))


def vector_gain(timings: DataFrame) -> DataFrame:
    """By how much of its total the vector kernel shortens a run, of timings with methods NAME and NAME_scalar."""
    sums = timings.groupBy("method", "dataset").agg(F.sum("seconds").alias("seconds"))
    slow = sums.filter(F.col("method").endswith("_scalar")).select(F.expr("left(method, length(method) - 7)").alias("method"), "dataset", F.col("seconds").alias("scalar_seconds"))
    return sums.join(slow, ["method", "dataset"]).withColumn("gain", 1 - F.col("seconds") / F.col("scalar_seconds"))


def thread_scaling(timings: DataFrame) -> DataFrame:
    """Seconds at each number of threads, and how many times faster than with the fewest."""
    sums = timings.groupBy("method", "dataset", "stage", "threads").agg(F.sum("seconds").alias("seconds"))
    few = sums.groupBy("method", "dataset", "stage").agg(F.min_by("seconds", "threads").alias("first_seconds"))
    return sums.join(few, ["method", "dataset", "stage"]).withColumn("scaling", F.col("first_seconds") / F.col("seconds"))


def count_stages(spark: SparkSession, run) -> int:
    """Spark stages that run() starts: each end of one is a barrier."""
    group, sc = uuid.uuid4().hex, spark.sparkContext
    sc.setJobGroup(group, "stage count")
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    tracker = sc.statusTracker()
    jobs = [tracker.getJobInfo(j) for j in tracker.getJobIdsForGroup(group)]
    return sum(len(j.stageIds) for j in jobs if j is not None)


def best_threads(timings: DataFrame) -> DataFrame:
    return timings.groupBy("method", "dataset", "stage").agg(F.min_by("threads", "seconds").alias("threads"), F.min("seconds").alias("seconds"))


def ideal_reference(seconds_in_memory: float, factor: float) -> float:
    """A run without input or output: the in-memory total times how much larger the input is."""
    return seconds_in_memory * factor
