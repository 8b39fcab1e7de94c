"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Small run: all points with the published number of halos for each. Baseline: both trees on the same
tenth of the points, stages apart, the insertion tree built by one task as published. Large run: ten
segments by each schedule, in rotated order, and by the baseline's tree on the tenth."""

from __future__ import annotations

import json
import os
import time
from statistics import median

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.scheduler.mode", "FAIR")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from shelljoin import workloads as w
    from shelljoin.metrics import force, ideal_reference
    from shelljoin.operators.catalog import load, particles
    from shelljoin.operators.segments import StageThreads, segmented_shell_count
    from shelljoin.operators.shell_count import shell_count
    from shelljoin.shells import scaled_shells

    shells = scaled_shells(40, load(spark, sf_dir, "lineitem").count())
    seconds: dict[str, float] = {}

    def timed(name: str, run) -> None:
        began = time.perf_counter()
        run()
        seconds[name] = round(time.perf_counter() - began, 3)

    sets = {k: (particles(spark, sf_dir, k), w.small_halos(spark, sf_dir, k)) for k in ("u", "k")}
    tenth = sets["k"][0].filter("l_orderkey % 10 = 0")
    few = sets["k"][1].filter("halo_id % 10 = 0")
    w.staged_run(tenth, few, shells, [], "warm-up", "k")
    for kind, (p, h) in sets.items():
        timed(f"small_packed_{kind}", lambda: force(shell_count(p, h, shells, method="packed_tree")))  # noqa: B023
        timed(f"small_packed_shortcut_{kind}", lambda: force(shell_count(p, h, shells, method="packed_tree", contained_shortcut=True)))  # noqa: B023
        timed(f"small_grid_{kind}", lambda: force(shell_count(p, h, shells, method="cell_grid")))  # noqa: B023
    log: list = []
    for method, index, threads, kernel in (("packed", "packed", StageThreads(), "vector"), ("insertion", "insertion", StageThreads(1, 0, 1), "vector")):
        w.staged_run(tenth, sets["k"][1], shells, log, method, "k", threads, kernel, index)
    for method, kernel in (("vector", "vector"), ("scalar", "scalar")):
        w.staged_run(tenth, few, shells, log, method, "k", kernel=kernel)
    for method, _, stage, _, _, x in log:
        seconds[f"tenth_{method}_{stage}"] = round(x, 3)
    p, h = sets["k"][0], w.large_halos(spark, sf_dir)
    rounds: dict[str, list[float]] = {}
    names = ["sequential", "one_ahead", "two_ahead"]
    for i in range(3):
        for s in names[i:] + names[:i]:
            began = time.perf_counter()
            force(segmented_shell_count(p, h, shells, n_segments=10, schedule=s, segment_by="column", column="l_orderkey"))
            rounds.setdefault(s, []).append(time.perf_counter() - began)
    seconds |= {f"large_{s}": round(median(x), 3) for s, x in rounds.items()}
    log = []
    w.staged_run(tenth, h, shells, log, "ideal", "k")
    seconds["large_ideal"] = round(ideal_reference(sum(x[5] for x in log), 10), 3)
    total = lambda m: sum(v for k, v in seconds.items() if k.startswith(f"tenth_{m}_"))
    over = lambda a, b: round(seconds[a] / max(seconds[b], 1e-3), 2)
    ratios = {
        "packed_over_insertion": round(total("insertion") / total("packed"), 2),
        "build": over("tenth_insertion_build", "tenth_packed_build"),
        "search": over("tenth_insertion_search", "tenth_packed_search"),
        "destroy": over("tenth_insertion_destroy", "tenth_packed_destroy"),
        "vector_over_scalar": round(total("scalar") / total("vector"), 2),
        "one_ahead_over_sequential": over("large_sequential", "large_one_ahead"),
        "two_ahead_over_sequential": over("large_sequential", "large_two_ahead"),
    }
    print(json.dumps({"metric": "shell_count_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "ratios": ratios, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
