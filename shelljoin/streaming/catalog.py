"""Streams of particles: a micro-batch is a segment. Runs until what is there is read."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.catalog import FORTY, counts_sql, halos, load, pairs_sql, particles
from ..operators.shell_count import all_halos, shell_count
from ..points import AXES, CELL, Box
from ..session import scratch_path
from ..shells import ShellSpec

QUERIES: dict = {}
SQL: dict = {}


def stream_segments(batches: DataFrame, halos: DataFrame, shells: ShellSpec, out: str, box: Box = CELL, checkpoint: str | None = None, method: str = "cell_grid"):
    """Starts a query that counts each micro-batch of points and writes its part under its batch id: a row
    for each halo with points, a column for each shell.

    A batch that runs again overwrites its own part, so none counts twice."""

    def one(points: DataFrame, batch: int) -> None:
        shell_count(points, halos, shells, box, method=method, keep_empty=False).write.mode("overwrite").parquet(f"{out}/batch={batch}")

    return batches.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint or f"{out}-checkpoint").trigger(availableNow=True).start()


def streamed_counts(spark, out: str, halos: DataFrame, shells: ShellSpec) -> DataFrame:
    return all_halos(_batches_added(spark, out, shells), halos, shells, True)


def _batches_added(spark, out: str, shells: ShellSpec) -> DataFrame:
    found = spark.read.schema(", ".join(["halo_id long", *(f"{c} long" for c in shells.names), "batch int"])).parquet(out)
    return found.groupBy("halo_id").agg(*[F.sum(c).alias(c) for c in shells.names])


def window_counts(events: DataFrame, width: str, slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Events and users in each window; the same for streams, where late says how long a window waits."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if timed.isStreaming:
        timed = timed.withWatermark("ts", late)
    return timed.groupBy(F.window("ts", width, slide) if slide else F.window("ts", width)).agg(F.count("*").alias("n"))


def _drained(stream: DataFrame, path: str) -> DataFrame:
    query = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def stream_shell_count(s, d):
    path, h = scratch_path(s), halos(s, d)
    particles(s, d).withColumn("part", F.col("l_orderkey") % 4).repartition(4, "part").drop("part").write.parquet(f"{path}/in")
    stream = s.readStream.schema(particles(s, d).schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    stream_segments(stream, h, FORTY, f"{path}/out").awaitTermination()
    return streamed_counts(s, f"{path}/out", h, FORTY)


def stream_dedup(s, d):
    path, e = scratch_path(s), load(s, d, "events")
    e.union(e).write.parquet(f"{path}/in")
    stream = s.readStream.schema(e.schema).parquet(f"{path}/in").withColumn("ts", F.col("ts").cast("timestamp"))
    return _drained(stream.withWatermark("ts", "31 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"), f"{path}/out")


def _completed(found: DataFrame, path: str) -> DataFrame:
    """The last state of an aggregate over a stream, in complete mode; a batch that runs again overwrites its own."""
    held: list[str] = []

    def one(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/out/batch={batch}")
        held.append(f"{path}/out/batch={batch}")

    found.writeStream.outputMode("complete").foreachBatch(one).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    s = found.sparkSession
    return s.read.schema(found.schema).parquet(held[-1]) if held else s.createDataFrame([], found.schema)


def _events_stream(s, path: str, *parts: DataFrame) -> DataFrame:
    """A stream of the parts, a file and micro-batch each, in their order."""
    for part in parts:
        part.coalesce(1).write.mode("append").parquet(f"{path}/in")
    return s.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in").withColumn("ts", F.col("ts").cast("timestamp"))


def _out_of_order(s, d, path: str) -> DataFrame:
    """The events of later days before those of earlier ones."""
    e = load(s, d, "events")
    half = F.dayofmonth("ts") > 15
    return _events_stream(s, path, e.filter(half), e.filter(~half))


def stream_tumbling(s, d):
    path = scratch_path(s)
    return _completed(window_counts(_out_of_order(s, d, path), "1 day").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n"), path)


def stream_sliding(s, d):
    path = scratch_path(s)
    return _completed(window_counts(_out_of_order(s, d, path), "1 day", "12 hours").select(F.date_format("window.start", "yyyy-MM-dd HH").alias("begins"), "n"), path)


def stream_session(s, d):
    """Sessions of a user's events: a stream in complete mode, its last state."""
    path = scratch_path(s)
    found = _out_of_order(s, d, path).withWatermark("ts", "2 hours").groupBy("user_id", F.session_window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return _completed(found.select("user_id", "n"), path)


#: What the last query that met late rows has dropped.
late_rows: list[int] = []


def stream_late(s, d):
    """Days as they close: the odd events come after all even ones, and those of closed days are too late.

    Rows are late by the watermark that the batch before worked with, so the last even event goes by itself."""
    path, e = scratch_path(s), load(s, d, "events")
    even = e.filter("event_id % 2 = 0")
    last = even.agg(F.max("ts")).first()[0]
    stream = _events_stream(s, path, even.filter(F.col("ts") < F.lit(last)), even.filter(F.col("ts") == F.lit(last)), e.filter("event_id % 2 = 1"))
    days = window_counts(stream, "1 day").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")
    query = days.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    late_rows[:] = [sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])]
    return s.read.schema(days.schema).parquet(f"{path}/out")


def interval_join(left: DataFrame, right: DataFrame, key: str, hours: int, late: str = "2 hours") -> DataFrame:
    """Pairs of two streams (id, key, ts) with the right row at most hours after the left; both sides' state ends with the watermark."""
    a = left.select(F.col("id").alias("a"), F.col(key).alias("_ak"), F.col("ts").alias("_at"))
    b = right.select(F.col("id").alias("b"), F.col(key).alias("_bk"), F.col("ts").alias("_bt"))
    if left.isStreaming:
        a, b = a.withWatermark("_at", late), b.withWatermark("_bt", late)
    near = (F.col("_ak") == F.col("_bk")) & (F.col("_bt") >= F.col("_at")) & (F.col("_bt") <= F.col("_at") + F.expr(f"INTERVAL {hours} HOURS"))
    return a.join(b, near).select("a", "b")


def stream_stream_join(s, d):
    path, e = scratch_path(s), load(s, d, "events").withColumn("id", F.col("event_id"))
    sides = [_events_stream(s, f"{path}-{i}", e.filter(f"event_id % 2 = {i}")) for i in (0, 1)]
    return _drained(interval_join(*sides, "user_id", 1), f"{path}/out")


def running_shells(stream: DataFrame, edges: list[float]) -> DataFrame:
    """user_id and its counts by range of value so far, after each micro-batch: state kept by Spark for each user."""

    def one(key, batches, state):
        counts = list(state.get[0]) if state.exists else [0] * (len(edges) + 1)
        for rows in batches:
            for i, n in enumerate(np.bincount(np.searchsorted(edges, rows["value"], side="right"), minlength=len(counts))):
                counts[i] += int(n)
        state.update((counts,))
        yield pd.DataFrame({"user_id": [key[0]], "counts": [counts]})

    return stream.groupBy("user_id").applyInPandasWithState(one, "user_id long, counts array<long>", "counts array<long>", "update", "NoTimeout")


def stream_state(s, d):
    """Running histograms of each user's values, the last of each."""
    path = scratch_path(s)

    def one(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/out/batch={batch}")

    found = running_shells(_out_of_order(s, d, path).select("user_id", "value"), [20.0, 50.0])
    found.writeStream.outputMode("update").foreachBatch(one).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    rows = s.read.schema("user_id long, counts array<long>, batch int").parquet(f"{path}/out")
    last = rows.groupBy("user_id").agg(F.max_by("counts", "batch").alias("c"))
    return last.select("user_id", *[F.element_at("c", i + 1).alias(n) for i, n in enumerate(("low", "mid", "high"))])


def stream_halo_join(s, d):
    """Particles of a stream with the static halos' cells around them: each micro-batch's pairs counted as it comes."""
    path, h = scratch_path(s), halos(s, d)
    p = particles(s, d).select(*AXES)
    p.repartition(2).write.parquet(f"{path}/in")
    stream = s.readStream.schema(p.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    within = ShellSpec((FORTY.outer,))
    stream_segments(stream, h, within, f"{path}/out").awaitTermination()
    return _batches_added(s, f"{path}/out", within).select("halo_id", F.col(within.names[0]).alias("n"))


def stream_static_join(s, d):
    path, e = scratch_path(s), load(s, d, "events")
    e.write.parquet(f"{path}/in")
    c = load(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return _drained(s.readStream.schema(e.schema).parquet(f"{path}/in").join(c, "user_id").select("event_id", "c_mktsegment"), f"{path}/out")


for _f, _sql in (
    (stream_shell_count, counts_sql("u")),
    (stream_dedup, "SELECT event_id, user_id FROM events"),
    (stream_tumbling, "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY day"),
    (
        stream_sliding,
        "SELECT strftime(s, '%Y-%m-%d %H') AS begins, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOURS, ts), time_bucket(INTERVAL 12 HOURS, ts) - INTERVAL 12 HOURS]) AS s FROM events) GROUP BY begins",
    ),
    (
        stream_session,
        "SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g",
    ),
    (
        stream_late,
        "WITH m AS (SELECT max(ts, 2) FILTER (event_id % 2 = 0)[2] - INTERVAL 2 HOURS AS w1, max(ts) - INTERVAL 2 HOURS AS w2 FROM events), "
        "e AS (SELECT event_id, date_trunc('day', ts) AS d FROM events) SELECT strftime(d, '%Y-%m-%d') AS day, count(*) AS n FROM e, m "
        "WHERE d + INTERVAL 1 DAY <= w2 AND (event_id % 2 = 0 OR d + INTERVAL 1 DAY > w1) GROUP BY d",
    ),
    (stream_stream_join, "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR WHERE a.event_id % 2 = 0 AND b.event_id % 2 = 1"),
    (stream_state, "SELECT user_id, count(*) FILTER (value < 20) AS low, count(*) FILTER (value >= 20 AND value < 50) AS mid, count(*) FILTER (value >= 50) AS high FROM events GROUP BY user_id"),
    (stream_halo_join, f"{pairs_sql('u')} SELECT halo_id, count(*) AS n FROM pairs GROUP BY halo_id"),
    (stream_static_join, "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey"),
):
    QUERIES[_f.__name__] = _f
    SQL[_f.__name__] = _sql
