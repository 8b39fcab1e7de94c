"""Where queries and their SQL parted: halves of seconds, trees of more levels than the SQL lists."""

from datetime import datetime, timedelta

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as driver
from shelljoin.plans import packing


def test_half_seconds(spark, tmp_path):
    at = datetime(2024, 1, 1)
    rows = [(i, at + timedelta(seconds=s), 1) for i, s in enumerate((0, 0.5, 2, 4.5, 8, 12.7))]
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long").write.parquet(str(tmp_path / "events.parquet"))
    got = driver.queries()["win_lag_gap"](spark, str(tmp_path)).orderBy("event_id").collect()
    want = duckdb.sql(driver.oracle_sql()["win_lag_gap"].replace("FROM events", f"FROM '{tmp_path}/events.parquet/*.parquet'") + " ORDER BY event_id").fetchall()
    assert [tuple(r) for r in got] == want


def test_levels_beyond_the_listed(spark, monkeypatch):
    nodes = spark.range(10).select(F.col("id").cast("int").alias("level"), F.lit(0).alias("parent_id"))
    monkeypatch.setattr(packing, "build_packed_tree", lambda *a, **b: packing.PackedTree(nodes, packing.tree_size(10**9)))
    for name in ("pack_levels", "pack_levels_printed"):
        assert "FROM l7" in driver.oracle_sql()[name] and "FROM l8" not in driver.oracle_sql()[name]
        assert sorted(r.level for r in driver.queries()[name](spark, "/root/testdata/sf0.001").collect()) == list(range(1, 8))


MOVED = ("cte_recursive", "schedule_model", "shell_linear", "shell_table", "speedup", "stage_breakdown", "tile_plan", "tree_size_table", "udtf_ghost_shifts")


@pytest.mark.parametrize("name", MOVED)
def test_read_a_table(spark, name):
    """Same rows as the SQL, which needs a given table."""
    con, sf = duckdb.connect(), "/root/testdata/sf0.001"
    with pytest.raises(duckdb.CatalogException):
        con.execute(driver.oracle_sql()[name])
    for table in ("lineitem", "customer"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    result = con.execute(driver.oracle_sql()[name])
    names = [c[0] for c in result.description]
    found = driver.queries()[name](spark, sf).select(*names).collect()
    assert sorted(repr(tuple(r)) for r in found) == sorted(repr(r) for r in result.fetchall())


def test_rounding_before(spark):
    assert tuple(spark.range(1).select(F.round(F.lit(0.5)), F.round(F.lit(2.5)), F.rint(F.lit(0.5)), F.rint(F.lit(2.5))).first()) == (1, 3, 0, 2)


def test_boxes_are_found_by_descent(spark):
    """The same rows as the SQL, and no loop over all boxes for each halo: only the root is tried with all."""
    con, sf = duckdb.connect(), "/root/testdata/sf0.001"
    for table in ("lineitem", "orders"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    found = driver.queries()["box_overlap_pairs"](spark, sf)
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "parent_id" in plan
    assert sorted(map(tuple, found.select("node_id", "halo_id").collect())) == sorted(con.execute(f"SELECT node_id, halo_id FROM ({driver.oracle_sql()['box_overlap_pairs']})").fetchall())
