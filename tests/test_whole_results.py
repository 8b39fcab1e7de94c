"""Queries that did less than their whole job."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as driver
from shelljoin.operators import catalog
from shelljoin.plans import packing

SF = "/root/testdata/sf0.001"


def _by_sql(sql: str, *tables: str) -> tuple[list[str], list[tuple]]:
    con = duckdb.connect()
    for table in tables:
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{SF}/{table}.parquet'")
    result = con.execute(sql)
    return [c[0] for c in result.description], result.fetchall()


@pytest.mark.parametrize("name", ["agg_cube", "agg_rollup"])
def test_counts_by_shell_with_grouping_id(spark, name):
    """Before, the shells were added up, and a subtotal was told from a null by nothing."""
    found = driver.queries()[name](spark, SF)
    names, want = _by_sql(driver.oracle_sql()[name], "lineitem", "orders", "customer", "nation")
    assert found.columns == names and {"shell", "grouping_id"} <= set(names)
    assert dict(found.dtypes)["grouping_id"] == "bigint"
    assert sorted(map(repr, map(tuple, found.collect()))) == sorted(map(repr, want))
    whole = found.filter("grouping_id = 7").first().n
    assert found.filter("grouping_id = 0").agg(F.sum("n")).first()[0] == whole
    assert found.filter("grouping_id = 0").select("shell").distinct().count() > 1


@pytest.mark.parametrize(("name", "kind", "rule"), [("pack_levels", "u", "balanced"), ("pack_levels_printed", "k", "printed")])
def test_all_levels_to_the_root(spark, monkeypatch, name, kind, rule):
    """Before, levels above the seventh were left out, here the upper six of thirteen."""
    build = packing.build_packed_tree
    monkeypatch.setattr(packing, "build_packed_tree", lambda points, **options: build(points, fanout=2, **options))
    monkeypatch.setattr(catalog, "_C", 2)
    found = driver.queries()[name](spark, SF)
    names, want = _by_sql(catalog.all_levels_sql(kind, rule), "lineitem")
    assert found.columns == names
    rows = sorted(map(tuple, found.collect()))
    assert rows == sorted(want)
    n = spark.read.parquet(f"{SF}/lineitem.parquet").count()
    assert rows[-1][0] == len(packing.tree_size(n, 2).levels) - 1 > 7 and rows[-1][-1] == n
