"""Pairs that don't leave their tasks, points that aren't dealt many times, and lone halos without a shuffle of pairs."""

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

import __spark_entry__ as driver
from shelljoin.operators import joins, tiles
from shelljoin.points import Box

SF, BOX = "/root/testdata/sf0.001", Box(0, 1000)


def _rows(df) -> list[tuple]:
    return sorted(map(tuple, df.collect()), key=repr)


def _sets(spark, n=400):
    rng = np.random.default_rng(5)
    p = np.r_[rng.integers(0, 1000, (n, 3)), rng.integers(300, 340, (200, 3))]
    h = np.r_[rng.integers(0, 1000, (40, 3)), rng.integers(290, 350, (20, 3))]
    return spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(p)], "id long, x long, y long, z long"), spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(h)], "halo_id long, x long, y long, z long")


def test_pairs_are_added_up_before_the_lookup(spark):
    """Before, each pair was a row that left Python."""
    p, h = _sets(spark)
    edges = [400, 2500, 120 * 120]
    pairs = joins.grid_pairs(h, p, 120, BOX).select(F.expr("CASE WHEN d2 < 400 THEN 0 WHEN d2 < 2500 THEN 400 ELSE 2500 END").cast("long").alias("d2"))
    assert _rows(joins.pairs_between(h, p, 120, BOX, edges)) == _rows(pairs.groupBy("d2").agg(F.count("*").alias("n")))
    with pytest.raises(ValueError, match="last edge"):
        joins.pairs_between(h, p, 120, BOX, [400])
    plan = driver.queries()["join_shell_lookup"](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and "FlatMapGroupsInArrow" not in plan
    assert "lo#" in plan  # the shells are still looked up by a join


def test_points_are_not_dealt_many_times(spark, monkeypatch):
    """Before, a tile that many images meet had a task for each 25 000 of them, with all its points in each."""
    p, h = _sets(spark)
    edges, images = tiles.sampled_tiles(p, 50), joins.images_of(h, 120, BOX)
    monkeypatch.setattr(tiles, "PAIR_IMAGES", 1)
    want = _rows(joins.grid_pairs(h, p, 120, BOX, ("id",)))
    fine = tiles.crowded(images, 120, edges, 1)
    monkeypatch.setattr(tiles, "AGAIN", 0.5)
    monkeypatch.setattr(type(spark.sparkContext), "defaultParallelism", 1)
    few = tiles.crowded(images, 120, edges, 1, 1000)
    assert sum(n - 1 for n in fine.values()) > edges.tiles / 2 >= sum(n - 1 for n in few.values())
    assert max(tiles.crowded(images, 120, edges, 1, 8).values()) > max(few.values(), default=1)  # no task has more than its most
    assert _rows(joins.grid_pairs(h, p, 120, BOX, ("id",))) == _rows(joins.searched_pairs(h, p, 120, BOX, ("id",))) == want == _rows(joins.joined_cells(h, p, 120, BOX, ("id",)))


@pytest.mark.parametrize("method", ["cell_grid", "packed_tree"])
@pytest.mark.parametrize("box", [BOX, Box(0, 1000, False)])
def test_lone_halos_without_a_shuffle_of_pairs(spark, method, box):
    """Before, all pairs were shuffled to be joined with the halos once more."""
    p, h = _sets(spark)
    h = h.unionByName(spark.createDataFrame([(None, 310, 310, 310), (7, 320, 320, 320), (70, None, 1, 1), (71, 5, 5, 995), (71, 5, 5, 995)], h.schema))
    found = joins.distance_join(h, p, 60, box, "left", method, ("id",))
    plain = h.select("halo_id").join(joins.theta_pairs(h.dropna(subset=["x"]), p, 60, box, ("id",)), "halo_id", "left").select("halo_id", "id", "d2")
    assert found.columns == plain.columns and _rows(found) == _rows(plain)
    plan = joins.distance_join(_sets(spark)[1], p, 60, box, "left", method)._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" in plan and "LeftOuter" not in plan


@pytest.mark.parametrize("box", [BOX, Box(0, 1000, False)])
@pytest.mark.parametrize("kind", ["long", "double"])
def test_nearest_look_no_further_than_they_must(spark, box, kind):
    """Before, every halo went to all tiles within the radius and had its nearest points of each."""
    p, h = _sets(spark, 6000)
    h = h.unionByName(spark.createDataFrame([(80, -30, 500, 500), (81, 999, 999, 999), (82, None, 1, 1)], h.schema)) if not box.periodic else h
    p, h = (x.select(x.columns[0], *[F.col(a).cast(kind) for a in "xyz"]) for x in (p, h))
    order = Window.partitionBy("halo_id").orderBy("d2", "id")
    want = joins.theta_pairs(h, p, 300, box, ("id",)).withColumn("rank", F.row_number().over(order)).filter("rank <= 3")
    assert _rows(joins.nearest_k(h, p, 3, 300, box, ("id",))) == _rows(want)
    reach = tiles.with_reach(p, h, 300, 3, box)
    third = {r.halo_id: r.d2 for r in want.filter("rank = 3").collect()}
    far = {r.halo_id: r[tiles.REACH] for r in reach.collect()}
    assert all(far[i] ** 2 >= d2 for i, d2 in third.items()) and min(far.values()) < 300
    pairs = joins.tree_pairs(p, joins.images_of(h, 300, box), 300, ("id",), tile_points=200, nearest=3, index="cells").count()
    assert joins.tree_pairs(p, joins.images_of(reach, 300, box), 300, ("id",), tile_points=200, nearest=3, index="cells").count() < pairs / 2
