"""Blocks of centres against pages of points; grids that send no halos through the driver; nested loops of any size."""

import numpy as np
import pytest

from shelljoin.functions.catalog import shell_hist
from shelljoin.operators import joins, tiles
from shelljoin.operators.shell_count import shell_count
from shelljoin.plans import pages as pages_of
from shelljoin.plans.pages import cell_pages, count_in_pages, pairs_in_pages, tree_pages
from shelljoin.plans.tree import build_arrays
from shelljoin.points import Box
from shelljoin.shells import ShellSpec

SHELLS, BOX = ShellSpec((40, 90, 120)), Box(0, 1000)


@pytest.mark.parametrize("kind", [np.int64, np.float64])
@pytest.mark.parametrize("far", [0, 1 << 30])
def test_pages_agree_with_brute_force(kind, far):
    rng = np.random.default_rng(3)
    p, c = (rng.integers(0, 1000, (n, 3)).astype(kind) + far for n in (900, 70))
    p[:200] = p[0]
    p[200] = c[0] + np.array((90, 0, 0), kind)  # on an edge
    if far:
        p[-1] = 0
    d2 = ((c[:, None] - p) ** 2).sum(axis=2)
    r2 = np.array(SHELLS.int_r2)
    want = np.stack([((d2 < b) & (d2 >= a)).sum(axis=1) for a, b in zip((0, *r2), r2, strict=False)], axis=1)
    for pages in (cell_pages(p, 120), tree_pages(build_arrays(p, 5), 120)):
        assert (count_in_pages(pages, c, 120, r2) == want).all()
    found = {(int(q), int(i)) for a, b, _ in pairs_in_pages(cell_pages(p, 120), c, 120) for q, i in zip(a, b, strict=True)}
    assert found == {(int(q), int(i)) for q, i in zip(*np.nonzero(d2 < 120 * 120), strict=True)}


def _sets(spark):
    rng = np.random.default_rng(5)
    p = spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(rng.integers(0, 1000, (500, 3)))] + [(500, None, 1, 1)], "id long, x long, y long, z long")
    return p, spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(rng.integers(0, 1000, (40, 3)))], "halo_id long, x long, y long, z long")


def test_grids_broadcast_nothing(spark):
    p, h = _sets(spark)
    for df in (shell_count(p, h, SHELLS, BOX, method="cell_grid", output="long"), joins.grid_pairs(h, p, 120, BOX, ("id",)), joins.joined_cells(h, p, 120, BOX)):
        assert "Broadcast" not in df._jdf.queryExecution().executedPlan().toString()
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(joins.grid_pairs(h, p, 120, BOX)) == rows(joins.joined_cells(h, p, 120, BOX))


def test_large_nested_loops_and_small_batches(spark, monkeypatch):
    p, h = _sets(spark)
    rows = lambda df: sorted(map(tuple, df.collect()))
    options = [{"method": "merged_theta"}, {"method": "per_shell_joins"}]
    want = [rows(joins.theta_pairs(h, p, 120, BOX, ("id",))), *(rows(shell_count(p, h, SHELLS, BOX, **o)) for o in options)]
    monkeypatch.setattr(joins, "NESTED_PAIRS", 100)
    monkeypatch.setattr(tiles, "PAIR_ROWS", 10)
    assert [rows(joins.theta_pairs(h, p, 120, BOX, ("id",))), *(rows(shell_count(p, h, SHELLS, BOX, **o)) for o in options)] == want
    assert rows(joins.searched_pairs(h, p, 120, BOX, ("id",))) == want[0]


@pytest.mark.parametrize("method", ["cell_grid", "packed_tree"])
def test_counts_leave_tasks_in_columns(spark, method):
    p, h = _sets(spark)
    plan = shell_count(p, h, SHELLS, BOX, method=method)._jdf.queryExecution().executedPlan().toString()
    assert "shell#" not in plan  # else a row for each shell of each image, shuffled twice


@pytest.mark.parametrize("tabled", [0, 10**9])
@pytest.mark.parametrize("held", [64, 1 << 17])
def test_comparisons_and_table_agree(monkeypatch, tabled, held):
    rng = np.random.default_rng(9)
    p, c = np.r_[rng.integers(0, 3000, (2000, 3)), rng.integers(500, 520, (500, 3))], np.r_[rng.integers(-100, 3100, (90, 3)), rng.integers(495, 525, (60, 3))]
    monkeypatch.setattr(pages_of, "TABLED", tabled)
    monkeypatch.setattr(pages_of, "HELD", held)
    d2, r2 = ((c[:, None] - p) ** 2).sum(axis=2), np.array([1, 2, 25, 400, 401, 90_000, 640_000])
    want = np.stack([((d2 < b) & (d2 >= a)).sum(axis=1) for a, b in zip((0, *r2), r2, strict=False)], axis=1)
    for pages in (cell_pages(p, 800), tree_pages(build_arrays(p, 5), 800)):
        assert (count_in_pages(pages, c, 800, r2) == want).all()


def test_histograms_of_many_keys_in_one_call(spark):
    rows = spark.createDataFrame([(7, 0, 2), (7, 1599, 1), (7, 1600, 5), (9, 14_399, 1), (9, 14_400, 8)], "h long, d2 long, n long")
    assert rows.agg(shell_hist(SHELLS)("h", "d2", "n")).first()[0] == [[7, 3, 5, 0], [9, 0, 0, 1]]


def test_blocks_fetch_even_pages_near_first(monkeypatch):
    """Before, a block gathered each point by itself and looked at every page of its tile."""
    rng = np.random.default_rng(11)
    p, c = rng.integers(0, 5000, (3001, 3)), rng.integers(-600, 5600, (130, 3))
    d2, r2 = ((c[:, None] - p) ** 2).sum(axis=2), np.array([100, 40_000, 90_000, 640_000])
    want = np.stack([((d2 < b) & (d2 >= a)).sum(axis=1) for a, b in zip((0, *r2), r2, strict=False)], axis=1)
    for tabled in (0, 2, 16):
        monkeypatch.setattr(pages_of, "TABLED", tabled)
        for one in (cell_pages(p, 800), tree_pages(build_arrays(p, 7), 800)):
            even = pages_of.EvenPages(one)
            assert even.size.sum() == len(p) and even.size.max() <= pages_of.EVEN
            page, near, far = even.near(c[:1], 640_000.0)
            assert len(page) < len(even.size) and (np.diff(near) >= 0).all() and (near < 640_000).all() and (far >= near).all()
            assert (count_in_pages(one, c, 800, r2) == want).all()
    trees = [tree_pages(build_arrays(x, 7), 800) for x in (p[:900], p[:0], p[900:])]
    assert (count_in_pages(pages_of.all_pages(trees), c, 800, r2) == want).all()
    assert not count_in_pages(pages_of.all_pages([]), c, 800, r2).any()


def test_column_sums():
    rng = np.random.default_rng(2)
    for n in (0, 1, 254, 255, 256, 4321):
        m = rng.random((n, 5)) < 0.9
        assert (pages_of._column_sums(m) == m.sum(axis=0)).all()


def test_small_tiles_share_tasks(spark, monkeypatch):
    """Before, an image went to each of the tiles that it meets, and its counts came back from each."""
    p, h = _sets(spark)
    p = p.dropna()
    edges = tiles.sampled_tiles(p, 10)
    edges.salts[3] = 2  # dealt to two tasks, alone
    images = joins.images_of(h, 120, BOX)
    rows = lambda df: sorted(map(tuple, df.collect()))
    found = {}
    for each in (1, 2, 100):
        joined = edges.joined(each)
        assert joined.task[3] not in np.delete(joined.task, 3) and joined.salts[joined.task[3]] == 2
        trees = tiles.build_trees(p, edges, joined=joined)
        counts = tiles.search_trees(trees, images, SHELLS, joined, wide=True).persist()
        found[each] = rows(counts.groupBy("halo_id").sum(*SHELLS.names)), counts.count()
    assert found[1][0] == found[2][0] == found[100][0] and found[1][1] > found[100][1]
    want = rows(shell_count(p, h, SHELLS, BOX, method="packed_tree", keep_empty=False))
    assert found[2][0] == want
    monkeypatch.setattr(tiles, "neighbours", lambda *_: 2)
    for options in ({}, {"contained_shortcut": True}, {"kernel": "scalar"}, {"sort_algo": "radix"}):
        assert rows(shell_count(p, h, SHELLS, BOX, method="packed_tree", keep_empty=False, tile_points=10, **options)) == want
