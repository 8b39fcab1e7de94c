"""Trees: layouts, builds, descents and pair searches against brute force; tiles that are salted or crowded."""

import numpy as np
import pytest

from shelljoin.operators import periodic, segments, tiles
from shelljoin.operators.joins import distance_join
from shelljoin.operators.shell_count import shell_count
from shelljoin.plans import packing
from shelljoin.plans.tree import build_arrays, build_scalar, frontier_descend, range_search_kernel, to_array_layout
from shelljoin.points import Box
from shelljoin.shells import ShellSpec

BOX, R, SHELLS = Box(0, 1000), 120, ShellSpec((40, 90, 120))


def _sets(seed=0, n=700, m=60):
    rng = np.random.default_rng(seed)
    p = rng.integers(0, 1000, (n, 3))
    p[: n // 3] = p[: n // 3] // 40 + 10  # a clump in a corner
    p[n // 3 : n // 3 + 40] = (500, 500, 500)  # equal points
    return p, np.concatenate((rng.integers(0, 1000, (m, 3)), [(1, 1, 1), (500, 500, 500), (999, 500, 0)]))


def _frames(spark, p, c):
    points = spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(p)], "id long, x long, y long, z long")
    return points, spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(c)], "halo_id long, x long, y long, z long")


def _d2(p, c, side=None):
    d = np.abs(c[:, None] - p)
    return ((np.minimum(d, side - d) if side else d) ** 2).sum(axis=2)


def test_layout_and_scalar_build():
    p, c = _sets()
    for rule in ("balanced", "printed"):
        tree, slow = build_arrays(p, 7, rule), build_scalar(p, 7, rule)
        assert [len(x.n) for x in tree.levels] == [len(x.n) for x in slow.levels] == list(reversed(packing.tree_size(len(p), 7).levels))
        for a, b in zip(tree.levels, slow.levels, strict=True):
            assert (a.n == b.n).all() and a.n.sum() == len(p)
        layout = to_array_layout(tree)
        assert len(layout.n_points) == packing.tree_size(len(p), 7).total
        assert (layout.lo[0] == p.min(axis=0)).all() and (layout.hi[0] == p.max(axis=0)).all() and layout.n_points[0] == len(p)
        inner = slice(0, layout.level_offsets[-2])
        for i in range(*inner.indices(10**9)):
            kids = slice(layout.first_child[i], layout.last_child[i])
            assert (layout.lo[i] == layout.lo[kids].min(axis=0)).all() and layout.n_points[i] == layout.n_points[kids].sum()
        want = [set(np.flatnonzero(x < R * R).tolist()) for x in _d2(p, c)]
        for t in (tree, slow, to_array_layout(tree).to_tree()):
            rows = (t.rows if t.rows is not None else tree.rows)
            assert [set(rows[x].tolist()) for x in range_search_kernel(t, c, R)] == want
        assert tree.stats["visited"] > tree.stats["tested"] >= tree.stats["false_alarms"] > 0
    assert range_search_kernel(build_arrays(p[:0], 7), c, R)[0].size == 0 and range_search_kernel(tree, c[:0], R) == []


@pytest.mark.parametrize("side", [None, 1000])
def test_pairs_by_tree(spark, side, monkeypatch):
    p, c = _sets(1)
    points, halos = _frames(spark, p, c)
    box = BOX if side else Box(0, 1000, False)
    d2 = _d2(p, c, side)
    want = {(int(h), int(i), int(d2[h, i])) for h, i in zip(*np.nonzero(d2 < R * R), strict=True)}
    monkeypatch.setattr(tiles, "PAIR_IMAGES", 10)  # crowded tiles have several tasks
    images = periodic.query_images(halos, R, box) if side else halos.selectExpr("halo_id", "x AS qx", "y AS qy", "z AS qz")
    found = tiles.tree_pairs(points, images, R, ("id",), tile_points=90).collect()
    assert {tuple(r) for r in found} == want and len(found) == len(want)
    lone = set(range(len(c))) - {h for h, *_ in want}
    near = 20
    have = set(np.flatnonzero((d2 < near * near).any(axis=1)).tolist())
    assert {r.halo_id for r in distance_join(halos, points, near, box, "semi").collect()} == have
    assert {r.halo_id for r in distance_join(halos, points, near, box, "anti").collect()} == set(range(len(c))) - have
    assert {r.halo_id for r in distance_join(halos, points, R, box, "left", keep=("id",)).collect() if r.d2 is None} == lone
    if side is None:
        tree = packing.build_packed_tree(points, 7, key=("id",))
        got = {tuple(r) for r in packing.range_search_descent(tree, images, R).collect()}
        assert got == want
        tree.destroy()
        with pytest.raises(Exception):
            tree.nodes.count()


def test_salted_and_crowded_tiles(spark, monkeypatch):
    p, c = _sets(2)
    p[:300] = (700, 20, 20)
    points, halos = _frames(spark, p, np.repeat(c, 3, axis=0))
    monkeypatch.setattr(tiles, "IMAGE_ROWS", 16)
    edges = tiles.sampled_tiles(points, 60)
    assert edges.tiles > 8 and edges.salts.max() > 1
    assert max(tiles.crowded(periodic.query_images(halos, R, BOX), R, edges, 16).values()) > 1
    d2 = _d2(p, np.repeat(c, 3, axis=0), 1000)
    want = {h: tuple(int(((x < b) & (x >= a)).sum()) for a, b in zip((0, 1600, 8100), (1600, 8100, 14400), strict=True)) for h, x in enumerate(d2)}
    for options in ({}, {"kernel": "scalar"}, {"contained_shortcut": True}, {"periodic": "ghosts"}):
        got = shell_count(points, halos, SHELLS, BOX, method="packed_tree", tile_points=60, **options).collect()
        assert {r[0]: tuple(r[1:]) for r in got} == want, options
    monkeypatch.setattr(tiles, "BROADCAST_IMAGES", 50)  # several trees on the halos' side
    got = shell_count(points, halos, SHELLS, BOX, method="packed_tree", index_side="halos").collect()
    assert {r[0]: tuple(r[1:]) for r in got} == want
    stats = tiles.search_stats(tiles.build_trees(points, edges), periodic.query_images(halos, R, BOX), R, edges).groupBy().sum("visited", "false_alarms").first()
    assert stats[0] > 0 and stats[1] > 0


def test_resumed_segments_and_pools(spark, tmp_path):
    p, c = _sets(3)
    points, halos = _frames(spark, p, c)
    log = []
    whole = segments.segmented_shell_count(points, halos, SHELLS, BOX, 3, "two_ahead", resume=str(tmp_path / "r"), timings=log).collect()
    assert [sum(1 for x in log if x[2] == s) for s in segments.STAGES] == [3, 3, 3]
    again = segments.segmented_shell_count(points, halos, SHELLS, BOX, 3, "two_ahead", resume=str(tmp_path / "r"), timings=log, threads=segments.StageThreads(2, 2)).collect()
    assert sorted(map(tuple, again)) == sorted(map(tuple, whole)) and len(log) == 9  # nothing ran again
    policy = segments.PoolPolicy()
    assert '<pool name="build-1-3">' in policy.allocation() and policy.apply(spark) is False  # this session has no FAIR pools
