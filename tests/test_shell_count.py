import numpy as np
import pytest
from pyspark.sql import functions as F

from shelljoin.operators import catalog, periodic, segments
from shelljoin.operators.shell_count import shell_count
from shelljoin.plans import packing
from shelljoin.plans.insertion import build_insertion
from shelljoin.plans.tree import build_arrays, count_shells_kernel, count_shells_scalar, pack_order, radix_argsort
from shelljoin.points import Box, validate_points
from shelljoin.shells import FORTY, ShellSpec, log_shells

SF = "/root/testdata/sf0.001"


def test_tree_sizes_and_tiles():
    sizes = {1: 1, 10: 11, 11: 14, 6_000: 6_667, 60_000: 66_667, 600_000: 666_667, 10**8: 111_111_111, 8 * 10**9: 8_888_888_889}
    assert {n: packing.tree_size(n).total for n in sizes} == sizes
    assert packing.tree_size(0).total == 0
    plan = packing.tile_plan(10**8)
    assert (plan.slabs, plan.slab_width) == (216, 464_160)
    assert packing.ceil_root(64, 1, 3) == 4 and packing.ceil_root(65, 1, 3) == 5


def test_shell_lists():
    assert FORTY.int_r2[:6] == (141, 218, 337, 522, 807, 1249)
    assert FORTY.int_r2[-2:] == (2_270_674_719, 59_282**2)
    r = log_shells(40, 0.001, 5).radii
    assert r[0] == pytest.approx(0.001) and r[-1] == 5 and r[1] / r[0] == pytest.approx(5000 ** (1 / 39))
    with pytest.raises(ValueError):
        ShellSpec((0.0, 1.0))


def test_schedule_model_and_ghost_cells():
    runs = [segments.schedule_model([8] * 3, [5] * 3, [1] * 3, k) for k in segments.SCHEDULES]
    assert runs == [42, 30, 27]
    assert [periodic.ghost_cell_count(d) for d in (1, 2, 3)] == [2, 8, 26]


def test_packing_by_hand():
    p = np.array([(i, 7 - i, 3 * i % 8) for i in range(8)])
    assert pack_order(p, 2).tolist() == [3, 4, 2, 5, 0, 1, 6, 7]
    assert build_arrays(p, 2).nodes == 15


@pytest.mark.parametrize("seed", range(3))
def test_kernels_agree_with_brute_force(seed):
    rng = np.random.default_rng(seed)
    p = rng.integers(0, 100, (rng.integers(0, 400), 3))
    p = np.concatenate((p, np.repeat([[50, 50, 50]], 25, axis=0)))
    c, r2 = rng.integers(0, 100, (30, 3)), np.array([100, 225, 900])
    d2 = ((c[:, None] - p) ** 2).sum(axis=2)
    want = np.stack([((d2 < b) & (d2 >= a)).sum(axis=1) for a, b in zip((0, 100, 225), r2, strict=True)], axis=1)
    tree = build_arrays(p, 4, sort_algo="radix")
    assert (count_shells_kernel(tree, c, 30, r2) == want).all()
    assert (count_shells_kernel(tree, c, 30, r2, contained_shortcut=True) == want).all()
    assert (count_shells_scalar(tree, c, 30, r2) == want).all()
    for split in ("quadratic", "linear"):
        assert (count_shells_kernel(build_insertion(p, 5, split), c, 30, r2) == want).all()
    assert (radix_argsort(p[:, 0]) == np.argsort(p[:, 0], kind="stable")).all()


def test_corner_halo(spark):
    points = [(1, 1, 1), (2, 1, 1), (999, 1, 1), (999, 999, 1), (999, 999, 999), (1, 1, 5), (1, 1, 6), (500, 500, 500)]
    p = spark.createDataFrame(points, "x long, y long, z long")
    h = spark.createDataFrame([(1, 1, 1, 1)], "halo_id long, x long, y long, z long")
    shells, box = ShellSpec((1, 2, 3, 4, 5)), Box(0, 1000)
    for options in ({"method": "merged_theta"}, {"method": "cell_grid"}, {"method": "packed_tree"}, {"method": "packed_tree", "periodic": "ghosts"}, {"method": "insertion_tree"}):
        assert tuple(shell_count(p, h, shells, box, **options).first())[1:] == (1, 1, 2, 1, 1), options
    assert tuple(shell_count(p, h, shells, box, method="packed_tree", periodic=None).first())[1:] == (1, 1, 0, 0, 1)
    assert periodic.query_images(h, 5, box).count() == 8
    with pytest.raises(ValueError):
        shell_count(p, h, ShellSpec((501,)), box, method="packed_tree").count()


def test_golden_totals_and_empty_sides(spark):
    # The published golden totals are of one order in 25.
    p, h = catalog.particles(spark, SF, "k"), catalog.halos(spark, SF, "k").filter("halo_id % 25 = 0")
    for options in ({"method": "packed_tree"}, {"method": "packed_tree", "tile_points": 500}, {"method": "packed_tree", "index_side": "halos"}, {"method": "cell_grid"}):
        rows = shell_count(p, h, FORTY, **options).collect()
        assert len(rows) == 60 and sum(sum(r[1:]) for r in rows) == 2417, options
    none = shell_count(p.limit(0), h, FORTY, method="packed_tree").collect()
    assert len(none) == 60 and not sum(sum(r[1:]) for r in none)
    assert shell_count(p, h.limit(0), FORTY, method="packed_tree").count() == 0


def test_rejected_points(spark):
    p = spark.createDataFrame([(1, 2, 3), (None, 2, 3), (1, 2, 2_000_000)], "x long, y long, z long")
    clean, rejected = validate_points(p)
    assert (clean.count(), rejected.count()) == (1, 2)
    assert validate_points(p, Box(wrap=True))[0].filter(F.col("z") >= 1_000_000).count() == 0


def test_grid_plan_has_no_nested_loop(spark):
    plan = shell_count(catalog.particles(spark, SF), catalog.halos(spark, SF), FORTY, method="cell_grid")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
