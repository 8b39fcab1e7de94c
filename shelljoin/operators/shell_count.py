"""Shell counts: how many points lie in each shell around each halo, by any method.

All methods give the same counts. Results are wide (a column for each shell), long,
arrays, or cumulative."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..points import AXES, CELL, Box
from ..shells import ShellSpec, shell_of
from . import tiles
from .joins import cell_index, distance, distance_join, grid_counts, images_of, prefixed, spread, theta_pairs, too_many
from .periodic import check_radius, ghost_points, query_images

METHODS = ("per_shell_joins", "merged_theta", "cell_grid", "packed_tree", "insertion_tree")


#: A cell with more than this times the points of an even spread makes the grid look at too many pairs.
CLUMPED = 20


def plan_method(points: DataFrame, halos: DataFrame, shells: ShellSpec, box: Box | None) -> str:
    """A nested loop for small products, the grid while points are spread evenly over many cells, else the tree."""
    n = points.count()
    if n * halos.count() <= 10**7:
        return "merged_theta"
    if box is None or box.side < 3 * shells.outer:
        return "packed_tree"
    cells = int(box.side // shells.outer)
    fullest = points.groupBy(*[cell_index(F.col(a), box, cells) for a in AXES]).count().agg(F.max("count")).first()[0] or 0
    return "packed_tree" if fullest > CLUMPED * max(1, n / cells**3) else "cell_grid"


def _pairs_to_long(pairs: DataFrame, shells: ShellSpec) -> DataFrame:
    shell = shell_of(F.col("d2"), shells).alias("shell")
    return pairs.select("halo_id", shell).groupBy("halo_id", "shell").agg(F.count("*").alias("n"))


def long_to_wide(long: DataFrame, halos: DataFrame, shells: ShellSpec, keep_empty: bool = True) -> DataFrame:
    columns = [F.sum(F.when(F.col("shell") == k, F.col("n")).otherwise(0)).cast("long").alias(c) for k, c in enumerate(shells.names)]
    return all_halos(long.groupBy("halo_id").agg(*columns), halos, shells, keep_empty)


def all_halos(wide: DataFrame, halos: DataFrame, shells: ShellSpec, keep_empty: bool) -> DataFrame:
    if not keep_empty:
        return wide
    return halos.select("halo_id").join(wide, "halo_id", "left").fillna(0, shells.names)


def _images(halos: DataFrame, shells: ShellSpec, box: Box | None, periodic: str | None) -> DataFrame:
    if box is not None and box.periodic and periodic == "images":
        return query_images(halos, shells.outer, box)
    return halos.select("halo_id", *[F.col(a).alias(f"q{a}") for a in AXES])


def _long(points, halos, shells, box, method, periodic, index_side, fanout, kernel, tile_rule, sort_algo, contained_shortcut, split, tile_points, wide) -> DataFrame:
    """halo_id, shell, n; with wide a column for each shell, where tasks can give that, and several rows a halo."""
    r = shells.outer
    if method in ("merged_theta", "cell_grid"):
        if periodic == "ghosts":
            points, box = ghost_points(points, r, box), Box(box.lo, box.side, False)
            if method == "cell_grid":
                raise ValueError("the grid wraps its cells; ghosts go with a nested loop or a tree")
        elif periodic == "images":
            raise ValueError("images go with a tree; joins take the nearest image")
        if method == "cell_grid" or too_many(halos, points):
            return grid_counts(halos, points, shells, box, wide)
        return _pairs_to_long(theta_pairs(halos, points, r, box), shells)
    if periodic == "min_image":
        raise ValueError("trees search images or ghosts")
    if box is not None and box.periodic:
        check_radius(r, box)
        if periodic == "ghosts":
            points = ghost_points(points, r, box)
    images = _images(halos, shells, box, periodic)
    if index_side == "halos":
        long = tiles.count_over_halo_tree(points, images, shells, fanout)
    else:
        edges = tiles.sampled_tiles(points, tile_points)
        index = "packed" if method == "packed_tree" else "insertion"
        joined = edges.joined(tiles.neighbours(points.sparkSession, edges, points.count()))
        trees = tiles.build_trees(points, edges, fanout, tile_rule, sort_algo, index, split, kernel=kernel, joined=joined)
        long = tiles.search_trees(trees, images, shells, joined, kernel, contained_shortcut, wide=wide)
        if wide:
            return long
    return long.groupBy("halo_id", "shell").agg(F.sum("n").alias("n"))


def shell_count(points: DataFrame, halos: DataFrame, shells: ShellSpec, box: Box | None = CELL, method: str = "auto", output: str = "wide", keep_empty: bool = True, periodic: str | None = "default", index_side: str = "points", fanout: int = 10, kernel: str = "vector", tile_rule: str = "balanced", sort_algo: str = "comparison", contained_shortcut: bool = False, split: str = "quadratic", tile_points: int = tiles.TILE_POINTS) -> DataFrame:
    """Counts for each halo (halo_id, x, y, z) and shell over points (x, y, z)."""
    if method == "auto":
        method = plan_method(points, halos, shells, box)
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    if periodic is None and box is not None:
        box = Box(box.lo, box.side, False)
    if periodic == "default":
        periodic = None if box is None or not box.periodic else "images" if "tree" in method else "min_image"
    if method == "per_shell_joins":
        return per_shell_joins(points, halos, shells, box, keep_empty)
    long = _long(points, halos, shells, box, method, periodic, index_side, fanout, kernel, tile_rule, sort_algo, contained_shortcut, split, tile_points, output != "long")
    if output == "long":
        return long
    if "shell" in long.columns:
        wide = long_to_wide(long, halos, shells, keep_empty)
    else:
        wide = all_halos(long.groupBy("halo_id").agg(*[F.sum(c).alias(c) for c in shells.names]), halos, shells, keep_empty)
    return {"wide": lambda x, s: x, "array": to_array, "cumulative": to_cumulative}[output](wide, shells)


def per_shell_joins(points: DataFrame, halos: DataFrame, shells: ShellSpec, box: Box | None = None, keep_empty: bool = True) -> DataFrame:
    """The plain relational form: a join and a count for each shell, joined by halo.

    Without keep_empty a halo must have points in every shell."""
    many = too_many(halos, points)
    h, p, d2 = prefixed(halos, "h", ("halo_id",)), spread(prefixed(points, "p", ())), distance(box)
    inner, out = 0, halos.select("halo_id")
    for name, outer in zip(shells.names, shells.int_r2, strict=True):
        if many:
            found = tiles.cell_counts(points, images_of(halos, math.sqrt(outer), box), math.sqrt(outer), [inner, outer])
            one = found.filter("shell = 1").groupBy("halo_id").agg(F.sum("n").alias(name))
        else:
            one = h.join(p, (d2 >= inner) & (d2 < outer)).groupBy("halo_id").agg(F.count("*").alias(name))
        out = out.join(one, "halo_id", "left" if keep_empty else "inner")
        inner = outer
    return out.fillna(0, shells.names)


def to_long(wide: DataFrame, shells: ShellSpec) -> DataFrame:
    pairs = F.explode(F.arrays_zip(F.sequence(F.lit(0), F.lit(shells.count - 1)).alias("shell"), F.array(*shells.names).alias("n")))
    return wide.select("halo_id", pairs.alias("e")).select("halo_id", F.col("e.shell").alias("shell"), F.col("e.n").alias("n"))


def to_array(wide: DataFrame, shells: ShellSpec) -> DataFrame:
    return wide.select("halo_id", F.array(*shells.names).alias("counts"))


def to_cumulative(wide: DataFrame, shells: ShellSpec) -> DataFrame:
    """Counts within each radius instead of between two."""
    counts = to_array(wide, shells)
    sums = [F.aggregate(F.slice("counts", 1, k + 1), F.lit(0).cast("long"), lambda a, b: a + b).alias(n) for k, n in enumerate(shells.names)]
    return counts.select("halo_id", *sums)


def rollup_counts(long: DataFrame, dims: DataFrame, names: list[str], cube: bool = False) -> DataFrame:
    """Sums of long counts by attributes of the halos and by shell, with subtotals; grouping_id has a bit for each column left out, the last column's lowest."""
    joined, by = long.join(dims, "halo_id"), [*names, "shell"]
    grouped = joined.cube(*by) if cube else joined.rollup(*by)
    return grouped.agg(F.grouping_id().alias("grouping_id"), F.sum("n").alias("n"))


def range_search(points: DataFrame, halos: DataFrame, r, box: Box, keep: tuple[str, ...] = (), method: str = "packed_tree") -> DataFrame:
    """The points closer than r to each halo, with squared distances: one search in the tree for each halo and image."""
    return distance_join(halos, points, r, box, "inner", method, keep)
