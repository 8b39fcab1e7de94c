"""Two ways to treat a periodic cell: more queries, or more points."""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..points import AXES, Box


def check_radius(r, box: Box | None) -> None:
    """A point may not be met through two images."""
    if box is not None and box.periodic and 2 * r > box.side:
        raise ValueError("the outer radius exceeds half the side of the periodic cell")


def _shifts(axis: str, r, box: Box) -> Column:
    """0, and one side up or down where the query leaves the cell below or above."""
    low = F.when(F.col(axis) - r < box.lo, F.lit(1))
    high = F.when(F.col(axis) + r > box.hi, F.lit(-1))
    return F.array_compact(F.array(F.lit(0), low, high))


def query_images(halos: DataFrame, r, box: Box) -> DataFrame:
    """Every halo and its copies shifted by a side along any of the axes where its query box leaves the cell."""
    check_radius(r, box)
    out = halos
    for a in AXES:
        out = out.withColumn(f"s{a}", F.explode(_shifts(a, r, box)))
    return out.select(*halos.columns, *[f"s{a}" for a in AXES], *[(F.col(a) + F.col(f"s{a}") * box.side).alias(f"q{a}") for a in AXES])


def image_count_histogram(halos: DataFrame, r, box: Box) -> DataFrame:
    """How many halos need 1, 2, 4 or 8 searches."""
    n = None
    for a in AXES:
        one = F.size(_shifts(a, r, box))
        n = one if n is None else n * one
    return halos.groupBy(n.cast("int").alias("searches")).agg(F.count("*").alias("halos"))


def ghost_points(points: DataFrame, r, box: Box, full: bool = False) -> DataFrame:
    """Points and their copies around the cell: all 26 cells' with full, else the rim that queries reach."""
    check_radius(r, box)
    out = points
    for a in AXES:
        if full:
            shifts = F.array(F.lit(0), F.lit(1), F.lit(-1))
        else:
            up = F.when(F.col(a) < box.lo + r, F.lit(1))
            down = F.when(F.col(a) >= box.hi - r, F.lit(-1))
            shifts = F.array_compact(F.array(F.lit(0), up, down))
        out = out.withColumn(f"g{a}", F.explode(shifts))
    return out.withColumns({a: F.col(a) + F.col(f"g{a}") * box.side for a in AXES})


def ghost_cell_count(dims: int = 3) -> int:
    return sum(1 for s in product((-1, 0, 1), repeat=dims) if any(s))


def image_search_bound(dims: int = 3) -> int:
    return 2**dims
