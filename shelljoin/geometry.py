"""Distances, boxes and their tests, as columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from .points import AXES, Box


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def sq_dist(a, b) -> Column:
    """Squared distance of two points, each three columns; no square root."""
    parts = [(_c(p) - _c(q)) * (_c(p) - _c(q)) for p, q in zip(a, b, strict=True)]
    return reduce(lambda x, y: x + y, parts)


def sq_dist_nd(a, b) -> Column:
    """Of two arrays of any one length."""
    return F.aggregate(F.zip_with(a, b, lambda p, q: (p - q).cast("double") * (p - q).cast("double")), F.lit(0.0), lambda s, x: s + x)


def sq_dist_min_image(a, b, side) -> Column:
    """Squared distance to the nearest copy in a periodic cell."""
    parts = []
    for p, q in zip(a, b, strict=True):
        d = F.abs(_c(p) - _c(q))
        d = F.least(d, F.lit(side) - d)
        parts.append(d * d)
    return reduce(lambda x, y: x + y, parts)


def query_box(r, names=AXES, prefix: str = "") -> dict[str, Column]:
    """lo_x ... hi_z around a centre."""
    return {f"{prefix}lo_{a}": _c(a) - r for a in names} | {f"{prefix}hi_{a}": _c(a) + r for a in names}


def boxes_overlap(a: str, b: str, closed: bool = True, names=AXES) -> Column:
    """Whether boxes with column prefixes a and b meet; touching counts if closed."""
    less = (lambda p, q: p <= q) if closed else (lambda p, q: p < q)
    tests = [less(_c(f"{a}lo_{x}"), _c(f"{b}hi_{x}")) & less(_c(f"{b}lo_{x}"), _c(f"{a}hi_{x}")) for x in names]
    return reduce(lambda p, q: p & q, tests)


def box_contains(outer: str, inner: str, names=AXES) -> Column:
    tests = [(_c(f"{outer}lo_{x}") <= _c(f"{inner}lo_{x}")) & (_c(f"{inner}hi_{x}") <= _c(f"{outer}hi_{x}")) for x in names]
    return reduce(lambda p, q: p & q, tests)


def box_union_agg(names=AXES) -> list[Column]:
    return [f(f"{side}_{x}").alias(f"{side}_{x}") for x in names for side, f in (("lo", F.min), ("hi", F.max))]


def box_volume(prefix: str = "", names=AXES) -> Column:
    return reduce(lambda p, q: p * q, [(_c(f"{prefix}hi_{x}") - _c(f"{prefix}lo_{x}")).cast("double") for x in names])


def min_box_distance(point, box: str = "", names=AXES) -> Column:
    """Squared distance from a point to the nearest of a box."""
    parts = [F.greatest(_c(f"{box}lo_{x}") - _c(p), F.lit(0), _c(p) - _c(f"{box}hi_{x}")) for p, x in zip(point, names, strict=True)]
    return reduce(lambda a, b: a + b, [d * d for d in parts])


def max_box_distance(point, box: str = "", names=AXES) -> Column:
    parts = [F.greatest(F.abs(_c(f"{box}lo_{x}") - _c(p)), F.abs(_c(f"{box}hi_{x}") - _c(p))) for p, x in zip(point, names, strict=True)]
    return reduce(lambda a, b: a + b, [d * d for d in parts])


def out_of_bound(box: Box, prefix: str = "", names=AXES) -> dict[str, Column]:
    """For each axis, whether a query box leaves the cell below or above."""
    low = {f"below_{x}": _c(f"{prefix}lo_{x}") < box.lo for x in names}
    return low | {f"above_{x}": _c(f"{prefix}hi_{x}") > box.hi for x in names}


def morton3(x: Column, y: Column, z: Column, bits: int = 20) -> Column:
    """Z-order key: the axes' bits in turn, x lowest."""
    terms = []
    for i in range(bits):
        for shift, c in enumerate((x, y, z)):
            terms.append(F.shiftleft(F.shiftright(c, i).bitwiseAND(F.lit(1).cast("long")), 3 * i + shift))
    return reduce(lambda a, b: a.bitwiseOR(b), terms)
