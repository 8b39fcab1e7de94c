"""Points: the periodic cell, and particle and halo sets derived from the given tables.

Lattice points are BIGINT; one unit is a thousandth of a length, a side is a million."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

AXES = ("x", "y", "z")
KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "price_cents")
_MULTIPLIERS = (611953, 350377, 746773)


@dataclass(frozen=True)
class Box:
    """A cube [lo, lo + side) in each axis; wrap brings points outside back in."""

    lo: int = 0
    side: int = 1_000_000
    periodic: bool = True
    wrap: bool = False

    @property
    def hi(self):
        return self.lo + self.side


CELL = Box()


@dataclass(frozen=True)
class PointSpec:
    """Which columns of a table identify a point and which are its axes, in order; any number of axes."""

    id_cols: tuple[str, ...] = ("id",)
    axes: tuple[str, ...] = AXES

    def select(self, df: DataFrame) -> DataFrame:
        """The identifying columns and the axes, under their standard names where there are three."""
        names = AXES if len(self.axes) == len(AXES) else self.axes
        return df.select(*self.id_cols, *[F.col(a).alias(n) for a, n in zip(self.axes, names, strict=True)])


def attribute_points(lineitem: DataFrame) -> DataFrame:
    """Line items in a box of price in cents, day of shipping since 1992 and quantity: not periodic."""
    day = F.datediff(F.to_date("l_shipdate"), F.lit("1992-01-01").cast("date")).cast("long")
    return lineitem.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", cents(F.col("l_extendedprice")).alias("price_cents"), cents(F.col("l_extendedprice")).alias("x"), day.alias("y"), F.col("l_quantity").cast("long").alias("z"))


def cents(column: Column) -> Column:
    return F.round(column * 100).cast("long")


def _long(name: str) -> Column:
    return F.col(name).cast("long")


def uniform_particles(lineitem: DataFrame, box: Box = CELL) -> DataFrame:
    """The uniformly random stand-in: one particle for each line item."""
    e, s = F.col("price_cents"), box.side
    key = lineitem.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", cents(F.col("l_extendedprice")).alias("price_cents"))
    return key.select(
        *KEY,
        ((611953 * _long("l_orderkey") + 7919 * _long("l_partkey") + 31 * e) % s).alias("x"),
        ((350377 * _long("l_partkey") + 15485 * _long("l_suppkey") + 104729 * e) % s).alias("y"),
        ((746773 * _long("l_suppkey") + 48611 * _long("l_orderkey") + 7907 * e + 142867 * _long("l_linenumber")) % s).alias("z"),
    )


def _clump(centre: Column, amount: Column, spread: Column, axis: int, side: int) -> Column:
    q = (_MULTIPLIERS[axis] * centre) % 1000
    return (q * q + (F.floor(amount / 41**axis) % 41 - 20) * 150 * spread + side) % side


def clumped_particles(lineitem: DataFrame, box: Box = CELL) -> DataFrame:
    """The clustered stand-in: particles around the place of their part."""
    key = lineitem.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", cents(F.col("l_extendedprice")).alias("price_cents"))
    return key.select(*KEY, *[_clump(_long("l_partkey"), F.col("price_cents"), _long("l_linenumber"), a, box.side).alias(n) for a, n in enumerate(AXES)])


def uniform_halos(orders: DataFrame, keep: Column | None = None, box: Box = CELL) -> DataFrame:
    t, s = cents(F.col("o_totalprice")), box.side
    rows = orders if keep is None else orders.filter(keep)
    return rows.select(
        _long("o_orderkey").alias("halo_id"),
        ((611953 * _long("o_orderkey") + 7919 * _long("o_custkey") + 31 * t) % s).alias("x"),
        ((350377 * _long("o_custkey") + 104729 * t) % s).alias("y"),
        ((48611 * _long("o_orderkey") + 7907 * t) % s).alias("z"),
    )


def clumped_halos(orders: DataFrame, keep: Column | None = None, box: Box = CELL) -> DataFrame:
    rows = orders if keep is None else orders.filter(keep)
    t = cents(F.col("o_totalprice"))
    return rows.select(_long("o_orderkey").alias("halo_id"), *[_clump(_long("o_custkey"), t, F.lit(1), a, box.side).alias(n) for a, n in enumerate(AXES)])


def embedding_points(embeddings: DataFrame, dims: int = 3) -> DataFrame:
    return embeddings.select(F.col("vec_id").alias("id"), F.slice("embedding", 1, dims).alias("p"), "label")


def event_points(events: DataFrame) -> DataFrame:
    """Arriving particles: value, second of the day and user as axes, ts as event time."""
    return events.select(
        "event_id",
        "ts",
        (cents(F.col("value")) * 17 % CELL.side).alias("x"),
        ((F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")).cast("long") * 11 % CELL.side).alias("y"),
        (F.col("user_id") * 7919 % CELL.side).alias("z"),
    )


def validate_points(df: DataFrame, box: Box = CELL) -> tuple[DataFrame, DataFrame]:
    """(clean, rejected): rows with a null or NaN coordinate, or outside the cell without wrap, are rejected."""
    usable = F.lit(True)
    for a in AXES:
        c = F.col(a)
        usable &= c.isNotNull() & ~F.isnan(c.cast("double"))
        if not box.wrap:
            usable &= (c >= box.lo) & (c < box.hi)
    usable = F.coalesce(usable, F.lit(False))
    clean = df.filter(usable)
    if box.wrap:
        clean = clean.withColumns({a: F.pmod(F.col(a) - box.lo, F.lit(box.side)) + box.lo for a in AXES})
    return clean, df.filter(~usable)
