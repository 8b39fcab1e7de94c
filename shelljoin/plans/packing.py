"""Sizes of packed trees, and the packed tree as tables.

The exact tree ranks points over the whole input without a one-task window: a range
shuffle, counts of its partitions, and a rank within each. Every level is a table of
boxes; a page never straddles a tile, since tile widths are multiples of the fanout."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..geometry import sq_dist
from ..points import AXES, CELL, KEY
from ..session import discard, materialize, materialize_at, scratch_path


def ceil_root(n: int, num: int, den: int) -> int:
    """The least k with k^den >= n^num, in whole numbers."""
    goal, k = n**num, max(0, round(n ** (num / den)) - 2)
    while k**den < goal:
        k += 1
    while k and (k - 1) ** den >= goal:
        k -= 1
    return k


@dataclass(frozen=True)
class TreeSize:
    levels: tuple[int, ...]

    @property
    def total(self) -> int:
        return sum(self.levels)


def tree_size(n: int, fanout: int = 10) -> TreeSize:
    """Nodes of each level, points first."""
    if fanout < 2:
        raise ValueError("fanout must be at least 2")
    levels = [n]
    while levels[-1] > 1:
        levels.append(-(-levels[-1] // fanout))
    return TreeSize(tuple(levels))


def index_bytes(n: int, fanout: int = 10, bytes_per_node: int = 24) -> int:
    return tree_size(n, fanout).total * bytes_per_node


@dataclass(frozen=True)
class TilePlan:
    slabs: int
    slab_width: int
    strip_width: int


def tile_plan(n: int, fanout: int = 10, tile_rule: str = "balanced") -> TilePlan:
    """Tiles along the second axis and the points in each slab and strip."""
    pages = -(-n // fanout)
    width = max(ceil_root(pages, 2, 3), 1) * fanout
    strip = ceil_root(pages, 1, 2) if tile_rule == "printed" else ceil_root(pages, 1, 3)
    return TilePlan(-(-n // width) if n else 0, width, max(strip, 1) * fanout)


def global_rank(df: DataFrame, order: list[str], name: str, partitions: int | None = None) -> DataFrame:
    """df with a rank from 0 over all rows. Two shuffles at most; only counts of partitions reach the driver."""
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = materialize(df.repartitionByRange(n, *order).withColumn("_part", F.spark_partition_id()))
    counts = sorted((r["_part"], r["n"]) for r in dealt.groupBy("_part").agg(F.count("*").alias("n")).collect())
    starts, total = [], 0
    for part, k in counts:
        starts.append((part, total))
        total += k
    before = F.broadcast(spark.createDataFrame(starts, "_part int, _before long"))
    within = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return dealt.join(before, "_part").withColumn(name, F.col("_before") + within - 1).drop("_part", "_before")


def make_leaves(points: DataFrame, key=KEY) -> DataFrame:
    """Level 0: each point a box without size, numbered by its key."""
    ids = global_rank(points, list(key), "node_id")
    return ids.select(F.lit(0).alias("level"), "node_id", *[F.col(a).alias(f"{s}_{a}") for a in AXES for s in ("lo", "hi")], F.lit(1).cast("long").alias("n_points"))


def packed_positions(nodes: DataFrame, n: int, fanout: int, tile_rule: str = "balanced") -> DataFrame:
    """nodes with slab, strip and position in packing order."""
    plan = tile_plan(n, fanout, tile_rule)
    centre = nodes.withColumns({f"_{a}": F.col(f"lo_{a}") + F.col(f"hi_{a}") for a in AXES})
    ranked = global_rank(centre, ["_x", "node_id"], "_r1").withColumn("slab", F.expr(f"_r1 div {plan.slab_width}"))
    second = F.row_number().over(Window.partitionBy("slab").orderBy("_y", "node_id")) - 1
    ranked = ranked.withColumn("_r2", second.cast("long")).withColumn("strip", F.expr(f"_r2 div {plan.strip_width}"))
    third = F.row_number().over(Window.partitionBy("slab", "strip").orderBy("_z", "node_id")) - 1
    place = F.col("slab") * plan.slab_width + F.col("strip") * plan.strip_width + third
    return ranked.withColumn("position", place.cast("long")).drop("_x", "_y", "_z", "_r1", "_r2")


def pack_level(placed: DataFrame, level: int, fanout: int) -> DataFrame:
    """Parents of consecutive pages: the box over the children and their points."""
    boxes = [f(f"{s}_{a}").alias(f"{s}_{a}") for a in AXES for s, f in (("lo", F.min), ("hi", F.max))]
    return placed.groupBy(F.expr(f"position div {fanout}").alias("node_id")).agg(*boxes, F.sum("n_points").alias("n_points")).select(F.lit(level).alias("level"), "node_id", *[f"{s}_{a}" for a in AXES for s in ("lo", "hi")], "n_points")


@dataclass
class PackedTree:
    """All levels as one table; leaves are level 0. parent_id is a node of the level above, null for the root."""

    nodes: DataFrame
    size: TreeSize
    paths: tuple[str, ...] = ()

    def destroy(self) -> None:
        """Deletes the levels' tables; nodes can't be read afterwards."""
        for path in self.paths:
            discard(self.nodes.sparkSession, path)


def build_packed_tree(points: DataFrame, fanout: int = 10, tile_rule: str = "balanced", key=KEY) -> PackedTree:
    spark, paths = points.sparkSession, []

    def stored(df: DataFrame) -> DataFrame:
        paths.append(scratch_path(spark))
        return materialize_at(df, paths[-1])

    first = stored(make_leaves(points, key))
    n = first.count()
    size, nodes, out = tree_size(n, fanout), first, None
    for level, n in enumerate(size.levels):
        if n > 1:
            placed = packed_positions(nodes, n, fanout, tile_rule) if n > fanout else nodes.withColumn("position", F.col("node_id"))
            nodes = stored(placed.select(*nodes.columns, F.expr(f"position div {fanout}").alias("parent_id"), "position"))
        else:
            nodes = nodes.withColumns({"parent_id": F.lit(None).cast("long"), "position": F.lit(0).cast("long")})
        level_nodes = nodes.drop("position")
        out = level_nodes if out is None else out.unionByName(level_nodes)
        if n > 1:
            nodes = pack_level(nodes, level + 1, fanout)
    if len(paths) > 1:
        discard(spark, paths.pop(0))
    return PackedTree(out, size, tuple(paths))


def descend(tree: PackedTree, images: DataFrame, r, level: int = 0) -> DataFrame:
    """halo_id, qx, qy, qz and the nodes of a level (node_id, boxes) that meet the query boxes: a join a level, of
    the nodes met so far with their children. No rows, if the tree has no such level.

    images: halo_id and centres qx, qy, qz. Boxes that touch a query's are followed, so nothing
    within reach is lost."""
    top = len(tree.size.levels) - 1
    q = {a: F.col(f"q{a}") for a in AXES}
    boxes = [f"{s}_{a}" for a in AXES for s in ("lo", "hi")]
    meet = [(F.col(f"lo_{a}") <= q[a] + r) & (q[a] - r <= F.col(f"hi_{a}")) for a in AXES]
    asked = images.select("halo_id", *[f"q{a}" for a in AXES])
    root = tree.nodes.filter(F.col("level") == max(top, level)).select("node_id", *boxes)
    met = asked.join(F.broadcast(root), meet[0] & meet[1] & meet[2])  # one row
    for below in range(top - 1, level - 1, -1):
        children = tree.nodes.filter(F.col("level") == below).select("node_id", "parent_id", *boxes)
        up = met.select("halo_id", *[f"q{a}" for a in AXES], F.col("node_id").alias("parent_id"))
        met = up.join(children, "parent_id").filter(meet[0] & meet[1] & meet[2])
    return met


def range_search_descent(tree: PackedTree, images: DataFrame, r) -> DataFrame:
    """halo_id, node_id, d2 of the records closer than r: a descent, and the distance itself as the last test."""
    met = descend(tree, images, r)
    d2 = sq_dist([f"q{a}" for a in AXES], [f"lo_{a}" for a in AXES])
    return met.withColumn("d2", d2).filter(F.col("d2") < r * r).select("halo_id", "node_id", "d2")


#: Cells along an axis in which overlapping boxes are looked for.
OVERLAP_CELLS = 16


def node_overlap_stats(nodes: DataFrame, level: int, side: int = CELL.side) -> DataFrame:
    """How many pairs of boxes of one level meet, and the sums of the boxes' and of the shared volumes.

    Why searches visit more than they need. Boxes meet in the cells that both touch; a pair counts
    in the cell of the lower corner of what it shares."""
    at = lambda c: F.least(F.greatest(F.floor(c * OVERLAP_CELLS / side), F.lit(0)), F.lit(OVERLAP_CELLS - 1)).cast("int")
    a = nodes.filter(F.col("level") == level).select("node_id", *[f"{s}_{x}" for x in AXES for s in ("lo", "hi")])
    for x in AXES:
        a = a.withColumn(f"c{x}", F.explode(F.sequence(at(F.col(f"lo_{x}")), at(F.col(f"hi_{x}")))))
    b = a.select(*[F.col(c) if c in ("cx", "cy", "cz") else F.col(c).alias(f"o_{c}") for c in a.columns])
    low = {x: F.greatest(f"lo_{x}", f"o_lo_{x}") for x in AXES}
    high = {x: F.least(f"hi_{x}", f"o_hi_{x}") for x in AXES}
    pairs = a.join(b, ["cx", "cy", "cz"]).filter(F.col("node_id") < F.col("o_node_id"))
    for x in AXES:
        pairs = pairs.filter((low[x] <= high[x]) & (F.col(f"c{x}") == at(low[x])))
    volume = lambda lo, hi: (hi["x"] - lo["x"]) * (hi["y"] - lo["y"]) * (hi["z"] - lo["z"])
    shared = pairs.agg(F.count("*").alias("pairs"), F.coalesce(F.sum(volume(low, high).cast("decimal(20,0)")), F.lit(0)).cast("string").alias("shared_volume"))
    own = nodes.filter(F.col("level") == level)
    whole = own.agg(F.coalesce(F.sum(volume({x: F.col(f"lo_{x}") for x in AXES}, {x: F.col(f"hi_{x}") for x in AXES}).cast("decimal(20,0)")), F.lit(0)).cast("string").alias("box_volume"))
    return shared.crossJoin(whole)  # one row each
