"""Box trees in numpy arrays, built and searched inside Arrow functions.

A tree is packed bottom-up: points are sorted along the first axis, each slab along
the second, each strip along the third, and runs of `fanout` get a parent with their
box; parents likewise, up to one root. Search moves a whole frontier of (query, node)
pairs down a level at a time."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from .packing import ceil_root

#: Queries whose frontier is held at once.
BATCH = 1024


@dataclass
class Level:
    """Nodes of one level: boxes, and for inner nodes their children's range and point count."""

    lo: np.ndarray
    hi: np.ndarray
    first: np.ndarray
    last: np.ndarray
    n: np.ndarray


@dataclass
class TreeArrays:
    """Levels from the root to the points."""

    levels: list[Level]
    #: Which of the points that the tree was built from each record is.
    rows: np.ndarray | None = None
    stats: dict = field(default_factory=lambda: {"visited": 0, "tested": 0, "false_alarms": 0})

    @property
    def nodes(self) -> int:
        return sum(len(x.n) for x in self.levels)


def radix_argsort(keys: np.ndarray, digit_bits: int = 16) -> np.ndarray:
    """Least-significant-digit order of integers or doubles, stable."""
    if keys.dtype.kind == "f":
        bits = (keys + 0.0).astype(np.float64).view(np.int64)
        u = np.where(bits < 0, ~bits.view(np.uint64), bits.view(np.uint64) | np.uint64(1 << 63))
    else:
        u = keys.astype(np.int64).view(np.uint64) ^ np.uint64(1 << 63)
    order, mask = np.arange(len(u)), np.uint64((1 << digit_bits) - 1)
    u = u - u.min() if len(u) else u
    top = int(u.max()) if len(u) else 0
    for shift in range(0, max(top.bit_length(), 1), digit_bits):
        digit = ((u[order] >> np.uint64(shift)) & mask).astype(np.uint16)
        order = order[np.argsort(digit, kind="stable")]
    return order


def _argsort(keys: np.ndarray, algorithm: str) -> np.ndarray:
    return radix_argsort(keys) if algorithm == "radix" else np.argsort(keys, kind="stable")


def pack_order(centre: np.ndarray, fanout: int, tile_rule: str = "balanced", sort_algo: str = "comparison") -> np.ndarray:
    """The order in which boxes with these centres are packed."""
    n, dims = centre.shape
    pages = -(-n // fanout)
    order = _argsort(centre[:, 0], sort_algo)
    widths = [ceil_root(pages, dims - a, dims) * fanout for a in range(1, dims)]
    if tile_rule == "printed" and dims == 3:
        widths[1] = ceil_root(pages, 1, 2) * fanout
    tile = np.zeros(n, np.int64)
    for axis, width in enumerate(widths, 1):
        begin = np.searchsorted(tile, tile, side="left")  # tiles never straddle their parents
        tile = tile * (n + 1) + (np.arange(n) - begin) // width
        tile = np.unique(tile, return_inverse=True)[1].reshape(-1)
        inner = _argsort(centre[order, axis], sort_algo)
        inner = inner[np.argsort(tile[inner], kind="stable")]
        order = order[inner]
    return order


def build_arrays(points: np.ndarray, fanout: int = 10, tile_rule: str = "balanced", sort_algo: str = "comparison") -> TreeArrays:
    if fanout < 2:
        raise ValueError("fanout must be at least 2")
    n = len(points)
    order = pack_order(points, fanout, tile_rule, sort_algo) if n else np.zeros(0, np.int64)
    p, rows = points[order], order
    levels = [Level(p, p, np.zeros(n, np.int64), np.zeros(n, np.int64), np.ones(n, np.int64))]
    while len(levels[0].n) > 1:
        below = levels[0]
        m = len(below.n)
        if len(levels) > 1 and m > fanout:
            order = pack_order(below.lo + below.hi, fanout, tile_rule, sort_algo)
            below = Level(*(x[order] for x in (below.lo, below.hi, below.first, below.last, below.n)))
            levels[0] = below
        begin = np.arange(0, m, fanout)
        levels.insert(0, Level(np.minimum.reduceat(below.lo, begin), np.maximum.reduceat(below.hi, begin), begin, np.minimum(begin + fanout, m), np.add.reduceat(below.n, begin)))
    return TreeArrays(levels, rows)


def build_scalar(points: np.ndarray, fanout: int = 10, tile_rule: str = "balanced") -> TreeArrays:
    """The same tree a number at a time; kept to measure what the arrays gain."""
    if fanout < 2:
        raise ValueError("fanout must be at least 2")

    def packed(centres: list[list], ids: list[int]) -> list[int]:
        pages, dims = -(-len(ids) // fanout), len(centres[0])
        widths = [ceil_root(pages, dims - a, dims) * fanout for a in range(1, dims)]
        if tile_rule == "printed" and dims == 3:
            widths[1] = ceil_root(pages, 1, 2) * fanout

        def parts(some: list[int], axis: int) -> list[int]:
            some = sorted(some, key=lambda i: centres[i][axis])
            if axis == dims - 1:
                return some
            return [i for a in range(0, len(some), widths[axis]) for i in parts(some[a : a + widths[axis]], axis + 1)]

        return parts(ids, 0)

    p = points.tolist()
    rows = packed(p, list(range(len(p)))) if p else []
    level = [(p[i], p[i], 0, 0, 1) for i in rows]
    levels = [level]
    while len(level) > 1:
        if len(levels) > 1 and len(level) > fanout:
            order = packed([[a + b for a, b in zip(lo, hi, strict=True)] for lo, hi, *_ in level], list(range(len(level))))
            level = levels[0] = [level[i] for i in order]
        above = []
        for a in range(0, len(level), fanout):
            some = level[a : a + fanout]
            lo = [min(x) for x in zip(*(c[0] for c in some), strict=True)]
            hi = [max(x) for x in zip(*(c[1] for c in some), strict=True)]
            above.append((lo, hi, a, a + len(some), sum(c[4] for c in some)))
        level = above
        levels.insert(0, level)
    kind, dims = points.dtype, points.shape[1]
    made = [Level(np.array([x[0] for x in v], kind).reshape(-1, dims), np.array([x[1] for x in v], kind).reshape(-1, dims), *(np.array([x[i] for x in v], np.int64) for i in (2, 3, 4))) for v in levels]
    return TreeArrays(made, np.array(rows, np.int64))


@dataclass
class ArrayLayout:
    """All nodes in one array each: the root first, level by level, the records last; children by place."""

    lo: np.ndarray
    hi: np.ndarray
    first_child: np.ndarray
    last_child: np.ndarray
    n_points: np.ndarray
    level_offsets: np.ndarray

    def to_tree(self) -> TreeArrays:
        """The levels again, as views of the arrays."""
        edge = self.level_offsets
        levels = []
        for i, (a, b) in enumerate(zip(edge[:-1], edge[1:], strict=True)):
            below = 0 if i == len(edge) - 2 else edge[i + 1]
            levels.append(Level(self.lo[a:b], self.hi[a:b], self.first_child[a:b] - below, self.last_child[a:b] - below, self.n_points[a:b]))
        return TreeArrays(levels)


def to_array_layout(tree: TreeArrays) -> ArrayLayout:
    size = [len(x.n) for x in tree.levels]
    edge = np.concatenate(([0], np.cumsum(size)))
    below = [edge[i + 1] if i < len(size) - 1 else 0 for i in range(len(size))]
    return ArrayLayout(
        np.concatenate([x.lo for x in tree.levels]),
        np.concatenate([x.hi for x in tree.levels]),
        np.concatenate([x.first + b for x, b in zip(tree.levels, below, strict=True)]),
        np.concatenate([x.last + b for x, b in zip(tree.levels, below, strict=True)]),
        np.concatenate([x.n for x in tree.levels]),
        edge,
    )


def _expand(first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    n = last - first
    parent = np.repeat(np.arange(len(n)), n)
    return parent, np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)


def frontier_descend(tree: TreeArrays, centres: np.ndarray, r) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, point, squared distance) of all points closer than r to their query."""
    found, r2 = [], r * r
    for at in range(0, len(centres), BATCH):
        c = centres[at : at + BATCH]
        lo, hi = c - r, c + r
        q, node = np.arange(len(c)), np.zeros(len(c), np.int64)
        if not len(tree.levels[0].n):
            continue
        for depth, level in enumerate(tree.levels):
            if depth:
                up = tree.levels[depth - 1]
                parent, node = _expand(up.first[node], up.last[node])
                q = q[parent]
            tree.stats["visited"] += len(q)
            keep = ((level.lo[node] <= hi[q]) & (lo[q] <= level.hi[node])).all(axis=1)
            q, node = q[keep], node[keep]
        gap = tree.levels[-1].lo[node] - c[q]
        d2 = (gap * gap).sum(axis=1)
        near = d2 < r2
        tree.stats["tested"] += len(q)
        tree.stats["false_alarms"] += int((~near).sum())
        found.append((q[near] + at, node[near], d2[near]))
    if not found:
        none = np.zeros(0, np.int64)
        return none, none, none
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def range_search_kernel(tree: TreeArrays, centres: np.ndarray, r) -> list[np.ndarray]:
    """For each centre, the places in the tree's records of the points closer than r."""
    q, point, _ = frontier_descend(tree, centres, r)
    order = np.argsort(q, kind="stable")
    return np.split(point[order], np.cumsum(np.bincount(q, minlength=len(centres)))[:-1]) if len(centres) else []


def count_shells_kernel(tree: TreeArrays, centres: np.ndarray, r, r2: np.ndarray, contained_shortcut: bool = False) -> np.ndarray:
    """Counts for each query and shell. With the shortcut, a node within one shell adds its points without descent."""
    k = len(r2)
    out = np.zeros((len(centres), k), np.int64)
    if not len(tree.levels[0].n):
        return out
    if not contained_shortcut:
        from .pages import count_in_pages, tree_pages

        return count_in_pages(tree_pages(tree, r), centres, r, r2)
    for at in range(0, len(centres), BATCH):
        c = centres[at : at + BATCH]
        q, node = np.arange(len(c)), np.zeros(len(c), np.int64)
        for depth, level in enumerate(tree.levels):
            if depth:
                up = tree.levels[depth - 1]
                parent, node = _expand(up.first[node], up.last[node])
                q = q[parent]
            tree.stats["visited"] += len(q)
            low, high = level.lo[node], level.hi[node]
            near = np.maximum(np.maximum(low - c[q], c[q] - high), 0)
            far = np.maximum(np.abs(low - c[q]), np.abs(high - c[q]))
            a = np.searchsorted(r2, (near * near).sum(axis=1), side="right")
            b = np.searchsorted(r2, (far * far).sum(axis=1), side="right")
            whole = (a == b) & (a < k)
            np.add.at(out, (q[whole] + at, a[whole]), level.n[node[whole]])
            go = (a != b) & (a < k)
            q, node = q[go], node[go]
    return out


def count_shells_scalar(tree: TreeArrays, centres: np.ndarray, r, r2: np.ndarray) -> np.ndarray:
    """The same a number at a time; kept to measure what the arrays gain."""
    levels = [(x.lo.tolist(), x.hi.tolist(), x.first.tolist(), x.last.tolist()) for x in tree.levels]
    out = np.zeros((len(centres), len(r2)), np.int64)
    edges = [v for v in r2.tolist()]
    for i, c in enumerate(centres.tolist()):
        stack = [(0, 0)] if levels[0][0] else []
        while stack:
            depth, node = stack.pop()
            lo, hi, first, last = levels[depth]
            if any(l > x + r or h < x - r for l, h, x in zip(lo[node], hi[node], c, strict=True)):
                continue
            if depth < len(levels) - 1:
                stack += [(depth + 1, j) for j in range(first[node], last[node])]
                continue
            d2 = sum((l - x) * (l - x) for l, x in zip(lo[node], c, strict=True))
            for k, edge in enumerate(edges):
                if d2 < edge:
                    out[i, k] += 1
                    break
    return out
