"""Points in pages with boxes, and blocks of near centres against all pages in their reach.

A block and the points of its pages make one matrix of distances, a product of two small
matrices where the numbers are whole; a search for each pair costs many times more."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np

from .tree import TreeArrays, _expand, pack_order

#: Centres in a block, at least and at most; distances held at once; pages within the reach of a query, along an axis.
BLOCKS, HELD, PAGES = (8, 32), 1 << 17, 8
#: Points in a page: with fewer, pages cost more than they spare.
LEAST = 16


@dataclass
class Pages:
    """Points page after page, which of the given points each is, the pages' edges and boxes."""

    p: np.ndarray
    rows: np.ndarray
    edge: np.ndarray
    lo: np.ndarray
    hi: np.ndarray

    def __post_init__(self):
        self.lo, self.hi = (np.ascontiguousarray(x.T, np.float64) for x in (self.lo, self.hi))

    def reached(self, c: np.ndarray, r) -> np.ndarray:
        """Places of the points whose page's box is no further than r from the box around c."""
        far = np.zeros(self.lo.shape[1])
        for lo, hi, first, last in zip(self.lo, self.hi, c.min(axis=0), c.max(axis=0), strict=True):
            gap = np.maximum(np.maximum(lo - last, first - hi), 0)
            far += gap * gap
        page = np.flatnonzero(far <= float(r) * r * (1 + 1e-9))
        return _expand(self.edge[page], self.edge[page + 1])[1]


def cell_pages(p: np.ndarray, r) -> Pages:
    """Cubic cells, a few along r but wide enough for LEAST points of an even spread; only those with points."""
    span = np.ptp(p, axis=0).astype(np.float64) + 1 if len(p) else np.ones(3)
    cell = np.floor((p - p.min(axis=0)) / max(r / (PAGES // 2), (LEAST * span.prod() / len(p)) ** (1 / 3))) if len(p) else p
    order = np.lexsort((cell[:, 2], cell[:, 1], cell[:, 0]))
    cell = cell[order]
    begin = np.flatnonzero(np.r_[True, (cell[1:] != cell[:-1]).any(axis=1)]) if len(p) else np.zeros(0, np.int64)
    return _paged(p[order], order, np.append(begin, len(p)))


def _paged(p: np.ndarray, rows: np.ndarray, edge: np.ndarray) -> Pages:
    begin = edge[:-1]
    if not len(begin):
        return Pages(p, rows, edge, p, p)
    return Pages(p, rows, edge, np.minimum.reduceat(p, begin), np.maximum.reduceat(p, begin))


def tree_pages(tree: TreeArrays, r) -> Pages:
    """The nodes of the tree's level that is a few nodes wide along r."""
    leaves = tree.levels[-1]
    n = len(leaves.n)
    span = np.ptp(leaves.lo, axis=0).astype(np.float64) + 1 if n else np.ones(leaves.lo.shape[1])
    goal = n * (float(r) / (PAGES // 2)) ** len(span) / span.prod()
    depth = next((i for i, x in enumerate(tree.levels) if n <= len(x.n) * max(goal, LEAST)), len(tree.levels) - 1)
    level = tree.levels[depth]
    node = np.arange(len(level.n))
    for up in tree.levels[depth:-1]:
        node = _expand(up.first[node], up.last[node])[1]
    return Pages(leaves.lo[node], node, np.r_[0, np.cumsum(level.n)], level.lo, level.hi)


def all_pages(pages: list[Pages]) -> Pages:
    """The pages of several trees; which of its tree's points each is no longer matters."""
    some = [x for x in pages if len(x.p)]
    if not some:
        none = np.zeros((0, 3), np.int64)
        return Pages(none, none[:, 0], np.zeros(1, np.int64), none, none)
    n = np.cumsum([0, *(len(x.p) for x in some)])
    edge = np.concatenate([[0], *(x.edge[1:] + a for x, a in zip(some, n, strict=False))])
    return Pages(np.concatenate([x.p for x in some]), np.arange(n[-1]), edge, *(np.concatenate([v.T for v in x]) for x in zip(*((x.lo, x.hi) for x in some), strict=True)))


def squared_distances(c: np.ndarray, p: np.ndarray) -> Callable[[slice], np.ndarray]:
    """The squared distances of a slice of the centres to every point; exact for whole numbers."""
    if c.dtype.kind == p.dtype.kind == "i":
        a, b = c - c[0], p - c[0]
        if max(abs(int(x)) for v in (a, b) for x in (v.min(), v.max())) < 1 << 24:  # sums stay below 2^53
            a, b = a.astype(np.float64), b.astype(np.float64).T
            left = np.column_stack((a * -2, (a * a).sum(axis=1), np.ones(len(a))))
            right = np.vstack((b, np.ones((1, b.shape[1])), (b * b).sum(axis=0)))
            return lambda some: left[some] @ right

    def plain(some: slice) -> np.ndarray:
        d2 = np.zeros((len(c[some]), len(p)), np.result_type(c, p))
        for x, y in zip(c[some].T, p.T, strict=True):
            gap = y - x[:, None]
            d2 += gap * gap
        return d2

    return plain


def blocks(c: np.ndarray, pages: Pages, r, reach=None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(centres, points, squared distances) of near centres and all points that one of them may reach; reach: how far each centre looks, if not r."""
    if not len(c) or not len(pages.p):
        return
    span, far = np.ptp(c, axis=0).astype(np.float64) + 1, np.asarray(r if reach is None else reach)
    each = int(min(max(len(c) * float(r) ** 3 / span.prod(), BLOCKS[0]), BLOCKS[1]))
    order = pack_order(c, each)
    for i in range(0, len(c), each):
        rows = order[i : i + each]
        at = pages.reached(c[rows], far if far.ndim == 0 else far[rows].max())
        if not len(at):
            continue
        distances, some = squared_distances(c[rows], pages.p[at]), max(1, HELD // len(at))
        for j in range(0, len(rows), some):
            yield rows[j : j + some], at, distances(slice(j, j + some))


class ShellTable:
    """Shells of squared distances by a table over their leading bits; the few in a bin with an edge are looked up."""

    BITS = 12

    def __init__(self, r2: np.ndarray):
        self.r2, self.k = r2, len(r2)
        edge = self._bins(np.asarray(r2, np.float64))
        self.table = np.searchsorted(edge, np.arange(int(edge[-1]) + 2), side="right")
        self.table[edge] = self.k + 1
        self.table = self.table.astype(np.int16 if self.k < 1 << 14 else np.int64)

    def _bins(self, d2: np.ndarray) -> np.ndarray:
        return d2.astype(np.float32).view(np.int32) >> self.BITS

    def counts(self, d2: np.ndarray) -> np.ndarray:
        """A row of shell counts for each row of d2."""
        bins = self._bins(d2)
        shell = self.table.take(np.minimum(bins, len(self.table) - 1, out=bins))
        width = self.k + 2
        out = np.bincount((shell + np.arange(0, len(d2) * width, width)[:, None]).reshape(-1), minlength=len(d2) * width).reshape(-1, width)
        if out[:, -1].any():
            at = np.flatnonzero(shell.reshape(-1) == self.k + 1)
            np.add.at(out, (at // d2.shape[1], np.searchsorted(self.r2, d2.reshape(-1)[at], side="right")), 1)
        return out[:, : self.k]


#: Shells' edges from which on a matrix is cheaper by the table than by a comparison for each.
TABLED = 16
#: Points of an even page, even pages whose common box is looked at first, and centres in a block of counts.
EVEN, RUN, COUNTED = 10, 32, 48


class EvenPages:
    """Pages cut into such of at most EVEN points, each a row as long as any, so that a page is fetched at once.

    A point is a row (x, y, z, 1, square of its norm) from an origin; missing ones are infinitely far."""

    def __init__(self, pages: Pages):
        size = np.diff(pages.edge)
        page, nth = _expand(np.zeros(len(size), np.int64), -(-size // EVEN))
        first = pages.edge[page] + nth * EVEN
        last = np.minimum(first + EVEN, pages.edge[page + 1])
        self.size, self.origin = last - first, pages.p[0]
        b = (pages.p - self.origin).astype(np.float64)
        rows = np.column_stack((b, np.ones(len(b)), (b * b).sum(axis=1)))
        place = first[:, None] + np.arange(EVEN)
        rows = rows[np.minimum(place, len(b) - 1)]
        rows[place >= last[:, None]] = np.append(np.zeros(b.shape[1] + 1), np.inf)
        self.rows = rows.reshape(len(first), -1)
        lo, hi = np.minimum.reduceat(pages.p, first), np.maximum.reduceat(pages.p, first)
        begin = np.arange(0, len(first), RUN)
        self.run = np.append(begin, len(first))
        self.lo, self.hi, self.run_lo, self.run_hi = (np.ascontiguousarray(x.T, np.float64) for x in (lo, hi, np.minimum.reduceat(lo, begin), np.maximum.reduceat(hi, begin)))

    def near(self, c: np.ndarray, r2: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pages closer to the box around c than r2, from near to far; the least and the largest squared distances, these of all pages so far."""
        box = list(zip(c.min(axis=0).astype(np.float64), c.max(axis=0).astype(np.float64), strict=True))

        def gaps(lo, hi, first, last):
            gap = np.maximum(np.maximum(lo - last, first - hi), 0)
            return gap * gap

        run = np.flatnonzero(sum(gaps(*x, *ends) for *x, ends in zip(self.run_lo, self.run_hi, box, strict=True)) < r2)
        page, near, far = _expand(self.run[run], self.run[run + 1])[1], 0, 0
        for lo, hi, ends in zip(self.lo, self.hi, box, strict=True):
            near = near + gaps(lo[page], hi[page], *ends)
            keep = np.flatnonzero(near < r2)  # the next axis need look at no others
            page, near = page[keep], near[keep]
        order = np.argsort(near)
        page, near = page[order], near[order]
        for lo, hi, (first, last) in zip(self.lo, self.hi, box, strict=True):
            span = np.maximum(hi[page] - first, last - lo[page])
            far = far + span * span
        return page, near, np.maximum.accumulate(far)


def _column_sums(m: np.ndarray) -> np.ndarray:
    """True values in each column: bytes are added up to 255 at a time, in whole stretches of rows."""
    each = len(m) // 255 + 1
    whole = len(m) // each * each
    bytes_ = m.view(np.uint8)
    sums = np.add.reduce(bytes_[:whole].reshape(-1, each * m.shape[1]), axis=0, dtype=np.uint8)
    return sums.reshape(each, -1).sum(axis=0, dtype=np.int64) + bytes_[whole:].sum(axis=0, dtype=np.int64)


def _in_pages(pages: Pages, c: np.ndarray, r2: np.ndarray) -> np.ndarray:
    """count_in_pages by comparisons: a block's pages go from near to far, so that most lie across few shells' edges.

    Exact, as coordinates and distances are whole numbers below 2^53."""
    even, table, edges = EvenPages(pages), ShellTable(r2), np.asarray(r2, np.float64)
    within = np.zeros((len(c), len(edges)), np.int32 if len(pages.p) < 1 << 31 else np.int64)
    each = COUNTED
    order = pack_order(c, each)
    for i in range(0, len(c), each):
        rows = order[i : i + each]
        page, near, far = even.near(c[rows], edges[-1])
        if not len(page):
            continue
        # All pages before an edge's begin are nearer than it, for all centres; none from its end on is.
        begin, end = np.searchsorted(far, edges), np.searchsorted(near, edges)
        across = np.cumsum(np.bincount(begin, minlength=len(page) + 1) - np.bincount(end, minlength=len(page) + 1))
        cut = int(np.flatnonzero(across > TABLED)[-1]) + 1 if across.max() > TABLED else 0
        begin, end, points = np.maximum(begin, cut), np.maximum(end, cut), np.append(0, np.cumsum(even.size[page]))
        a = (c[rows] - even.origin).astype(np.float64)
        right = np.vstack((a.T * -2, (a * a).sum(axis=1), np.ones(len(a))))
        found = np.repeat((points[begin] - points[cut])[:, None], len(rows), axis=1)
        step = max(1, HELD // (len(rows) * EVEN))
        for stop, s in [(cut, s) for s in range(0, cut, step)] + [(len(page), s) for s in range(cut, len(page), step)]:
            e = min(s + step, stop)
            d2 = even.rows.take(page[s:e], axis=0).reshape(-1, len(right)) @ right
            if s < cut:
                found += np.cumsum(table.counts(np.ascontiguousarray(d2.T)), axis=1).T
                continue
            first, last = (np.clip(x, s, e) - s for x in (begin, end))
            for k in np.flatnonzero(first < last).tolist():
                found[k] += _column_sums(d2[first[k] * EVEN : last[k] * EVEN] < edges[k])
        within[rows] = found.T
    return np.diff(within, axis=1, prepend=within.dtype.type(0))


def count_in_pages(pages: Pages, c: np.ndarray, r, r2: np.ndarray) -> np.ndarray:
    """Points of each shell around each centre."""
    if not len(c) or not len(pages.p):
        return np.zeros((len(c), len(r2)), np.int64)
    if c.dtype.kind == pages.p.dtype.kind == "i" and max(abs(int(x)) for v in (c, pages.p) for y in (v - pages.p[0],) for x in (y.min(), y.max())) < 1 << 24:
        return _in_pages(pages, c, r2)
    out, shells = np.zeros((len(c), len(r2)), np.int64), ShellTable(r2)
    for q, _, d2 in blocks(c, pages, r):
        out[q] += shells.counts(d2)
    return out


def pairs_in_pages(pages: Pages, c: np.ndarray, r, nearest: int = 0, reach=None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(query, given point, squared distance) of all pairs closer than r, or of each query's nearest and all as near as the last of these.

    reach: for each query, no less than how far its nearest are; none further is looked for."""
    far = None if reach is None or np.ndim(reach) == 0 else np.asarray(reach, np.float64)
    for q, at, d2 in blocks(c, pages, r, far):
        near = d2 < r * r
        if far is not None:
            near &= d2 <= (far[q] * far[q])[:, None]
        if 0 < nearest < d2.shape[1]:
            near &= d2 <= np.partition(d2, nearest - 1, axis=1)[:, nearest - 1 : nearest]
        near = np.flatnonzero(near)
        i, j = np.divmod(near, d2.shape[1])
        yield q[i], pages.rows[at[j]], d2.reshape(-1)[near]
