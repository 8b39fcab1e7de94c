"""The baseline: a box tree built one point at a time.

A point goes down to the child whose box grows least (then the smallest, then the
first); a full node splits in two by area alone, the pair that wastes most as seeds.
Search is the packed tree's."""

from __future__ import annotations

import numpy as np

from .tree import Level, TreeArrays


class _Node:
    __slots__ = ("lo", "hi", "children", "leaf")

    def __init__(self, leaf: bool, lo=None, hi=None, children=None):
        self.leaf, self.lo, self.hi, self.children = leaf, lo, hi, children or []


def _volume(lo, hi):
    return np.prod(hi - lo, axis=-1)


class InsertionTree:
    def __init__(self, dims: int = 3, fanout: int = 10, min_fill: float = 0.4, split: str = "quadratic"):
        if split not in ("quadratic", "linear"):
            raise ValueError("split is quadratic or linear")
        self.fanout, self.least, self.split = fanout, max(1, int(min_fill * fanout)), split
        self.root = _Node(True, np.full(dims, np.inf), np.full(dims, -np.inf))

    def insert(self, point) -> None:
        p = np.asarray(point, float)
        path, node = [], self.root
        while not node.leaf:
            path.append(node)
            lo, hi = np.stack([c.lo for c in node.children]), np.stack([c.hi for c in node.children])
            now = _volume(lo, hi)
            grown = _volume(np.minimum(lo, p), np.maximum(hi, p)) - now
            node = node.children[int(np.lexsort((now, grown))[0])]
        node.children.append(p)
        path.append(node)
        for n in path:
            n.lo, n.hi = np.minimum(n.lo, p), np.maximum(n.hi, p)
        for depth in range(len(path) - 1, -1, -1):
            n = path[depth]
            if len(n.children) <= self.fanout:
                break
            other = self._split(n)
            if depth:
                path[depth - 1].children.append(other)
            else:
                self.root = _Node(False, np.minimum(n.lo, other.lo), np.maximum(n.hi, other.hi), [n, other])

    def _split(self, node: _Node) -> _Node:
        c = node.children
        lo = np.stack(c) if node.leaf else np.stack([x.lo for x in c])
        hi = lo if node.leaf else np.stack([x.hi for x in c])
        if self.split == "quadratic":
            waste = _volume(np.minimum(lo[:, None], lo), np.maximum(hi[:, None], hi)) - _volume(lo, hi)[:, None] - _volume(lo, hi)
            np.fill_diagonal(waste, -np.inf)
            a, b = np.unravel_index(int(waste.argmax()), waste.shape)
        else:
            gap = (lo.max(axis=0) - hi.min(axis=0)) / np.maximum(hi.max(axis=0) - lo.min(axis=0), 1e-300)
            axis = int(gap.argmax())
            a, b = int(hi[:, axis].argmin()), int(lo[:, axis].argmax())
            b = b if a != b else (a + 1) % len(c)
        groups, boxes = ([a], [b]), [[lo[a], hi[a]], [lo[b], hi[b]]]
        rest = [i for i in range(len(c)) if i not in (a, b)]
        while rest:
            short = next((g for g in (0, 1) if len(groups[g]) + len(rest) <= self.least), None)
            growth = np.array([[_volume(np.minimum(l, lo[i]), np.maximum(h, hi[i])) - _volume(l, h) for l, h in boxes] for i in rest])
            pick = int(np.abs(growth[:, 0] - growth[:, 1]).argmax())
            g = short if short is not None else int(growth[pick].argmin())
            i = rest.pop(pick)
            groups[g].append(i)
            boxes[g] = [np.minimum(boxes[g][0], lo[i]), np.maximum(boxes[g][1], hi[i])]
        one, two = ([c[i] for i in g] for g in groups)
        node.children, (node.lo, node.hi) = one, boxes[0]
        return _Node(node.leaf, *boxes[1], two)

    def freeze(self) -> TreeArrays:
        """The same arrays as a packed tree's, for the same search."""
        levels, now = [], [self.root]
        while True:
            first, at = [], 0
            for n in now:
                first.append(at)
                at += len(n.children)
            first = np.array(first, np.int64)
            last = np.append(first[1:], at)
            levels.append(Level(np.stack([n.lo for n in now]), np.stack([n.hi for n in now]), first, last, last - first))
            below = [c for n in now for c in n.children]
            if now[0].leaf:
                break
            now = below
        p = np.stack(below) if below else np.zeros((0, len(self.root.lo)))
        zeros = np.zeros(len(p), np.int64)
        levels.append(Level(p, p, zeros, zeros, np.ones(len(p), np.int64)))
        for up, down in zip(levels[-2::-1], levels[:0:-1], strict=True):
            up.n = np.array([down.n[a:b].sum() for a, b in zip(up.first, up.last, strict=True)])
        return TreeArrays(levels)


def build_insertion(points: np.ndarray, fanout: int = 10, split: str = "quadratic") -> TreeArrays:
    tree = InsertionTree(points.shape[1], fanout, split=split)
    for p in points:
        tree.insert(p)
    return tree.freeze()
