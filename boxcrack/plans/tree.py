"""Tree maintenance: leaf replacement, insertion, node splits and search, on plain boxes."""

from __future__ import annotations

from math import prod
from operator import add

import numpy as np


class Node:
    """A leaf (children None) with an array range or an index array, or an internal node."""

    __slots__ = ("lo", "hi", "parent", "children", "clo", "chi", "meets", "rows", "regular", "stuck")

    def __init__(self, lo, hi, rows=None, children=None, regular=False):
        self.lo, self.hi = np.asarray(lo, float), np.asarray(hi, float)
        self.rows, self.children, self.regular = rows, None, regular
        self.parent: Node | None = None
        self.stuck = None  # faces of the last query that took nothing off this leaf
        if children is not None:
            self.adopt(children)

    def adopt(self, children: list[Node]) -> None:
        self.children = children
        for c in children:
            c.parent = self
        self.refresh()

    def refresh(self) -> None:
        self.hold(np.array([c.lo for c in self.children]), np.array([c.hi for c in self.children]))

    def hold(self, clo: np.ndarray, chi: np.ndarray) -> None:
        """Bounds of the children, and their box."""
        self.clo, self.chi = clo, chi
        self.meets = np.concatenate([self.clo, -self.chi], 1)  # a query meets a child if these are not above (qhi, -qlo)
        self.lo, self.hi = self.clo.min(0), self.chi.max(0)

    @property
    def is_leaf(self) -> bool:
        return self.children is None


def _area(lo, hi) -> float:
    return float((hi - lo).prod())


def split_by_margin(lo: np.ndarray, hi: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Two groups of boxes: the axis with least total margin over the legal splits, there the split of least overlap."""
    n, d = lo.shape
    best = None
    first, last = least, n - least + 1  # sizes of the first group
    for axis in range(d):
        order = np.lexsort((hi[:, axis], lo[:, axis]))
        l, h = lo[order], hi[order]
        a_lo, a_hi = np.minimum.accumulate(l)[first - 1 : last - 1], np.maximum.accumulate(h)[first - 1 : last - 1]
        b_lo, b_hi = np.minimum.accumulate(l[::-1])[::-1][first:last], np.maximum.accumulate(h[::-1])[::-1][first:last]
        total = float((a_hi - a_lo + b_hi - b_lo).sum())
        if best is None or total < best[0]:
            common = np.maximum(np.minimum(a_hi, b_hi) - np.maximum(a_lo, b_lo), 0).prod(1)
            area = (a_hi - a_lo).prod(1) + (b_hi - b_lo).prod(1)
            at = first + int(np.lexsort((area, common))[0])
            best = (total, order[:at], order[at:])
    return best[1], best[2]


def split_quadratic(lo: np.ndarray, hi: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Two groups of boxes: seeds that waste most area together, the rest by strongest preference.

    What a group's box grows by each box is kept, and computed again only when that group's box has changed.
    """
    n, d = lo.shape
    faces = np.concatenate([-lo.T, hi.T])  # the faces of a common box are the greatest ones
    most = faces.max(1)
    if not prod((most[:d] + most[d:]).tolist()) < np.inf:  # volumes overflow: any unit does, and infinite faces are at the ends
        faces = np.nan_to_num(np.clip(faces / np.abs(faces[np.isfinite(faces)], dtype=float).max(initial=1.0), -1.0, 1.0))

    def growth(with_, size):
        far = np.maximum(faces, with_)
        side = far[:d] + far[d:]
        out = side[0]
        for i in range(1, d):
            out *= side[i]
        out -= size
        return out

    area = growth(faces, 0.0)
    far = np.maximum(faces[:, :, None], faces[:, None])
    both = far[0] + far[d]
    for i in range(1, d):
        both *= far[i] + far[d + i]
    both -= area[:, None]
    both -= area
    both.ravel()[:: n + 1] = -np.inf
    seeds = divmod(int(both.argmax()), n)
    boxes = faces.T.tolist()
    groups, bounds, sizes = [[k] for k in seeds], [boxes[k] for k in seeds], [area.item(k) for k in seeds]
    first, second = (growth(faces[:, k, None], area[k]) for k in seeds)
    waits = np.zeros(n)  # minus infinity for a box that has its group
    waits[list(seeds)] = -np.inf
    prefer = np.abs(first - second)
    prefer += waits
    counts = [1, 1]
    for left in range(n - 2, 0, -1):
        if min(counts) + left <= least:
            groups[0 if counts[0] + left == least else 1].extend(np.flatnonzero(waits == 0).tolist())
            break
        x = int(prefer.argmax())
        f, s = first.item(x), second.item(x)
        g = 0 if f < s or f == s and (sizes[0], counts[0]) <= (sizes[1], counts[1]) else 1
        groups[g].append(x)
        counts[g] += 1
        waits[x] = prefer[x] = -np.inf
        new = list(map(max, bounds[g], boxes[x]))
        if new != bounds[g]:
            bounds[g] = new
            sizes[g] = prod(map(add, new[:d], new[d:]))
            grown = growth(np.array(new)[:, None], sizes[g])
            first, second = (grown, second) if g == 0 else (first, grown)
            np.subtract(first, second, out=prefer)
            np.abs(prefer, out=prefer)
            prefer += waits
    return np.array(groups[0]), np.array(groups[1])


def split_quadratic_many(lo: np.ndarray, hi: np.ndarray, least: int) -> tuple[list[tuple[list[int], list[int]]], list]:
    """split_quadratic of many sets of equally many boxes at once, (set, box, axis), and the lower and upper bounds and the
    volume of each set's two groups."""
    m, n, d = lo.shape
    faces = np.concatenate([-lo, hi], 2).transpose(0, 2, 1).copy()

    def growth(of, with_, size):
        far = np.maximum(of, with_)
        side = far[:, :d] + far[:, d:]
        out = side[:, 0]
        for i in range(1, d):
            out *= side[:, i]
        out -= size
        return out

    area = growth(faces, faces, 0.0)
    seeds = np.empty((m, 2), np.int64)
    for k in range(0, m, 16):  # all pairs of the boxes of some sets at a time
        part = faces[k : k + 16]
        both = growth(part[:, :, :, None], part[:, :, None], area[k : k + 16, :, None])
        both -= area[k : k + 16, None]
        both.reshape(len(part), -1)[:, :: n + 1] = -np.inf
        seeds[k : k + 16] = np.stack(divmod(both.reshape(len(part), -1).argmax(1), n), 1)
    every = np.arange(m)
    bounds = faces.transpose(0, 2, 1)[every[:, None], seeds]  # set, group, face
    sizes = area[every[:, None], seeds]
    grow = np.stack([growth(faces, bounds[:, g, :, None], sizes[:, g, None]) for g in (0, 1)], 1)
    waits = np.zeros((m, n))  # minus infinity for a box that has its group
    waits[every[:, None], seeds] = -np.inf
    counts, rest = np.ones((m, 2), np.int64), np.full(m, -1)  # rest: the group that gets all that are left
    chosen, groups = np.empty((m, n), np.int64), np.empty((m, n), np.int64)
    chosen[:, :2], groups[:, :2] = seeds, (0, 1)
    for step in range(2, n):
        left = n - step
        ends = (rest < 0) & (counts.min(1) + left <= least)
        if ends.any():
            rest[ends] = np.where(counts[ends, 0] + left == least, 0, 1)
        prefer = np.abs(grow[:, 0] - grow[:, 1])
        prefer += waits
        x = np.where(rest < 0, prefer.argmax(1), waits.argmax(1))
        f, s = grow[every, 0, x], grow[every, 1, x]
        first = (f < s) | (f == s) & ((sizes[:, 0] < sizes[:, 1]) | (sizes[:, 0] == sizes[:, 1]) & (counts[:, 0] <= counts[:, 1]))
        g = np.where(rest < 0, np.where(first, 0, 1), rest)
        chosen[:, step], groups[:, step] = x, g
        counts[every, g] += 1
        waits[every, x] = -np.inf
        old = bounds[every, g]
        new = np.maximum(old, faces[every, :, x])
        at = (new != old).any(1).nonzero()[0]
        if len(at):
            new, to = new[at], g[at]
            side = new[:, :d] + new[:, d:]
            size = side[:, 0].copy()
            for i in range(1, d):
                size *= side[:, i]
            bounds[at, to], sizes[at, to] = new, size
            grow[at, to] = growth(faces[at], new[:, :, None], size[:, None])
    halves = [(x[g == 0].tolist(), x[g == 1].tolist()) for x, g in zip(chosen, groups, strict=True)]
    bounds[:, :, :d] *= -1
    return halves, np.concatenate([bounds, sizes[:, :, None]], 2).tolist()


SPLITS = {"margin_sweep": split_by_margin, "quadratic": split_quadratic}


class Tree:
    """A tree over leaves on one level, with at most fan_max and (but for the root) at least fan_min children a node."""

    def __init__(self, root: Node, fan_max: int = 16, fan_min: int | None = None, split: str = "margin_sweep"):
        self.root, self.fan_max = root, fan_max
        self.fan_min = fan_min if fan_min is not None else max(1, round(0.4 * fan_max))
        self.split = SPLITS[split]
        self.internal = 0

    def replace_leaf(self, leaf: Node, pieces: list[Node]) -> None:
        """Pieces take the leaf's place under its parent, one by one, with splits up to the root."""
        parent = leaf.parent
        if parent is None:
            if len(pieces) == 1:
                self.root = pieces[0]
                self.root.parent = None
                return
            parent = Node(leaf.lo, leaf.hi, children=pieces[:1])
            self.root = parent
            self.internal += 1
            self._insert(parent, pieces[1:])
            return
        k = next(i for i, c in enumerate(parent.children) if c is leaf)
        parent.children[k] = pieces[0]
        pieces[0].parent = parent
        if len(parent.children) + len(pieces) - 1 > self.fan_max:
            self._insert(parent, pieces[1:])
            return
        clo, chi = np.array([p.lo for p in pieces]), np.array([p.hi for p in pieces])
        for p in pieces[1:]:
            parent.children.append(p)
            p.parent = parent
        parent.clo[k], parent.chi[k] = clo[0], chi[0]
        parent.hold(np.concatenate([parent.clo, clo[1:]]), np.concatenate([parent.chi, chi[1:]]))
        self._climb(parent)

    def add_leaf(self, leaf: Node) -> None:
        """A further leaf, under the lowest node that grows least by it (the smaller one of equals)."""
        node = self.root
        if node.is_leaf:
            self.root = Node(node.lo, node.hi, children=[node, leaf])
            self.internal += 1
            return
        while not node.children[0].is_leaf:
            area = (node.chi - node.clo).prod(1)
            grown = (np.maximum(node.chi, leaf.hi) - np.minimum(node.clo, leaf.lo)).prod(1) - area
            node = node.children[int(np.lexsort((area, grown))[0])]
        self._insert(node, [leaf])

    def _insert(self, parent: Node, pieces: list[Node]) -> None:
        for p in pieces:
            parent.children.append(p)
            p.parent = parent
            if len(parent.children) > self.fan_max:
                parent = self._split(parent, p)
        self._tighten(parent)

    def _split(self, node: Node, follow: Node) -> Node:
        """Split an overfull node and its overfull ancestors; the half that holds `follow` is returned."""
        node.refresh()
        a, b = self.split(node.clo, node.chi, min(self.fan_min, len(node.children) // 2))
        kids = node.children
        other = Node(node.lo, node.hi, children=[kids[i] for i in b])
        node.adopt([kids[i] for i in a])
        self.internal += 1
        up = node.parent
        if up is None:
            self.internal += 1
            self.root = Node(node.lo, node.hi, children=[node, other])
        else:
            up.children.append(other)
            other.parent = up
            if len(up.children) > self.fan_max:
                self._split(up, other)
            else:
                self._tighten(up)
        return follow.parent

    @staticmethod
    def _tighten(node: Node) -> None:
        """Bounds of a node whose children have changed, and of its ancestors as far up as they change."""
        node.refresh()
        Tree._climb(node)

    @staticmethod
    def _climb(node: Node) -> None:
        while (up := node.parent) is not None:
            i = next(k for k, c in enumerate(up.children) if c is node)
            up.clo[i], up.chi[i] = node.lo, node.hi
            up.meets[i] = np.concatenate([node.lo, -node.hi])
            lo, hi = up.clo.min(0), up.chi.max(0)
            if lo.tolist() == up.lo.tolist() and hi.tolist() == up.hi.tolist():
                return
            up.lo, up.hi = lo, hi
            node = up

    def walk(self):
        stack = [(self.root, 0)]
        while stack:
            node, depth = stack.pop()
            yield node, depth
            if not node.is_leaf:
                stack += [(c, depth + 1) for c in node.children]

    def search(self, qlo: np.ndarray, qhi: np.ndarray) -> tuple[list[Node], int]:
        """Leaves whose box meets the query, and the nodes visited."""
        leaves, visited, _ = self.find(qlo, qhi)
        return leaves, visited

    def find(self, qlo: np.ndarray, qhi: np.ndarray) -> tuple[list[Node], int, np.ndarray]:
        """As search, and for each leaf whether its box lies inside the query."""
        root = self.root
        if (root.lo > qhi).any() or (root.hi < qlo).any():
            return [], 1, np.zeros(0, bool)
        if root.is_leaf:
            return [root], 1, np.array([bool((root.lo >= qlo).all() and (root.hi <= qhi).all())])
        found, whole, stack, visited, faces = [], [], [root], 0, np.concatenate([qhi, -qlo])
        while stack:
            node = stack.pop()
            visited += 1
            at = (node.meets <= faces).all(1).nonzero()[0]
            if not len(at):
                continue
            kids = [node.children[i] for i in at.tolist()]
            if kids[0].is_leaf:  # all leaves are on one level
                found += kids
                whole.append(((node.clo[at] >= qlo) & (node.chi[at] <= qhi)).all(1))
            else:
                stack += kids
        return found, visited + len(found), np.concatenate(whole) if whole else np.zeros(0, bool)

    def counts(self) -> dict[str, int]:
        out = {"regular": 0, "irregular": 0, "internal": 0, "height": 0}
        for node, depth in self.walk():
            out["internal" if not node.is_leaf else "regular" if node.regular else "irregular"] += 1
            out["height"] = max(out["height"], depth + 1)
        return out
