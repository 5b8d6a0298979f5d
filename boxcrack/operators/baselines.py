"""Methods that the query-driven tree is compared with.

The adaptive ones keep lower corners; the first two of the static ones keep boxes. Their descriptions here are our
reading of the public literature on database cracking, adaptive and progressive KD-trees, and R-trees.
"""

from __future__ import annotations

import math
import time

import numpy as np

from boxcrack.operators.kernel import PointMethod, Work, adapting, columns, hits, met
from boxcrack.plans.tree import Node, Tree, split_quadratic, split_quadratic_many


class Scan:
    """Every query reads everything; there is no index."""

    def bytes(self) -> int:
        return 0

    def __init__(self, lo, hi, ids, **_):
        self.lo, self.hi, self.ids = lo, hi, ids

    def query(self, qlo, qhi, collect=False):
        w, t0 = Work(scanned=len(self.lo)), time.perf_counter()
        ok = hits(self.lo, self.hi, qlo, qhi)
        w.n_hits = int(ok.sum())
        w.scan_s = time.perf_counter() - t0
        return w, [np.flatnonzero(ok)] if collect else []


class Slicer(PointMethod):
    """One axis a level: slices that the query meets are cut at its faces, then halved to the level's size."""

    def __init__(self, lo, hi, ids, cap: int = 1024, extent=None, **_):
        super().__init__(lo, hi, ids, extent)
        ratio = max(2, math.ceil((max(self.n, 1) / cap) ** (1 / self.d)))
        self.most, n = [], self.n
        for _ in range(self.d):
            n = math.ceil(n / ratio)
            self.most.append(max(cap, n))
        self.most[-1] = cap
        self.slices = 1
        low, high = (lo.min(0), lo.max(0)) if self.n else (np.zeros(self.d), np.zeros(self.d))
        self.top = [[low[0], high[0], 0, self.n, None]]  # low, high, from, to, slices of the next level

    def _cut(self, x, axis, at, w, low_side_closed):
        """Two slices of one: corners below (or up to) the value, and the others."""
        rows = self.perm[x[2] : x[3]]
        v = self.lo[rows, axis]
        left = v <= at if low_side_closed else v < at
        w.moved += len(rows)
        w.cracks += 1
        k = int(left.sum())
        if not 0 < k < len(rows):
            w.aborts += 1
            return [x]
        self.perm[x[2] : x[3]] = np.concatenate([rows[left], rows[~left]])
        self.slices += 1
        return [[x[0], at, x[2], x[2] + k, None], [at, x[1], x[2] + k, x[3], None]]

    @adapting
    def _refine(self, x, axis, qlo, qhi, w):
        parts = [x]
        if x[0] < qlo[axis] <= x[1]:
            parts = [y for p in parts for y in self._cut(p, axis, qlo[axis], w, False)]
        if x[0] <= qhi[axis] < x[1]:
            parts = [*parts[:-1], *self._cut(parts[-1], axis, qhi[axis], w, True)]
        out, todo = [], parts[::-1]
        while todo:
            p = todo.pop()
            middle = (p[0] + p[1]) / 2
            meets = p[0] <= qhi[axis] and p[1] >= qlo[axis]
            if meets and p[3] - p[2] > self.most[axis] and p[0] < middle < p[1]:
                halves = self._cut(p, axis, middle, w, False)
                if len(halves) == 2:
                    todo += halves[::-1]
                    continue
                v = self.lo[self.perm[p[2] : p[3]], axis]
                low, high = float(v.min()), float(v.max())
                if low < high and (low, high) != (p[0], p[1]):
                    todo.append([low, high, p[2], p[3], None])
                    continue
            out.append(p)
        return out

    def candidates(self, qlo, qhi, w):
        found = []

        def level(slices, axis):
            i = 0
            while i < len(slices):
                x = slices[i]
                w.nodes += 1
                if x[0] > qhi[axis] or x[1] < qlo[axis]:
                    i += 1
                    continue
                if x[4] is None and x[3] - x[2] > self.most[axis]:
                    parts = self._refine(x, axis, qlo, qhi, w)
                    slices[i : i + 1] = parts
                else:
                    parts = [x]
                for p in parts:
                    if p[0] > qhi[axis] or p[1] < qlo[axis]:
                        continue
                    if axis + 1 == self.d:
                        found.append(self.perm[p[2] : p[3]])
                        continue
                    if p[4] is None:
                        v = self.lo[self.perm[p[2] : p[3]], axis + 1]
                        p[4] = [[float(v.min()), float(v.max()), p[2], p[3], None]]
                    level(p[4], axis + 1)
                i += len(parts)

        level(self.top, 0)
        return found

    def count(self, w):
        w.irregular = self.slices

    def nodes(self):
        return self.slices


class _KD:
    """A binary node: axis and value, or a leaf over a range of the permutation."""

    __slots__ = ("axis", "at", "left", "right", "a", "b")

    def __init__(self, a: int, b: int):
        self.axis, self.at, self.left, self.right, self.a, self.b = -1, 0.0, None, None, a, b


class KDMethod(PointMethod):
    def __init__(self, lo, hi, ids, cap: int = 1024, extent=None, **_):
        super().__init__(lo, hi, ids, extent)
        self.cap, self.root, self.leaves = cap, _KD(0, self.n), 1

    @adapting
    def split(self, x: _KD, axis: int, at: float, w: Work, closed: bool = False) -> bool:
        """Corners below the value (closed: or on it) to the left."""
        rows = self.perm[x.a : x.b]
        v = self.lo[rows, axis]
        left = v <= at if closed else v < at
        w.moved += len(rows)
        w.cracks += 1
        k = int(left.sum())
        if not 0 < k < len(rows):
            w.aborts += 1
            return False
        self.perm[x.a : x.b] = np.concatenate([rows[left], rows[~left]])
        x.axis, x.at = axis, at
        x.left, x.right = _KD(x.a, x.a + k), _KD(x.a + k, x.b)
        self.leaves += 1
        return True

    def met(self, qlo, qhi, w: Work) -> list[_KD]:
        out, stack = [], [self.root]
        while stack:
            x = stack.pop()
            w.nodes += 1
            if x.left is None:
                out.append(x)
                continue
            if qlo[x.axis] <= x.at:
                stack.append(x.left)
            if qhi[x.axis] >= x.at:
                stack.append(x.right)
        return out

    def count(self, w):
        w.irregular, w.internal = self.leaves, self.leaves - 1

    def nodes(self):
        return 2 * self.leaves - 1


class AdaptiveKD(KDMethod):
    """Every face of a query, axis after axis, lower faces first, splits the large leaves that the query meets."""

    def candidates(self, qlo, qhi, w):
        pivots = [(i, float(qlo[i]), False) for i in range(self.d)] + [(i, float(qhi[i]), True) for i in range(self.d)]
        for axis, at, closed in pivots:
            if not math.isfinite(at):
                continue
            quiet = Work()
            for x in self.met(qlo, qhi, quiet):
                if x.b - x.a > self.cap:
                    self.split(x, axis, at, w, closed)
        return [self.perm[x.a : x.b] for x in self.met(qlo, qhi, w)]


class ProgressiveKD(KDMethod):
    """A share of the data moves into the tree with every query, wherever queries fall; pivots are means.

    Creation fills a second array from both ends around the mean of the first axis. Refinement then splits pieces in
    the order in which they came, on axes in turn, until none is over the cap; a piece may take several queries.
    """

    def __init__(self, lo, hi, ids, cap: int = 1024, delta: float = 0.2, extent=None, **_):
        super().__init__(lo, hi, ids, cap, extent)
        self.delta = delta
        self.filled = 0  # rows of the base that have moved
        self.low, self.high = 0, self.n
        self.target = np.empty(self.n, np.int64)
        self.pivot = float(lo[:, 0].mean()) if self.n else 0.0
        self.queue: list[tuple[_KD, int]] = []
        self.debt = 0.0

    def share(self, w: Work) -> float:
        return self.delta * self.n

    @adapting
    def _move(self, budget: int, w: Work) -> int:
        rows = self.perm[self.filled : self.filled + budget]
        left = self.lo[rows, 0] < self.pivot
        a, b = rows[left], rows[~left]
        self.target[self.low : self.low + len(a)] = a
        self.target[self.high - len(b) : self.high] = b
        self.low += len(a)
        self.high -= len(b)
        self.filled += len(rows)
        w.moved += len(rows)
        if self.filled == self.n:
            self.perm = self.target
            if 0 < self.low < self.n:
                r = self.root
                r.axis, r.at, r.left, r.right = 0, self.pivot, _KD(0, self.low), _KD(self.low, self.n)
                self.leaves = 2
                self.queue = [(r.left, 1 % self.d), (r.right, 1 % self.d)]
            else:
                self.queue = [(self.root, 1 % self.d)]
        return len(rows)

    def _refine(self, budget: float, w: Work) -> None:
        self.debt += budget
        while self.queue:
            x, axis = self.queue[0]
            size = x.b - x.a
            if size <= self.cap:
                self.queue.pop(0)
                continue
            if size > self.debt:
                return
            self.queue.pop(0)
            self.debt -= size
            for k in range(self.d):
                i = (axis + k) % self.d
                if self.split(x, i, float(self.lo[self.perm[x.a : x.b], i].mean()), w):
                    self.queue += [(x.left, (i + 1) % self.d), (x.right, (i + 1) % self.d)]
                    break

    def built(self) -> bool:
        return self.filled == self.n and not self.queue

    def candidates(self, qlo, qhi, w):
        if self.n and not self.built():
            budget = max(1, math.ceil(self.share(w)))
            if self.filled < self.n:
                self._move(min(budget, self.n - self.filled), w)
            else:
                self._refine(budget, w)
        if self.filled == self.n:
            return [self.perm[x.a : x.b] for x in self.met(qlo, qhi, w)]
        out = [self.perm[self.filled :]]
        if qlo[0] < self.pivot:
            out.append(self.target[: self.low])
        if qhi[0] >= self.pivot:
            out.append(self.target[self.high :])
        w.nodes += 1
        return out


class GreedyProgressiveKD(ProgressiveKD):
    """As the progressive tree, but each query gets what its scan leaves of a fixed budget of work (rows touched)."""

    def __init__(self, lo, hi, ids, cap: int = 1024, delta: float = 0.2, extent=None, **_):
        super().__init__(lo, hi, ids, cap, delta, extent)
        self.budget = (1 + delta) * self.n  # the first query scans all and moves its share
        self.expected = float(self.n)

    def share(self, w: Work) -> float:
        return max(self.delta * self.n, self.budget - self.expected)

    def candidates(self, qlo, qhi, w):
        out = super().candidates(qlo, qhi, w)
        self.expected = float(sum(map(len, out)))
        return out


class StaticTree:
    """Search only, over a built tree of boxes."""

    tree: Tree | None

    def query(self, qlo, qhi, collect=False):
        w, found = Work(), []
        if self.tree is None:
            return w, found
        t0 = time.perf_counter()
        leaves, w.nodes = self.tree.search(qlo, qhi)
        t1 = time.perf_counter()
        w.search_s = t1 - t0
        if leaves:
            rows = np.concatenate([x.rows for x in leaves])
            w.scanned = len(rows)
            rows = met(self.low, self.high, rows, qlo, qhi)
            w.n_hits = len(rows)
            if collect:
                found.append(rows)
        w.scan_s = time.perf_counter() - t1
        w.regular, w.internal = self.sizes
        return w, found

    def _count(self):
        self.low, self.high = columns(self.lo), columns(self.hi)
        c = self.tree.counts() if self.tree else {"regular": 0, "internal": 0}
        self.sizes = c["regular"], c["internal"]

    def bytes(self) -> int:
        nodes = sum(self.sizes)
        d = self.lo.shape[1]
        return nodes * (16 * d + 24) + 8 * max(nodes - 1, 0) + 8 * len(self.lo)


def tiles(centre: np.ndarray, fan: int) -> list[np.ndarray]:
    """Sort-tile-recursive groups of at most `fan` rows: slabs by the first axis, each tiled by the others."""
    def cut(rows: np.ndarray, axis: int) -> list[np.ndarray]:
        d = centre.shape[1]
        order = rows[np.lexsort((rows, centre[rows, axis]))]
        if axis == d - 1:
            return [order[k : k + fan] for k in range(0, len(order), fan)]
        pages = math.ceil(len(rows) / fan)
        slabs = math.ceil(pages ** (1 / (d - axis)))
        size = math.ceil(pages / slabs) * fan
        return [g for k in range(0, len(order), size) for g in cut(order[k : k + size], axis + 1)]

    return cut(np.arange(len(centre)), 0) if len(centre) else []


class PackedTree(StaticTree):
    """Bulk-loaded by sort-tile-recursive packing, level by level."""

    def __init__(self, lo, hi, ids, fan: int = 16, cap: int | None = None, **_):
        self.lo, self.hi, self.ids = lo, hi, ids
        nodes = [Node(lo[r].min(0), hi[r].max(0), r, regular=True) for r in tiles((lo + hi) / 2, cap or fan)]
        while len(nodes) > 1:
            c = np.array([(x.lo + x.hi) / 2 for x in nodes])
            nodes = [Node(nodes[g[0]].lo, nodes[g[0]].hi, children=[nodes[i] for i in g]) for g in tiles(c, fan)]
        self.tree = Tree(nodes[0], fan, 1) if nodes else None
        self._count()


class _Grown:
    """A node of a tree that grows by insertion: its children (of a leaf: rows) and, for each child, its lower and upper bounds and volume."""

    __slots__ = ("kids", "boxes", "leaf", "parent", "at", "changed")

    def __init__(self, kids: list, boxes: list, leaf: bool):
        self.kids, self.boxes, self.leaf, self.parent = kids, boxes, leaf, None
        self.at, self.changed = -1, False  # place in the tables of inner nodes, and whether it differs from them
        if not leaf:
            for k in kids:
                k.parent = self


class InsertedTree(StaticTree):
    """Built by inserting one box after the other: least enlargement, quadratic splits.

    Nodes are plain lists while the tree grows: a box meets a handful of nodes of some ten children each, where calls on
    small arrays would take most of the time. On two axes, once the tree is large, the ways of some thousand boxes down the
    tree and the splits that these will bring are computed at once on tables of its nodes as they are. Each box is then
    inserted in its turn, and takes from this only what still holds: the choice at a node that has not changed since, the
    split of a leaf that holds the rows that were foreseen. So the tree is that of single insertion.
    """

    #: Inner nodes from which on ways are computed ahead, boxes at once at most, and leaves to split from which on that is done at once.
    AHEAD_FROM, AHEAD, AHEAD_SPLITS = 256, 4096, 12
    _NO_BOX = (math.inf, math.inf, math.inf, math.inf, 0.0)

    def __init__(self, lo, hi, ids, fan: int = 16, cap: int = 64, **_):
        self.lo, self.hi, self.ids = lo, hi, ids
        self.cap, self.least, self.fan = cap, max(1, round(0.4 * cap)), fan
        self.fan_least = max(1, round(0.4 * fan))
        self.tree, self.root, self.internal = None, None, 0
        self.inner, self.changed, self.foreseen, self.height = [], [], {}, 0
        self.sides, self.below = np.empty((5, 0, fan)), np.empty((0, fan), np.int64)
        two = lo.shape[1] == 2
        ahead = two and len(lo) and max(np.abs(lo).max(), np.abs(hi).max()) < 1e150  # finite, and so are volumes
        a = 0
        while a < len(lo):
            if ahead and len(self.inner) >= self.AHEAD_FROM:
                b = min(len(lo), a + min(self.AHEAD, 2 * len(self.inner)))
                self._add_ahead(a, b)
            else:
                b = min(len(lo), a + 1024)
                for r, box in enumerate(zip(lo[a:b].tolist(), hi[a:b].tolist()), a):  # rows as numbers, some at a time
                    self._add_2(r, *box) if two else self._add(r, *box)
            a = b
        if self.root is not None:
            self.tree = Tree(self._node(self.root), fan, split="quadratic")
            self.tree.internal = self.internal
        self.root = self.inner = self.changed = self.foreseen = self.sides = self.below = None
        self._count()

    def _node(self, x: _Grown) -> Node:
        if x.leaf:
            rows = np.array(x.kids)
            return Node(self.lo[rows].min(0), self.hi[rows].max(0), rows, regular=True)
        kids = [self._node(k) for k in x.kids]
        return Node(kids[0].lo, kids[0].hi, children=kids)

    def _add(self, r: int, lo: list[float], hi: list[float]) -> None:
        """Down to the child that grows least (the smaller one of equals), whose bounds grow on the way."""
        node, d = self.root, len(lo)
        axes = range(d)
        while node is not None and not node.leaf:
            best = None
            for k, box in enumerate(node.boxes):
                grown = 1.0
                for i in axes:
                    grown *= max(box[d + i], hi[i]) - min(box[i], lo[i])
                if best is None or (grown - box[-1], box[-1]) < best[0]:
                    best = ((grown - box[-1], box[-1]), k, grown)
            _, k, grown = best
            box = node.boxes[k]
            node.boxes[k] = (*map(min, box[:d], lo), *map(max, box[d : 2 * d], hi), grown)
            node = node.kids[k]
        self._put(node, r)

    def _add_2(self, r: int, lo: list[float], hi: list[float], path: tuple = (), picks: tuple = ()) -> None:
        """As _add, on two axes; a child that holds the box already is known to grow by nothing.

        path, picks: nodes and choices computed ahead, which hold at nodes that have not changed since.
        """
        node, (p, q), (s, t) = self.root, lo, hi
        level, known = 0, len(path)
        while node is not None and not node.leaf:
            if level < known and path[level] is node and not node.changed:
                best = picks[level]
                c, d, e, f, _ = node.boxes[best]
                level += 1
                if c <= p and e >= s and d <= q and f >= t:
                    node = node.kids[best]
                    continue
                grown = ((e if e > s else s) - (c if c < p else p)) * ((f if f > t else t) - (d if d < q else q))
            else:
                level += 1
                holds = [(size, k) for k, (c, d, e, f, size) in enumerate(node.boxes) if c <= p and e >= s and d <= q and f >= t]
                if holds:
                    node = node.kids[min(holds)[1]]
                    continue
                best, least, smallest, grown = 0, math.inf, math.inf, math.inf
                for k, (c, d, e, f, size) in enumerate(node.boxes):
                    whole = ((e if e > s else s) - (c if c < p else p)) * ((f if f > t else t) - (d if d < q else q))
                    g = whole - size
                    if g < least or g == least and size < smallest:
                        least, smallest, best, grown = g, size, k, whole
                c, d, e, f, _ = node.boxes[best]
            node.boxes[best] = (c if c < p else p, d if d < q else q, e if e > s else s, f if f > t else t, grown)
            if not node.changed:
                self._changes(node)
            node = node.kids[best]
        self._put(node, r)

    def _put(self, leaf: _Grown | None, r: int) -> None:
        if leaf is None:
            self.root = _Grown([r], [], True)
            return
        leaf.kids.append(r)
        if len(leaf.kids) > self.cap:
            rows, halves, covers = self.foreseen.get(leaf, (None, None, None))
            if rows != leaf.kids:
                rows = np.array(leaf.kids)
                halves, covers = self._split(self.lo[rows], self.hi[rows], self.least)
            self._halve(leaf, halves, covers)

    @staticmethod
    def _split(lo: np.ndarray, hi: np.ndarray, least: int) -> tuple[list, list]:
        """The two groups, and bounds and volume of each."""
        halves, covers = split_quadratic(lo, hi, least), []
        for g in halves:
            a, b = lo[g].min(0), hi[g].max(0)
            covers.append((*a.tolist(), *b.tolist(), float((b - a).prod())))
        return [g.tolist() for g in halves], covers

    def _halve(self, node: _Grown, halves: list, covers: list) -> None:
        """Split an overfull node, and its ancestors that this overfills."""
        kids, boxes = node.kids, node.boxes
        of = lambda g: ([kids[i] for i in g], [] if node.leaf else [boxes[i] for i in g])
        other = _Grown(*of(halves[1]), node.leaf)
        node.kids, node.boxes = of(halves[0])
        up = node.parent
        if not node.leaf:
            self.internal += 1
            self._enters(other)
            if not node.changed:
                self._changes(node)
        if up is None:
            self.root = _Grown([node, other], covers, False)
            self.internal += 1
            self.height += 1
            self._enters(self.root)
            return
        up.boxes[up.kids.index(node)] = covers[0]
        up.kids.append(other)
        up.boxes.append(covers[1])
        other.parent = up
        if not up.changed:
            self._changes(up)
        if len(up.kids) > self.fan:
            sides = np.array(up.boxes)
            d = self.lo.shape[1]
            self._halve(up, *self._split(sides[:, :d], sides[:, d : 2 * d], min(self.fan_least, len(up.kids) // 2)))

    def _enters(self, node: _Grown) -> None:
        node.at = len(self.inner)
        self.inner.append(node)
        self._changes(node)

    def _changes(self, node: _Grown) -> None:
        node.changed = True
        self.changed.append(node)

    def _tabulate(self) -> None:
        """Changed nodes into the tables of inner nodes: bounds and volumes of children, and the children's places."""
        if len(self.inner) > len(self.below):
            more = 2 * len(self.inner) - len(self.below)
            self.sides = np.concatenate([self.sides, np.empty((5, more, self.fan))], 1)
            self.below = np.concatenate([self.below, np.zeros((more, self.fan), np.int64)])
        at = [x.at for x in self.changed]
        self.sides[:, at] = np.array([[*x.boxes, *[self._NO_BOX] * (self.fan - len(x.boxes))] for x in self.changed]).reshape(-1, self.fan, 5).transpose(2, 0, 1)
        for x in self.changed:
            x.changed = False
            if not x.kids[0].leaf:
                self.below[x.at, : len(x.kids)] = [k.at for k in x.kids]
        self.changed = []

    def _add_ahead(self, a: int, b: int) -> None:
        """Boxes a to b, in their order, with ways and splits computed ahead."""
        self._tabulate()
        (p, q), (s, t) = self.lo[a:b].T[:, :, None], self.hi[a:b].T[:, :, None]
        at, ways, picks, calm = np.full(b - a, self.root.at), [], [], np.ones(b - a, bool)
        for _ in range(self.height):
            c, d, e, f, size = (side[at] for side in self.sides)
            grows = np.maximum(e, s) - np.minimum(c, p)
            grows *= np.maximum(f, t) - np.minimum(d, q)
            grows -= size
            grows[(c <= p) & (e >= s) & (d <= q) & (f >= t)] = -1.0  # before all that grow, even if by nothing
            least = grows.min(1)
            size[grows != least[:, None]] = np.inf
            k = size.argmin(1)
            calm &= least < 0
            ways.append(at)
            picks.append(k)
            at = self.below[at, k]
        self._split_ahead(a, ways[-1] * self.fan + picks[-1])
        inner, cap = self.inner, self.cap
        paths = zip(*[[inner[i] for i in way.tolist()] for way in ways], strict=True)
        boxes = zip(self.lo[a:b].tolist(), self.hi[a:b].tolist(), strict=True)
        for r, path, chosen, still, box in zip(range(a, b), paths, zip(*[k.tolist() for k in picks], strict=True), calm.tolist(), boxes, strict=True):
            if still:
                for x in path:
                    if x.changed:
                        break
                else:
                    leaf = path[-1].kids[chosen[-1]]
                    if len(leaf.kids) < cap:
                        leaf.kids.append(r)
                    else:
                        self._put(leaf, r)
                    continue
            self._add_2(r, *box, path, chosen)
        self.foreseen = {}

    def _split_ahead(self, a: int, leaf_of: np.ndarray) -> None:
        """The splits of leaves that boxes from a on, each in its leaf, will overfill."""
        order = np.argsort(leaf_of, kind="stable")
        places, start, come = np.unique(leaf_of[order], return_index=True, return_counts=True)
        leaves, rows = [], []
        for place, i, n in zip(places.tolist(), start.tolist(), come.tolist(), strict=True):
            leaf = self.inner[place // self.fan].kids[place % self.fan]
            if len(leaf.kids) + n > self.cap:
                leaves.append(leaf)
                rows.append(leaf.kids + (order[i : i + self.cap + 1 - len(leaf.kids)] + a).tolist())
        if len(leaves) >= self.AHEAD_SPLITS:
            at = np.array(rows)
            self.foreseen = dict(zip(leaves, zip(rows, *split_quadratic_many(self.lo[at], self.hi[at], self.least), strict=True), strict=True))
