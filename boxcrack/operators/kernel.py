"""The index of one shard, in numpy: boxes in column arrays, leaves as ranges of a permutation.

Every method of the library that depends on the order of queries has this shape: build over a shard's boxes, answer
queries one after the other, count the work. `replay` in engine.py runs one such object per Spark partition.
"""

from __future__ import annotations

import functools
import time
from dataclasses import asdict, dataclass

import numpy as np

from boxcrack.plans import cascade
from boxcrack.plans.tree import Node, Tree


@dataclass
class Work:
    """What one query did: deterministic counts, and seconds by phase."""

    n_hits: int = 0
    nodes: int = 0
    scanned: int = 0
    moved: int = 0
    cracks: int = 0
    aborts: int = 0
    false_hits: int = 0
    bound_updates: int = 0
    regular: int = 0
    irregular: int = 0
    internal: int = 0
    adapt_s: float = 0.0
    search_s: float = 0.0
    scan_s: float = 0.0

    def row(self) -> dict:
        return asdict(self)


COUNTERS = tuple(Work.__dataclass_fields__)
INT_COUNTERS = tuple(k for k in COUNTERS if not k.endswith("_s"))


def hits(lo, hi, qlo, qhi, boundary: str = "closed") -> np.ndarray:
    low = lo < qhi if boundary == "half_open" else lo <= qhi
    return (low & (hi >= qlo)).all(1)


def columns(a: np.ndarray) -> list[np.ndarray]:
    """The axes of an array of corners, each an array of its own."""
    return [np.ascontiguousarray(a[:, i]) for i in range(a.shape[1])]


def met(low, high, rows: np.ndarray, qlo, qhi, half_open: bool = False) -> np.ndarray:
    """Those of some rows whose boxes meet a query: an axis at a time, each on what the ones before have left.

    Every method scans by this test, so that their times compare.
    """
    for a, b, x, y in zip(low, high, qlo, qhi, strict=True):
        v = a.take(rows)
        rows = rows[v < y if half_open else v <= y]
        rows = rows[b.take(rows) >= x]
    return rows


@dataclass
class Settings:
    leaf_cap: int = 64
    fan_max: int = 16
    fan_min: int | None = None
    bounds: str = "lazy"
    pieces: str = "2d+1"
    order: str = "longest"
    tie: str = "lowest"
    boundary: str = "closed"
    storage: str = "static"
    stochastic: bool = False
    sample: int = 3
    split: str = "margin_sweep"
    seed: int = 0


def _mix(x: np.ndarray, seed: int) -> np.ndarray:
    """A hash of ids, to draw samples that do not depend on row order."""
    h = (x.astype(np.uint64) + np.uint64(seed)) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    return h * np.uint64(0xBF58476D1CE4E5B9)


@dataclass
class _Part:
    rows: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    exact: bool
    is_query: bool = False

    @property
    def n(self) -> int:
        return len(self.rows)


class CrackedTree:
    """The query-driven tree: irregular leaves that a query partly overlaps crack on its faces."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray, ids: np.ndarray, settings: Settings | None = None, **kw):
        self.s = settings or Settings(**kw)
        self.lo, self.hi, self.ids = lo, hi, ids
        self.n, self.d = lo.shape
        # A crack reads one bound of one axis: each is an array of its own.
        self.low, self.high = columns(lo), columns(hi)
        self.perm = np.arange(self.n)
        self.tree: Tree | None = None
        self.epoch = 0
        if self.n:
            rows = (0, self.n) if self.s.storage == "static" else self.perm.copy()
            root = Node(lo.min(0), hi.max(0), rows, regular=self.n <= self.s.leaf_cap)
            self.tree = Tree(root, self.s.fan_max, self.s.fan_min, self.s.split)
        self.n_regular, self.n_irregular = (int(self.n <= self.s.leaf_cap), int(self.n > self.s.leaf_cap)) if self.n else (0, 0)

    def rows_of(self, leaf: Node) -> np.ndarray:
        if self.s.storage == "static":
            a, b = leaf.rows
            return self.perm[a:b]
        return leaf.rows

    def size_of(self, leaf: Node) -> int:
        return leaf.rows[1] - leaf.rows[0] if self.s.storage == "static" else len(leaf.rows)

    def query(self, qlo: np.ndarray, qhi: np.ndarray, collect: bool = False) -> tuple[Work, list[np.ndarray]]:
        w, found = Work(), []
        self.epoch += 1
        if self.tree is None:
            return w, found
        t0 = time.perf_counter()
        leaves, w.nodes, inside = self.tree.find(qlo, qhi)
        t1 = time.perf_counter()
        w.search_s = t1 - t0
        half_open = self.s.boundary == "half_open"
        static, perm, partly = self.s.storage == "static", self.perm, []
        for leaf, whole in zip(leaves, inside.tolist(), strict=True):
            if whole and not (half_open and (leaf.hi == qhi).any()):
                w.n_hits += self.size_of(leaf)
                if collect:
                    found.append(self.rows_of(leaf))
            elif leaf.regular:
                partly.append(perm[leaf.rows[0] : leaf.rows[1]] if static else leaf.rows)
            else:
                t = time.perf_counter()
                partly.append(self._crack(leaf, qlo, qhi, w))
                w.adapt_s += time.perf_counter() - t
        if partly:  # what is left to scan is tested together
            t = time.perf_counter()
            rows = np.concatenate(partly)
            w.scanned = len(rows)
            rows = met(self.low, self.high, rows, qlo, qhi, half_open)
            w.n_hits += len(rows)
            if collect:
                found.append(rows)
            w.scan_s = time.perf_counter() - t
        w.regular, w.irregular, w.internal = self.n_regular, self.n_irregular, self.tree.internal
        return w, found

    # -- one leaf

    def _crack(self, leaf: Node, qlo, qhi, w: Work) -> np.ndarray:
        """Crack an irregular leaf; the rows of the query piece are returned for the scan."""
        rows = self.rows_of(leaf).copy()
        qlo, qhi = qlo.tolist(), qhi.tolist()
        mark = (qlo, qhi)
        if leaf.stuck == mark:  # the same query took nothing off this leaf before
            return rows
        parts = self._grid(leaf, rows, qlo, qhi, w) if self.s.pieces == "grid" else self._cascade(leaf, rows, qlo, qhi, w)
        query_rows = next((p.rows for p in parts if p.is_query), np.empty(0, np.int64))
        if self.s.stochastic:
            parts = self._extra(parts, w)
        if len(parts) == 1 and not self.s.stochastic or len(parts) == 1 and parts[0].n == len(rows):
            leaf.stuck = mark
            if len(parts[0].rows) <= self.s.leaf_cap and not leaf.regular:
                leaf.regular = True
            return query_rows
        self._replace(leaf, parts, w)
        return query_rows

    def _cascade(self, leaf: Node, rows: np.ndarray, qlo, qhi, w: Work) -> list[_Part]:
        s, d = self.s, self.d
        piece_lo, piece_hi = leaf.lo.tolist(), leaf.hi.tolist()
        choice_lo, choice_hi = piece_lo.copy(), piece_hi.copy()
        faces = cascade.eligible_faces(piece_lo, piece_hi, qlo, qhi)
        rng = cascade.random.Random(s.seed + self.epoch) if s.tie == "random" else None
        out = []
        half_open = s.boundary == "half_open"
        while len(rows) > s.leaf_cap:
            axis = cascade.pick_axis(choice_lo, choice_hi, faces, s.order, s.tie, rng)
            if axis is None:
                break
            face = cascade.pick_face(choice_lo[axis], choice_hi[axis], faces[axis], qlo[axis], qhi[axis])
            faces[axis].remove(face)
            w.cracks += 1
            w.moved += len(rows)
            lower = face == "lo"
            at = qlo[axis] if lower else qhi[axis]
            v = (self.high if lower else self.low)[axis].take(rows)  # the bound that the face tests
            off = v < at if lower else v >= at if half_open else v > at
            n = np.count_nonzero(off)
            if not n:
                w.aborts += 1
                (choice_lo if lower else choice_hi)[axis] = at
                continue
            stays = ~off
            gone, tested, rows = rows[off], v[off], rows[stays]
            exact = s.bounds == "eager" or n <= s.leaf_cap
            if exact:
                lo, hi = self._box(gone)
            else:
                lo, hi = piece_lo.copy(), piece_hi.copy()
                lo[axis] = (self.low[axis].take(gone) if lower else tested).min()
                hi[axis] = (tested if lower else self.high[axis].take(gone)).max()
            w.bound_updates += (2 * d if exact else 2) * n
            out.append(_Part(gone, lo, hi, exact))
            if len(rows):
                if s.bounds == "eager":
                    piece_lo, piece_hi = self._box(rows)
                    w.bound_updates += 2 * d * len(rows)
                elif lower:
                    piece_lo[axis] = float(self.low[axis].take(rows).min())
                    w.bound_updates += len(rows)
                else:
                    piece_hi[axis] = float(self.high[axis].take(rows).max())
                    w.bound_updates += len(rows)
            choice_lo, choice_hi = piece_lo.copy(), piece_hi.copy()
        if len(rows):
            exact = s.bounds == "eager" or len(rows) <= s.leaf_cap
            if exact:
                piece_lo, piece_hi = self._box(rows)
            out.append(_Part(rows, piece_lo, piece_hi, exact, True))
        return out

    def _box(self, rows: np.ndarray) -> tuple[list[float], list[float]]:
        """The exact bounds of some objects."""
        return self.lo.take(rows, 0).min(0).tolist(), self.hi.take(rows, 0).max(0).tolist()

    def _grid(self, leaf: Node, rows: np.ndarray, qlo, qhi, w: Work) -> list[_Part]:
        """Every face cut to its full extent: a piece for each combination of sides."""
        code = np.zeros(len(rows), np.int64)
        for i in range(self.d):
            above = self.lo[rows, i] >= qhi[i] if self.s.boundary == "half_open" else self.lo[rows, i] > qhi[i]
            code += 3**i * np.where(self.hi[rows, i] < qlo[i], 1, np.where(above, 2, 0))
        faces = sum(map(len, cascade.eligible_faces(leaf.lo, leaf.hi, qlo, qhi)))
        w.cracks += faces
        w.moved += faces * len(rows)
        w.bound_updates += 2 * self.d * len(rows)
        out = []
        for c in np.unique(code)[::-1].tolist():
            r = rows[code == c]
            out.append(_Part(r, self.lo[r].min(0), self.hi[r].max(0), True, c == 0))
        return out

    def _extra(self, parts: list[_Part], w: Work) -> list[_Part]:
        """One more crack of the most populous piece, on its longest axis, at the middle of a small sample."""
        k = cascade.stochastic_target(parts, self.s.leaf_cap)
        if k is None:
            return parts
        p = parts[k]
        axis = cascade.longest(p.lo, p.hi)
        m = min(self.s.sample, p.n)
        few = np.argpartition(_mix(self.ids[p.rows], self.s.seed + self.epoch), m - 1)[:m]
        at = cascade.mediocre(self.lo[p.rows[few], axis].tolist())
        left = self.low[axis].take(p.rows) < at
        w.moved += p.n
        w.cracks += 1
        if left.all() or not left.any():
            w.aborts += 1
            return parts
        halves = []
        for rows in (p.rows[left], p.rows[~left]):
            lo, hi = list(p.lo), list(p.hi)
            if len(rows) <= self.s.leaf_cap or self.s.bounds == "eager":
                lo, hi = self._box(rows)
            else:
                lo[axis], hi[axis] = self.low[axis].take(rows).min(), self.high[axis].take(rows).max()
            w.bound_updates += 2 * len(rows)
            halves.append(_Part(rows, lo, hi, False))
        return parts[:k] + halves + parts[k + 1 :]

    def _replace(self, leaf: Node, parts: list[_Part], w: Work) -> None:
        at = leaf.rows[0] if self.s.storage == "static" else 0
        nodes = []
        for p in parts:
            if self.s.storage == "static":
                self.perm[at : at + p.n] = p.rows
                held = (at, at + p.n)
                at += p.n
            else:
                held = p.rows
            regular = p.n <= self.s.leaf_cap
            nodes.append(Node(p.lo, p.hi, held, regular=regular))
            self.n_regular += regular
            self.n_irregular += not regular
        self.n_irregular -= 1
        self.tree.replace_leaf(leaf, nodes)

    # -- reports

    def leaves(self) -> list[Node]:
        return [] if self.tree is None else [n for n, _ in self.tree.walk() if n.is_leaf]

    def converged(self) -> bool:
        return self.n_irregular == 0

    def counts(self) -> dict[str, int]:
        return {"regular": 0, "irregular": 0, "internal": 0, "height": 0} if self.tree is None else self.tree.counts()

    def bytes(self) -> int:
        """Index size without the data: two bounds an axis and three words a node, a pointer a child, the permutation."""
        c = self.counts()
        nodes = c["regular"] + c["irregular"] + c["internal"]
        return nodes * (16 * self.d + 24) + 8 * max(nodes - 1, 0) + 8 * self.n

    def quality(self) -> dict[str, float]:
        """Sums over the leaves of margin, area, overlap and dead space (area that no object covers), fill, height, fan-out."""
        leaves = self.leaves()
        lo, hi = np.array([x.lo for x in leaves]), np.array([x.hi for x in leaves])
        overlap = 0.0
        for i in range(len(leaves) - 1):
            overlap += float(np.maximum(np.minimum(hi[i], hi[i + 1 :]) - np.maximum(lo[i], lo[i + 1 :]), 0).prod(1).sum())
        sizes = np.array([self.size_of(x) for x in leaves])
        fans = [len(x.children) for x, _ in self.tree.walk() if not x.is_leaf]
        return {"leaves": len(leaves), "margin": float((hi - lo).sum()), "area": float((hi - lo).prod(1).sum()), "overlap": overlap,
                "dead": sum(self.dead_space(x) for x in leaves), "mean_fill": float(sizes.mean()), "height": self.counts()["height"],
                "fan_out": float(np.mean(fans)) if fans else 0.0}

    def dead_space(self, leaf: Node, points: int = 256) -> float:
        """Area of a leaf's box that none of its objects covers, by an additive lattice of points over the box."""
        step = 1 / (1 + 5**0.5) * 2
        ratios = np.array([(step ** (i + 1) + 0.5) % 1 for i in range(self.d)])
        at = leaf.lo + (np.outer(np.arange(points), ratios) % 1) * (leaf.hi - leaf.lo)
        rows = self.rows_of(leaf)
        free = np.ones(points, bool)
        for k in range(0, len(rows), 4096):  # a block of objects at a time
            r = rows[k : k + 4096]
            free &= ~((self.lo[r][None] <= at[:, None]) & (self.hi[r][None] >= at[:, None])).all(2).any(1)
        return float((leaf.hi - leaf.lo).prod() * free.mean())


class PointMethod:
    """Base of the methods that index lower corners: windows are stretched downward, false hits refined away."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray, ids: np.ndarray, extent: np.ndarray | None = None):
        self.lo, self.hi, self.ids = lo, hi, ids
        self.below, self.above = columns(lo), columns(hi)
        self.n, self.d = lo.shape
        self.extent = (hi - lo).max(0) if extent is None and self.n else extent if extent is not None else np.zeros(self.d)
        self.perm = np.arange(self.n)

    def candidates(self, qlo, qhi, w: Work) -> list[np.ndarray]:
        """Rows whose lower corner may be in the window; counts scanned rows itself."""
        raise NotImplementedError

    def query(self, qlo: np.ndarray, qhi: np.ndarray, collect: bool = False) -> tuple[Work, list[np.ndarray]]:
        w, found = Work(), []
        if not self.n:
            return w, found
        wide = qlo - self.extent
        t0 = time.perf_counter()
        pieces = self.candidates(wide, qhi, w)
        w.search_s = time.perf_counter() - t0 - w.adapt_s
        t0 = time.perf_counter()
        for rows in pieces:
            w.scanned += len(rows)
            rows = met(self.below, self.below, rows, wide, qhi)  # lower corners in the stretched window
            ok = met(self.below, self.above, rows, qlo, qhi)
            w.false_hits += len(rows) - len(ok)
            w.n_hits += len(ok)
            if collect:
                found.append(ok)
        w.scan_s = time.perf_counter() - t0
        self.count(w)
        return w, found

    def count(self, w: Work) -> None:
        """Leaf and node counts after the query."""

    def nodes(self) -> int:
        """Nodes of the index, leaves included."""
        return 0

    def bytes(self) -> int:
        """Index size without the data: four words a node (where it is cut, what it holds), a pointer each, the permutation."""
        return self.nodes() * 40 + 8 * self.n


def adapting(move):
    """A method of a PointMethod that moves objects (its last argument but flags is the query's Work): its time is adaptation."""
    @functools.wraps(move)
    def timed(self, *args, **kw):
        w = next(a for a in (*args, *kw.values()) if isinstance(a, Work))
        t = time.perf_counter()
        out = move(self, *args, **kw)
        w.adapt_s += time.perf_counter() - t
        return out

    return timed
