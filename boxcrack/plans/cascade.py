"""The cascade of cracks of one leaf by one query, replayed from its side-code summary.

On each axis an object lies below the query, above it, or meets it; which piece it ends in depends on nothing else. So
counts and bounds of each combination of sides hold all that the cascade reads, and a whole crack is one aggregate over
the leaf and this replay, instead of a pass over the objects for each face.

Rules. The choice box begins as the leaf's box. Each step takes the axis on which the choice box is longest among those
with an unused query face strictly inside the leaf, and of the unused faces there the one nearest the middle. Objects
wholly beyond the face leave as a piece; objects that touch or straddle it stay. If none leaves, only the choice box is
cut at the face. The cascade ends when no face is left or the query piece holds at most leaf_cap objects.
"""

from __future__ import annotations

import math
import random
from collections.abc import Iterable
from dataclasses import dataclass, field

INF = math.inf


@dataclass
class Group:
    """Objects of a leaf on one combination of sides."""

    sides: tuple[int, ...]  # an axis: 0 meets the query, 1 below, 2 above
    n: int
    lo: list[float]  # least and greatest bounds of the objects
    hi: list[float]


@dataclass
class Piece:
    sides: list[tuple[int, ...]]  # the combinations that it holds
    n: int
    lo: list[float]
    hi: list[float]
    exact: bool  # whether the bounds are the tight ones
    is_query: bool = False


@dataclass
class CrackPlan:
    pieces: list[Piece] = field(default_factory=list)  # in order of creation; the query piece last, if not empty
    steps: list[tuple[int, str, int]] = field(default_factory=list)  # axis, face ("lo" or "hi"), objects that left
    aborts: int = 0
    bound_updates: int = 0

    @property
    def cracks(self) -> int:
        return len(self.steps)

    def piece_of(self) -> dict[tuple[int, ...], int]:
        return {s: k for k, p in enumerate(self.pieces) for s in p.sides}


def eligible_faces(lo, hi, qlo, qhi) -> list[set[str]]:
    """For each axis the query faces strictly inside the leaf's box."""
    return [
        {name for name, face in (("lo", qlo[i]), ("hi", qhi[i])) if lo[i] < face < hi[i]} for i in range(len(lo))
    ]


def pick_axis(lo, hi, faces, order: str = "longest", tie: str = "lowest", rng: random.Random | None = None) -> int | None:
    """The axis to crack; order "fixed" takes the first axis that has a face, tie "random" draws among equals."""
    axes = [i for i, f in enumerate(faces) if f]
    if not axes or order == "fixed":
        return axes[0] if axes else None
    longest = max(hi[i] - lo[i] for i in axes)
    equal = [i for i in axes if hi[i] - lo[i] == longest]
    if tie == "random":
        return (rng or random.Random(0)).choice(equal)
    return equal[-1] if tie == "highest" else equal[0]


def pick_face(lo: float, hi: float, faces: set[str], qlo: float, qhi: float) -> str:
    """Of the unused faces on an axis, the one nearest to the middle of the box; the lower one of equals."""
    middle = (lo + hi) / 2
    return min(sorted(faces, reverse=True), key=lambda f: abs((qlo if f == "lo" else qhi) - middle))


def _bounds(groups: Iterable[Group], d: int) -> tuple[list[float], list[float]]:
    lo, hi = [INF] * d, [-INF] * d
    for g in groups:
        for i in range(d):
            lo[i] = min(lo[i], g.lo[i])
            hi[i] = max(hi[i], g.hi[i])
    return lo, hi


def plan(
    groups: list[Group],
    lo,
    hi,
    qlo,
    qhi,
    leaf_cap: int,
    bounds: str = "lazy",
    pieces: str = "2d+1",
    order: str = "longest",
    tie: str = "lowest",
    seed: int = 0,
) -> CrackPlan:
    """The pieces of one leaf. groups: its summary; lo, hi: its box; qlo, qhi: the query.

    bounds "lazy" maintains only the bounds on the crack's axis, "eager" all of them; pieces "grid" makes each
    combination of sides a piece. Regular pieces (at most leaf_cap objects) always get their exact box.
    """
    d = len(lo)
    out = CrackPlan()
    groups = [g for g in groups if g.n]
    if pieces == "grid":
        for g in sorted(groups, key=lambda g: (not any(g.sides), g.sides)):
            out.pieces.append(Piece([g.sides], g.n, list(g.lo), list(g.hi), True, not any(g.sides)))
        out.pieces.sort(key=lambda p: p.is_query)
        out.steps = [(i, f, 0) for i, fs in enumerate(eligible_faces(lo, hi, qlo, qhi)) for f in sorted(fs, reverse=True)]
        out.bound_updates = 2 * d * sum(g.n for g in groups)
        return out
    alive = list(groups)
    piece_lo, piece_hi = list(lo), list(hi)
    choice_lo, choice_hi = list(lo), list(hi)
    faces = eligible_faces(lo, hi, qlo, qhi)
    rng = random.Random(seed)
    while alive and sum(g.n for g in alive) > leaf_cap:
        axis = pick_axis(choice_lo, choice_hi, faces, order, tie, rng)
        if axis is None:
            break
        face = pick_face(choice_lo[axis], choice_hi[axis], faces[axis], qlo[axis], qhi[axis])
        faces[axis].remove(face)
        beyond = 1 if face == "lo" else 2
        left = [g for g in alive if g.sides[axis] == beyond]
        out.steps.append((axis, face, sum(g.n for g in left)))
        at = qlo[axis] if face == "lo" else qhi[axis]
        if not left:
            out.aborts += 1
            if face == "lo":
                choice_lo[axis] = at
            else:
                choice_hi[axis] = at
            continue
        alive = [g for g in alive if g.sides[axis] != beyond]
        tight_lo, tight_hi = _bounds(left, d)
        n = sum(g.n for g in left)
        if bounds == "eager" or n <= leaf_cap:
            piece = Piece([g.sides for g in left], n, tight_lo, tight_hi, True)
        else:
            a_lo, a_hi = list(piece_lo), list(piece_hi)
            a_lo[axis], a_hi[axis] = tight_lo[axis], tight_hi[axis]
            piece = Piece([g.sides for g in left], n, a_lo, a_hi, False)
        out.pieces.append(piece)
        out.bound_updates += (2 * d if piece.exact else 2) * n
        rest = sum(g.n for g in alive)
        if alive and bounds == "eager":
            piece_lo, piece_hi = _bounds(alive, d)
            out.bound_updates += 2 * d * rest
        elif alive:
            near_lo, near_hi = _bounds(alive, d)
            if face == "lo":
                piece_lo[axis] = near_lo[axis]
            else:
                piece_hi[axis] = near_hi[axis]
            out.bound_updates += rest
        choice_lo, choice_hi = list(piece_lo), list(piece_hi)
    if alive:
        n = sum(g.n for g in alive)
        exact = bounds == "eager" or n <= leaf_cap
        if exact:
            piece_lo, piece_hi = _bounds(alive, d)
        out.pieces.append(Piece([g.sides for g in alive], n, list(piece_lo), list(piece_hi), exact, True))
    return out


def mediocre(sample: list[float]) -> float:
    """The middle of a small sample."""
    return sorted(sample)[len(sample) // 2]


def stochastic_target(pieces: list, leaf_cap: int) -> int | None:
    """The most populous piece, if it is still irregular."""
    if not pieces:
        return None
    k = max(range(len(pieces)), key=lambda i: pieces[i].n)
    return k if pieces[k].n > leaf_cap else None


def longest(lo, hi) -> int:
    return max(range(len(lo)), key=lambda i: (hi[i] - lo[i], -i))
