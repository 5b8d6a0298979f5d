"""The cascade from summaries equals a row-by-row cascade, and keeps the rules."""

import random

import numpy as np
import pytest

from boxcrack.operators.kernel import CrackedTree, Settings, Work
from boxcrack.plans import cascade
from boxcrack.plans.tree import Node, Tree, split_by_margin, split_quadratic


def random_case(rng, d):
    n = rng.randint(1, 60)
    grid = rng.random() < 0.5
    draw = (lambda: rng.randint(0, 8)) if grid else (lambda: rng.uniform(0, 8))
    lo = np.array([[draw() for _ in range(d)] for _ in range(n)], float)
    hi = lo + np.array([[0 if rng.random() < 0.2 else draw() / 3 for _ in range(d)] for _ in range(n)])
    q = [sorted((draw(), draw())) for _ in range(d)]
    qlo, qhi = np.array([x[0] for x in q], float), np.array([x[1] for x in q], float)
    if rng.random() < 0.2:
        qlo[rng.randrange(d)] = -np.inf
    return lo, hi, qlo, qhi


def summary(lo, hi, qlo, qhi):
    groups = {}
    for a, b in zip(lo, hi, strict=True):
        sides = tuple(1 if y < p else 2 if x > r else 0 for x, y, p, r in zip(a, b, qlo, qhi, strict=True))
        g = groups.setdefault(sides, cascade.Group(sides, 0, [np.inf] * len(a), [-np.inf] * len(a)))
        g.n += 1
        g.lo, g.hi = list(np.minimum(g.lo, a)), list(np.maximum(g.hi, b))
    return list(groups.values())


@pytest.mark.parametrize("d", [1, 2, 3, 4])
@pytest.mark.parametrize("bounds", ["lazy", "eager"])
def test_summary_replay_equals_rows(d, bounds):
    rng = random.Random(d * 10 + (bounds == "eager"))
    for _ in range(150):
        lo, hi, qlo, qhi = random_case(rng, d)
        cap = rng.choice([0, 4, 16])
        if (lo.min(0) > qhi).any() or (hi.max(0) < qlo).any():
            continue
        t = CrackedTree(lo, hi, np.arange(len(lo)), Settings(leaf_cap=cap, bounds=bounds))
        w = Work()
        if len(lo) <= cap:
            continue
        parts = t._cascade(t.tree.root, np.arange(len(lo)), qlo, qhi, w)
        p = cascade.plan(summary(lo, hi, qlo, qhi), lo.min(0), hi.max(0), qlo, qhi, cap, bounds)
        assert (p.cracks, p.aborts, p.bound_updates) == (w.cracks, w.aborts, w.bound_updates)
        assert [x.n for x in p.pieces] == [x.n for x in parts]
        for x, y in zip(p.pieces, parts, strict=True):
            assert np.allclose(x.lo, y.lo) and np.allclose(x.hi, y.hi) and x.is_query == y.is_query
        assert len(p.pieces) <= 2 * d + 1 and p.cracks <= 2 * d


def test_worked_example_takes_either_side_of_the_tie():
    cells = [(i, j, k) for i in range(10) for j in range(10) for k in range(20)]
    lo = np.array(cells, float)
    groups = summary(lo, lo + 1, [3, 5, 8], [6, 7, 15])
    order = lambda tie: [("xyz"[a], f) for a, f, _ in cascade.plan(groups, [0, 0, 0], [10, 10, 20], [3, 5, 8], [6, 7, 15], 1, tie=tie).steps]
    assert order("highest") == [("z", "lo"), ("z", "hi"), ("y", "lo"), ("x", "hi"), ("x", "lo"), ("y", "hi")]
    assert order("lowest") == [("z", "lo"), ("z", "hi"), ("x", "hi"), ("y", "lo"), ("x", "lo"), ("y", "hi")]


def test_grid_has_a_piece_for_each_combination():
    lo = np.array([(i, j) for i in range(9) for j in range(9)], float)
    p = cascade.plan(summary(lo, lo + 0.5, [3, 3], [5, 5]), [0, 0], [9, 9], [3, 3], [5, 5], 2, pieces="grid")
    assert len(p.pieces) == 9 and sum(x.n for x in p.pieces) == 81 and p.pieces[-1].is_query


@pytest.mark.parametrize("split", [split_by_margin, split_quadratic])
def test_splits_respect_the_least_fill(split):
    rng = np.random.default_rng(3)
    for n in (5, 9, 17):
        lo = rng.random((n, 2))
        a, b = split(lo, lo + 0.1, 2)
        assert sorted([*a, *b]) == list(range(n)) and min(len(a), len(b)) >= 2


def test_small_fans_split_repeatedly():
    leaf = Node([0, 0], [1, 1], (0, 10))
    t = Tree(leaf, fan_max=4)
    t.replace_leaf(leaf, [Node([i, 0], [i + 1, 1], (i, i + 1), regular=True) for i in range(5)])
    for n, _ in t.walk():
        assert n.is_leaf or len(n.children) <= 4
    assert len({d for n, d in t.walk() if n.is_leaf}) == 1
    assert t.internal == t.counts()["internal"] == 3
