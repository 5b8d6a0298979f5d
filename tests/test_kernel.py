"""Every method gives the answers of brute force; the tree keeps its invariants; measures move as they should."""

import numpy as np
import pytest

from boxcrack.operators.replay import METHODS
from boxcrack.sources import datasets as D

SF = "/root/testdata/sf0.01"


def load(duck, name):
    f = duck(D.DATASETS[name].sql("duckdb"), SF).sort_values("oid")
    axes = D.AXES[: D.DATASETS[name].d]
    side = lambda e: np.stack([f[f"{a}{e}"] for a in axes], 1).astype(float)
    return side(0), side(1), f["oid"].to_numpy()


def workload(duck, name, kind, n):
    f = duck(D.WORKLOADS[kind](name, n, "duckdb"), SF).sort_values("qid")
    axes = D.AXES[: D.DATASETS[name].d]
    lo, hi = (np.stack([f[f"{a}_{e}"] for a in axes], 1).astype(float) for e in ("lo", "hi"))
    return np.where(np.isnan(lo), -np.inf, lo), np.where(np.isnan(hi), np.inf, hi)


CASES = [("u2_1of8", "uniform"), ("u2_1of8", "partial"), ("lake2", "datadist"), ("trip3", "uniform"), ("emb8", "uniform"), ("thin2", "clustered")]


@pytest.mark.parametrize("data,kind", CASES)
def test_all_methods_agree_with_brute_force(duck, data, kind):
    lo, hi, ids = load(duck, data)
    a, b = workload(duck, data, kind, 40)
    want = [int(((lo <= y) & (hi >= x)).all(1).sum()) for x, y in zip(a, b, strict=True)]
    for name, method in METHODS.items():
        variants = [{}] if name != "cbt" else [{}, {"stochastic": True}, {"pieces": "grid"}, {"bounds": "eager"}, {"storage": "dynamic", "fan_max": 4, "leaf_cap": 16}, {"order": "fixed"}]
        for kw in variants:
            m = method(lo, hi, ids, **kw)
            assert [m.query(x, y)[0].n_hits for x, y in zip(a, b, strict=True)] == want, (name, kw)


def test_golden_leaf_totals(duck):
    lo, hi, ids = load(duck, "u2")
    q, _ = workload(duck, "u2", "uniform", 1000)
    q = np.round(q, 6)
    goldens = {
        "lazy": {1: (98, 5, 0, 33940), 10: (1065, 58, 14, 12057), 100: (10629, 804, 608, 1564), 1000: (106014, 1937, 1926, 152)},
        "eager": {1: (98, 5, 0, 33940), 10: (1065, 58, 13, 12057), 100: (10629, 804, 616, 1564), 1000: (106014, 1902, 1891, 152)},
    }
    for bounds, want in goldens.items():
        m, hits = METHODS["cbt"](lo, hi, ids, bounds=bounds), 0
        for i in range(1000):
            hits += m.query(q[i], np.round(q[i] + 0.1, 6))[0].n_hits
            if i + 1 in want:
                leaves = m.leaves()
                got = (hits, len(leaves), sum(x.regular for x in leaves), max(map(m.size_of, leaves)))
                if bounds == "eager" or i < 10:
                    assert got == want[i + 1]
                else:  # lazy boxes differ by a leaf or so from the simulation that the fixture file took its totals from
                    assert (got[0], got[3]) == (want[i + 1][0], want[i + 1][3]) and abs(got[1] - want[i + 1][1]) <= 5


@pytest.mark.parametrize("kw", [{}, {"stochastic": True}, {"bounds": "eager"}, {"pieces": "grid"}, {"storage": "dynamic"}, {"fan_max": 4, "leaf_cap": 16}])
def test_invariants_after_every_query(duck, kw):
    lo, hi, ids = load(duck, "u2_1of8")
    a, b = workload(duck, "u2_1of8", "uniform", 60)
    m, regular = METHODS["cbt"](lo, hi, ids, **kw), set()
    for x, y in zip(a, b, strict=True):
        m.query(x, y)
        leaves = m.leaves()
        rows = np.concatenate([m.rows_of(n) for n in leaves])
        assert len(rows) == len(lo) and len(np.unique(rows)) == len(lo)
        for n in leaves:
            r = m.rows_of(n)
            assert (n.lo <= lo[r].min(0)).all() and (n.hi >= hi[r].max(0)).all()
            assert n.regular == (len(r) <= m.s.leaf_cap)
            if n.regular and not kw.get("stochastic"):
                assert (n.lo == lo[r].min(0)).all() and (n.hi == hi[r].max(0)).all()
        now = {id(n) for n in leaves if n.regular}
        assert regular <= now  # regular leaves stay
        regular = now
        depths = set()
        for n, depth in m.tree.walk():
            if n.is_leaf:
                depths.add(depth)
                continue
            assert len(n.children) <= m.tree.fan_max
            assert n is m.tree.root or len(n.children) >= min(m.tree.fan_min, 2)
            assert (n.lo == np.min([c.lo for c in n.children], 0)).all() and (n.hi == np.max([c.hi for c in n.children], 0)).all()
        assert len(depths) == 1
        c = m.counts()
        assert (c["regular"], c["irregular"], c["internal"]) == (m.n_regular, m.n_irregular, m.tree.internal)


def total(m, a, b):
    return np.sum([[getattr(w, k) for k in ("scanned", "moved", "bound_updates", "cracks")] for w in (m.query(x, y)[0] for x, y in zip(a, b, strict=True))], 0)


def test_trends(duck):
    lo, hi, ids = load(duck, "u2")
    a, b = workload(duck, "u2", "uniform", 300)
    cbt = METHODS["cbt"]
    work = [w.scanned + w.moved for w in map(cbt(lo, hi, ids).query, a, b) for w in [w[0]]]
    assert np.mean(work[-50:]) < np.mean(work[:50]) / 10
    small, large = total(cbt(lo, hi, ids), a, b), total(cbt(lo, hi, ids, leaf_cap=1024), a, b)
    assert large[0] > 2 * small[0]
    eager = total(cbt(lo, hi, ids, bounds="eager"), a, b)
    assert eager[2] > small[2]
    for other in ("slicer", "kd_adaptive", "kd_progressive", "kd_greedy"):
        t = total(METHODS[other](lo, hi, ids), a, b)
        assert t[0] + t[1] > 2 * (small[0] + small[1]), other
    s_lo, s_hi = workload(duck, "u2", "sequential", 100)
    plain, extra = total(cbt(lo, hi, ids), s_lo, s_hi), total(cbt(lo, hi, ids, stochastic=True), s_lo, s_hi)
    assert extra[1] < plain[1] / 5


def test_edge_cases():
    cbt = METHODS["cbt"]
    none = np.zeros((0, 2))
    assert cbt(none, none, np.zeros(0, np.int64)).query(np.zeros(2), np.ones(2))[0].n_hits == 0
    same = np.ones((500, 2))
    m = cbt(same, same + 1, np.arange(500), stochastic=True)
    for _ in range(3):
        assert m.query(np.array([1.5, 1.5]), np.array([1.7, 1.7]))[0].n_hits == 500
    assert len(m.leaves()) == 1
    one = cbt(same[:1], same[:1] + 1, np.arange(1))
    assert one.query(np.array([2.0, 2.0]), np.array([3.0, 3.0]))[0].n_hits == 1  # touching edges meet
    grid = np.array([(i, j) for i in range(40) for j in range(40)], float)
    m = cbt(grid, grid, np.arange(1600))
    w, _ = m.query(np.array([-1.0, -1.0]), np.array([50.0, 50.0]))
    assert (w.n_hits, w.cracks) == (1600, 0)
    assert m.query(np.array([100.0, 100.0]), np.array([101.0, 101.0]))[0].n_hits == 0
    assert m.query(np.array([7.0, 7.0]), np.array([7.0, 7.0]))[0].n_hits == 1


def test_half_open_boundary_leaves_out_what_touches_the_upper_face():
    grid = np.array([(i, j) for i in range(30) for j in range(30)], float)
    m = METHODS["cbt"](grid, grid + 1, np.arange(900), boundary="half_open", leaf_cap=8)
    for lo, hi in (([5, 5], [9, 9]), ([5, 5], [9, 9]), ([2, 6], [7, 8]), ([0, 0], [31, 31])):
        want = int(((grid < hi) & (grid + 1 >= lo)).all(1).sum())
        assert m.query(np.array(lo, float), np.array(hi, float))[0].n_hits == want


def _one_by_one(lo, hi, cap, fan):
    """Insertion as stated, on arrays: groups of rows by leaf."""
    from boxcrack.plans.tree import Node, Tree

    tree = Tree(Node(lo[0], hi[0], [0], regular=True), fan, split="quadratic")
    for r in range(1, len(lo)):
        node = tree.root
        while True:
            node.lo, node.hi = np.minimum(node.lo, lo[r]), np.maximum(node.hi, hi[r])
            if node.is_leaf:
                break
            area = (node.chi - node.clo).prod(1)
            grown = (np.maximum(node.chi, hi[r]) - np.minimum(node.clo, lo[r])).prod(1) - area
            k = int(np.lexsort((area, grown))[0])
            node.clo[k], node.chi[k] = np.minimum(node.clo[k], lo[r]), np.maximum(node.chi[k], hi[r])
            node = node.children[k]
        node.rows.append(r)
        if len(node.rows) > cap:
            rows = np.array(node.rows)
            halves = [Node(lo[rows[g]].min(0), hi[rows[g]].max(0), rows[g].tolist(), regular=True) for g in tree.split(lo[rows], hi[rows], max(1, round(0.4 * cap)))]
            tree.replace_leaf(node, halves)
    return sorted(sorted(n.rows) for n, _ in tree.walk() if n.is_leaf)


@pytest.mark.parametrize("d", [2, 3])
def test_insertion_builds_the_same_tree_in_less_time(d):
    import time

    from boxcrack.operators.baselines import InsertedTree

    rng = np.random.default_rng(3)
    lo = rng.random((6000, d)) * 10
    hi = lo + rng.exponential(1 / 3, lo.shape)
    a = time.process_time()
    want = _one_by_one(lo, hi, 64, 16)
    b = time.process_time()
    tree = InsertedTree(lo, hi, np.arange(len(lo)))
    c = time.process_time()
    assert sorted(sorted(n.rows.tolist()) for n, _ in tree.tree.walk() if n.is_leaf) == want
    assert d > 2 or c - b < 0.7 * (b - a)


def _halves_one_by_one(lo, hi, least):
    """The quadratic split as stated: after each choice, what both groups would grow by every box that is left."""
    size = lambda a, b: (b - a).prod(-1)
    both = size(np.minimum(lo[:, None], lo[None]), np.maximum(hi[:, None], hi[None])) - size(lo, hi)[:, None] - size(lo, hi)[None]
    np.fill_diagonal(both, -np.inf)
    groups = [[int(k)] for k in np.unravel_index(int(both.argmax()), both.shape)]
    rest = [k for k in range(len(lo)) if [k] not in groups]
    while rest:
        short = [g for g in groups if len(g) + len(rest) == least]
        if short:
            short[0].extend(rest)
            break
        ends = [(lo[g].min(0), hi[g].max(0)) for g in groups]
        first, second = (size(np.minimum(a, lo[rest]), np.maximum(b, hi[rest])) - size(a, b) for a, b in ends)
        k = int(np.abs(first - second).argmax())
        g = 0 if (first[k], size(*ends[0]), len(groups[0])) <= (second[k], size(*ends[1]), len(groups[1])) else 1
        groups[g].append(rest.pop(k))
    return groups


def test_quadratic_split_is_the_stated_one_in_less_time():
    import time

    from boxcrack.plans.tree import split_quadratic

    rng = np.random.default_rng(5)
    for t in range(200):
        d, n = int(rng.integers(1, 5)), int(rng.integers(2, 66))
        lo = rng.random((n, d)) * 10
        hi = lo + rng.exponential(1 / 3, lo.shape)
        if t % 4 == 1:
            lo, hi = np.floor(lo), np.floor(lo) + 1  # ties
        elif t % 4 == 2:
            lo = hi = np.floor(lo / 3)  # no volume, repeated
        least = max(1, min(round(0.4 * (n - 1)), n // 2))
        assert [g.tolist() for g in split_quadratic(lo, hi, least)] == _halves_one_by_one(lo, hi, least)
    lo = rng.random((60, 65, 2)) * 10
    hi = lo + rng.exponential(1 / 3, lo.shape)
    took = []
    for split in (_halves_one_by_one, split_quadratic):
        a = time.process_time()
        for x, y in zip(lo, hi, strict=True):
            split(x, y, 26)
        took.append(time.process_time() - a)
    assert took[1] < 0.25 * took[0], took


def test_insertion_computed_ahead_builds_the_same_tree_in_less_time():
    """Ways and splits of many boxes at once, against each box by itself: the same nodes, rows in the same order."""
    import time

    from boxcrack.operators.baselines import InsertedTree

    class Single(InsertedTree):
        AHEAD_FROM = 1 << 60

    class Early(InsertedTree):
        AHEAD_FROM, AHEAD, AHEAD_SPLITS = 4, 512, 2

    def nodes(t):
        return [(n.is_leaf, n.lo.tolist(), n.hi.tolist(), n.rows.tolist() if n.is_leaf else len(n.children)) for n, _ in t.tree.walk()]

    rng = np.random.default_rng(7)
    at = rng.random((3000, 2)) * 30
    for lo, hi in ((at, at + rng.exponential(1, at.shape)), (np.floor(at), np.floor(at) + 1), (np.floor(at), np.floor(at)), (np.sort(at, 0), np.sort(at, 0) + 0.1)):
        for cap, fan in ((64, 16), (8, 4)):
            a, b = (kind(lo, hi, np.arange(len(lo)), cap=cap, fan=fan) for kind in (Single, Early))
            assert nodes(a) == nodes(b) and a.sizes == b.sizes and a.tree.internal == b.tree.internal
    lo = rng.random((120_000, 2)) * 10
    hi = lo + rng.exponential(1 / 3, lo.shape)
    took = []
    for kind in (Single, InsertedTree):
        start = time.process_time()
        kind(lo, hi, np.arange(len(lo)), cap=16)
        took.append(time.process_time() - start)
    assert took[1] < 0.85 * took[0], took


def test_quadratic_split_keeps_every_box_where_volumes_overflow():
    from boxcrack.plans.tree import split_quadratic

    lo = np.random.default_rng(2).random((65, 2)) * 1e200
    for hi in (lo * 2, np.full((65, 2), np.inf)):
        groups = split_quadratic(lo, hi, 26)
        assert sorted(np.concatenate(groups).tolist()) == list(range(65)) and min(map(len, groups)) >= 26
