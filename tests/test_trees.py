"""Kernels against naive loops, and the proven bounds as properties."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from geoindex import model as M
from geoindex.functions.rangespace import RangeSpace, box_cuts, is_shattered
from geoindex.operators import layered, measures, sampling
from geoindex.operators.trees import KdTree, NestedBoxTree, SimplexTree, id_hash, nearest, representatives

RNG = np.random.default_rng(1)
SETS = {
    "one": np.zeros((1, 2)),
    "equal": np.ones((2, 2)),
    "collinear": np.stack([np.arange(8.0), np.arange(8.0)], 1),
    "grid": np.array([(i, j) for i in range(3) for j in range(3)], float),
    "copies": np.vstack([np.ones((16, 2)), [[9.0, 9.0]]]),
    "random": RNG.random((400, 2)),
    "ties": RNG.integers(0, 5, (300, 2)).astype(float),
    "far": np.vstack([RNG.random((100, 2)) * 1e-3 + 0.7, [[1000.0, 1000.0]]]),
}


def tree_of(kind, x):
    return measures.whole_tree(kind, x, np.arange(len(x)))


@pytest.mark.parametrize("name", SETS)
@pytest.mark.parametrize("kind", ["kd", "nested_box"])
def test_box_report_equals_scan(name, kind):
    x = SETS[name]
    tree = tree_of(kind, x)
    leaf = tree.assign(x, id_hash(np.arange(len(x))))
    order, first, last = tree.leaf_span()
    place = np.empty(len(tree), int)
    place[order] = np.arange(len(order))
    lo, hi = x.min(0), x.max(0)
    boxes = np.array([[*np.minimum(a, b), *np.maximum(a, b)] for a, b in (lo + RNG.random((30, 2, 2)) * (hi - lo))])
    boxes = np.vstack([boxes, [[-np.inf, -np.inf, np.inf, np.inf], [*x[0], *x[0]], [5e5, 5e5, 6e5, 6e5]]])
    got = tree.report(boxes)
    for q, box in enumerate(boxes):
        want = set(np.flatnonzero(((x >= box[:2]) & (x <= box[2:])).all(1)))
        found = []
        for node, inside in zip(got["node"][got["query"] == q], got["inside"][got["query"] == q]):
            rows = np.flatnonzero((place[leaf] >= first[node]) & (place[leaf] < last[node]))
            found += [r for r in rows if inside or ((x[r] >= box[:2]) & (x[r] <= box[2:])).all()]
        assert sorted(found) == sorted(want)


@pytest.mark.parametrize("name", ["random", "grid", "ties"])
def test_simplex_report_equals_scan(name):
    x = SETS[name]
    tree = tree_of("simplex", x)
    leaf = tree.assign(x, id_hash(np.arange(len(x))))
    order, first, last = tree.leaf_span()
    place = np.empty(len(tree), int)
    place[order] = np.arange(len(order))
    planes = np.array([[-1, 0, -0.2, 0, -1, -0.1, 1, 1, 1.1]]) * 1.0
    planes[:, 2::3] *= max(1.0, x.max())
    got = tree.report(planes)
    test = lambda r: all(p[0] * x[r, 0] + p[1] * x[r, 1] <= p[2] for p in planes[0].reshape(-1, 3))
    found = [r for node, inside in zip(got["node"], got["inside"]) for r in np.flatnonzero((place[leaf] >= first[node]) & (place[leaf] < last[node])) if inside or test(r)]
    assert sorted(found) == [r for r in range(len(x)) if test(r)]


def test_kd_balance_and_height():
    x = SETS["random"]
    tree = tree_of("kd", x)
    assert measures.interior_balance(tree)
    assert tree.height() <= math.ceil(math.log2(len(x)))
    assert measures.crossing_bound_holds(tree, [(a, v) for a in (0, 1) for v in np.linspace(0.01, 0.99, 23)])


def test_ties_need_the_id():
    x = np.repeat(np.arange(3.0), 100)[:, None]
    leaf = KdTree.build(x, id_hash(np.arange(300)), x.min(0), x.max(0), max_levels=4).assign(x, id_hash(np.arange(300)))
    assert np.unique(leaf, return_counts=True)[1].max() <= 20


@pytest.mark.parametrize("name", ["random", "far", "ties", "grid", "copies"])
def test_nested_box_invariants(name):
    x = SETS[name]
    pid = np.arange(len(x))
    tree = tree_of("nested_box", x)
    if name not in ("copies", "ties"):
        assert all(measures.decay_holds(tree).values())
    reps, ids = representatives(tree, x, pid)
    assert measures.reps_inside(tree, reps)
    assert (ids[0], tree.count[0]) == (0, len(x))
    if name == "far":
        assert any(g[2] for g in tree.geometry)


@pytest.mark.parametrize("eps", [0.0, 0.1, 0.5, 1.0, 2.0])
@pytest.mark.parametrize("d", [2, 3])
def test_nearest_ratio_and_visits(eps, d):
    x = RNG.random((500, d))
    pid = np.arange(500)
    tree = tree_of("nested_box", x)
    reps, ids = representatives(tree, x, pid)
    q = RNG.random((60, d)) * 1.2 - 0.1
    got = nearest(tree, reps, ids, q, eps)
    best = ((q[:, None] - x) ** 2).sum(2).min(1)
    assert (got["best"] <= best * (1 + eps) ** 2 * (1 + 1e-12)).all()
    if eps:
        depth = tree.array("depth")[got["visited_node"]]
        assert np.unique(got["visited_query"] * 1000 + depth, return_counts=True)[1].max() <= M.visit_bound(d, eps)


@given(st.integers(0, 5), st.data())
@settings(max_examples=60, deadline=None)
def test_canonical_nodes_cover_once(depth, data):
    n = 1 << depth
    a = data.draw(st.integers(0, n - 1))
    b = data.draw(st.integers(a, n - 1))
    inner, ends = layered.canonical_nodes(a, b, depth)
    covered = [leaf for v in inner + ends for leaf in range((v << (depth - v.bit_length() + 1)) - n, ((v + 1) << (depth - v.bit_length() + 1)) - n)]
    assert sorted(covered) == list(range(a, b + 1))


def test_canonical_case_of_eight():
    inner, ends = layered.canonical_nodes(2, 5, 3)
    assert [v - 8 for v in inner] == [3, 4] and [v - 8 for v in ends] == [2, 5]
    assert layered.canonical_nodes(2, 2, 3) == ([], [10])


def test_model():
    m = M.MachineModel(10**12, 10**6)
    assert m.s == 10**6 and m.choose_r() == 16 and abs(m.alpha - 0.5) < 1e-9
    assert M.MachineModel(60000, 8).choose_r() == 8
    assert M.MachineModel(100, 50).choose_r() == 4
    assert m.choose_r(True, 0.05) == 4
    with pytest.raises(ValueError):
        m.choose_r(True, 0.5)
    with pytest.raises(MemoryError):
        M.MachineModel(100, 10, "strict").check_sample(100)
    assert M.sample_size(0.1, 0.01, 4) == math.ceil(0.5 / 0.01 * (4 + math.log(100)))
    assert M.sample_size_whp(0.1, 1000) == math.ceil(100 * math.log(1000))
    assert M.visit_bound(2, 0.5) == 625 and M.packing_bound(1, 1, 2) == 49
    assert M.phi_bound(2) == 5 and M.phi_bound(4) == 13
    ledger = M.Ledger(persist_counts_as_io=True)
    ledger.add("a", {0: 5, 1: 3}, kept=2)
    ledger.add("b", {1: 7})
    assert (ledger.R, ledger.T, ledger.W, ledger.touched) == (2, 12, 17, 2)


def test_range_spaces():
    box = RangeSpace("box", 2)
    assert box.vc_dim == 4 and box.complement().vc_dim == 4 and box.union(RangeSpace("halfspace", 2)).vc_dim == 7
    assert is_shattered([(0, 1), (1, 0), (0, -1), (-1, 0)], box_cuts)
    assert not is_shattered([(0, 1), (1, 0), (0, -1), (-1, 0), (0, 0)], box_cuts)


def test_thinning_keeps_weights():
    x, h = RNG.random((1000, 2)), id_hash(np.arange(1000))
    keep, w = sampling.halve_cells(x, h, np.ones(1000), 64)
    assert len(keep) <= 64 and w.sum() == 1000
    keep, w = sampling.thin_interval(x[:, :1], h, np.ones(1000), 50)
    ranks = np.argsort(np.argsort(x[:, 0]))
    assert abs(w.sum() - 1000) < 1e-9 and np.abs(np.cumsum(w) - w / 2 - ranks[keep]).max() <= 1000 / 50
    boxes = [(np.array([0.0, 0.0]), np.array([a, b])) for a in (0.3, 0.6, 0.9) for b in (0.3, 0.6, 0.9)]
    kept = sampling.halve_low_discrepancy(x, np.ones(1000), boxes)
    for lo, hi in boxes:
        share = ((x >= lo) & (x <= hi)).all(1)
        assert abs(2 * share[kept].sum() - share.sum()) < 60
    assert len(kept) == 500


def test_simplex_edge_rules_agree_on_points():
    x = SETS["random"]
    h = id_hash(np.arange(len(x)))
    lo, hi = x.min(0), x.max(0)
    for rule in ("longest", "test_lines"):
        tree = SimplexTree.build(x, h, SimplexTree.root_corners(lo, hi), scale=hi - lo, edge_rule=rule)
        assert len(np.unique(tree.assign(x, h))) == len(x)


@pytest.mark.parametrize("rows", [2, 64, 2048])
def test_search_cuts_as_the_whole_tree(monkeypatch, rows):
    from geoindex.operators import trees

    monkeypatch.setattr(trees, "SELECT_ROWS", rows)  # medians by selection and by sorting
    rng = np.random.default_rng(rows)
    for x in [*SETS.values(), rng.random((900, 3)), rng.integers(0, 4, (900, 1)).astype(float), np.repeat(rng.random((60, 2)), 15, axis=0)]:
        d, h = x.shape[1], id_hash(rng.permutation(len(x)))
        ends = np.sort(x[rng.integers(0, len(x), (6, 2))], axis=1)
        boxes = np.concatenate([ends[:, 0], ends[:, 1]], axis=1)
        boxes[0] = [-np.inf] * d + [np.inf] * d
        boxes[1] = [-9.0] * d + [-8.0] * d
        whole = KdTree.build(x, h, x.min(0), x.max(0))
        want, leaf = whole.report(boxes), whole.assign(x, h)
        got = KdTree.search(x, h, boxes)
        assert got["visits"].tolist() == np.bincount(want["visited_query"], minlength=len(boxes)).tolist()
        assert sorted(got["order"].tolist()) == list(range(len(x)))
        order, first, last = whole.leaf_span()
        for q in range(len(boxes)):
            for inside in (True, False):
                a = [r for f, t, k, i in zip(got["first"], got["last"], got["query"], got["inside"]) if k == q and i == inside for r in got["order"][f:t].tolist()]
                nodes = want["node"][(want["query"] == q) & (want["inside"] == inside)]
                b = [r for v in nodes for r in np.flatnonzero(np.isin(leaf, order[first[v] : last[v]])).tolist()]
                assert sorted(a) == sorted(b)


def test_search_of_many_points_keeps_no_nodes():
    """A machine's share of a large table: the whole tree of 1.5 million points takes minutes and gigabytes."""
    import time

    rng = np.random.default_rng(8)
    x = np.stack([np.round(rng.random(1_500_000) * 1e5, 2), rng.integers(9000, 11000, 1_500_000).astype(float)], 1)
    boxes = np.array([[5e4, 10227, 51000, 10258], [1e4, 9496, 9e4, 11322], [5e4, -np.inf, 50500, np.inf]])
    began = time.process_time()
    got = KdTree.search(x, id_hash(np.arange(len(x))), boxes)
    assert time.process_time() - began < 20
    size = np.where(got["inside"], got["last"] - got["first"], 0)
    crossed = ~got["inside"]
    at, box = x[got["order"][got["first"][crossed]]], boxes[got["query"][crossed]]
    size[crossed] = ((at >= box[:, :2]) & (at <= box[:, 2:])).all(1)
    assert np.bincount(got["query"], size).tolist() == [((x >= b[:2]) & (x <= b[2:])).all(1).sum() for b in boxes]


def test_layered_leaves_of_tied_points():
    rng = np.random.default_rng(4)
    value, tie = np.array([1.0, 1.0, 2.0, 2.0, 2.0, 5.0]), np.sort(rng.integers(0, 1 << 40, 6).astype(np.uint64))
    layer = layered.Layer({1: 3}, {1: value}, {1: tie})
    x, h = rng.integers(0, 7, 500).astype(float), rng.integers(0, 1 << 40, 500).astype(np.uint64)
    want = [next((k for k in range(6) if (x[r], h[r]) <= (value[k], tie[k])), 6) for r in range(500)]
    assert layer.leaf(1, x, h).tolist() == want


def test_kd_descent_as_by_its_rule():
    rng = np.random.default_rng(9)
    for x in SETS.values():
        h = id_hash(np.arange(len(x)))
        tree = KdTree.build(x, h, x.min(0), x.max(0), 3)
        for at, p in enumerate([*x, *(rng.random((5, 2)) * 9)]):
            node = 0
            while tree.left[node] >= 0:
                right = tree.goes_right(np.array([node]), p[None], id_hash(np.array([at])))[0]
                node = tree.right[node] if right else tree.left[node]
            assert tree.assign(p[None], id_hash(np.array([at]))).tolist() == [node]
