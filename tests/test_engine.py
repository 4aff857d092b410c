"""The array engine: worked example, rules, trees, properties."""

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from detour.operators import engine
from detour.operators.engine import ALL_RULES, Query, Search, map_paths, scan, solve
from detour.operators.lazytree import LazyTree
from detour.functions.geom_np import distances, hits_box, segment_box_gap

IDS = np.array([1, 2, 3, 4, 5])
PX, PY = np.array([1.0, 6, 6, 2, 7]), np.array([1.0, 2, 6, 7, 7])
SEG = np.array([[0, 2, 8, 2], [5, 0, 5, 8], [4, 6, 8, 6], [8, 6, 8, 8]], float)
PATH = np.array([1, 2, 3, 3])


def worked() -> Query:
    return Query(SEG.copy(), PATH.copy())


def random_case(seed: int, n=200, t=8, m=30, scale=140.0):
    rng = np.random.default_rng(seed)
    seg, path = [], []
    for k in range(t):
        c = int(rng.integers(1, m))
        p = np.cumsum(rng.normal(size=(c + 1, 2)) * 4, 0) + rng.random(2) * scale - 20
        seg.append(np.hstack([p[:-1], p[1:]]))
        path += [k] * c
    return Query(np.vstack(seg), np.array(path)), np.arange(n), rng.random(n) * 100, rng.random(n) * 100


def test_worked_example_sums_and_tie():
    ad = worked().path_distances(PX, PY).sum(1)
    assert np.allclose(ad, [1 + 4 + 34**0.5, 5, 5, 5 + 3 + 5**0.5, 8])
    best, _ = solve(worked(), IDS, PX, PY, alpha=2)
    assert best[0][1] == 2 and best[0][0] == pytest.approx(5)


def test_worked_example_blocks_and_order():
    pyr = engine.Pyramid.of_sites(PX, PY, (0.0, 0.0, 8.0), 6)
    b = map_paths(worked(), pyr, alpha=2)
    assert len(b.side) == 7 and len(b.s) == 7 and len(b.q) == 4
    s = Search(worked(), b, (0.0, 0.0, 8.0))
    squares = [(b.x0[i], b.y0[i], b.side[i]) for i in s.visit_order()]
    assert squares[0] == (4, 0, 4) and squares[1] == (6, 6, 2) and set(squares[2:]) == {(0, 0, 4), (0, 4, 4)}


def test_edge_rule_limit_is_half_the_bound():
    # three paths, one of them in the block: a site deeper than bound / 2 goes
    seg = np.array([[1, 1, 2, 1], [100, 0, 100, 9], [0, 100, 9, 100]], float)
    q = Query(seg, np.arange(3))
    b = map_paths(q, engine.Pyramid.of_sites(np.array([4.0, 1.0]), np.array([4.0, 4.0]), (0.0, 0.0, 8.0), 1), alpha=3)
    s = Search(q, b, (0.0, 0.0, 128.0), rules={"edge"}, bound=4.0)
    i = int(b.q[0])
    b.x0[i], b.y0[i], b.side[i] = 0.0, 0.0, 8.0
    s.block(i, np.array([1, 2]), np.array([4.0, 1.0]), np.array([4.0, 4.0]))
    assert s.cost["dropped_edge"] == 1


VARIANTS = [
    {}, {"alpha": 2}, {"rule": "more_than"}, {"root": "sites"}, {"tree": "lazy", "beta": 4}, {"tree": "eager", "beta": 4}, {"rules": frozenset()},
    {"rules": {"bound"}}, {"rules": ALL_RULES - {"nest"}}, {"radius": "read"}, {"radius": "point", "rules": ALL_RULES - {"nest"}},
    {"rules": ALL_RULES - {"nest", "path_box"}}, {"rules": ALL_RULES - {"nest", "inner"}}, {"rules": ALL_RULES - {"nest"}, "root": "sites"}, {"rules": {"edge", "bound", "inner"}, "radius": "read", "tree": "lazy"},
    {"rules": ALL_RULES - {"nest"}, "radius": "point", "root": "sites"}, {"rules": {"path_box", "bound"}, "tree": "lazy", "beta": 2}, {"order": "sparse"}, {"tree": "lazy", "beta": 2, "eager_base": True}, {"max_level": 2},
]


@pytest.mark.parametrize("variant", VARIANTS, ids=str)
def test_variants_agree_with_exhaustion(variant):
    for seed in range(4):
        q, ids, px, py = random_case(seed)
        want = sorted(zip(q.path_distances(px, py).sum(1), ids))[:3]
        got, _ = solve(q, ids, px, py, k=3, **variant)
        assert np.allclose([g[0] for g in got], [w[0] for w in want])


@pytest.mark.parametrize("how", ["sum", "max"])
@pytest.mark.parametrize("rules", [ALL_RULES, ALL_RULES - {"nest"}], ids=["nest", "rings"])
def test_weights_and_the_largest_distance(how, rules):
    for seed in range(6):
        q, ids, px, py = random_case(seed)
        w = np.random.default_rng(seed).integers(0, 4, q.n_paths).astype(float)
        w[0] = 1
        q = Query(q.seg, q.path, w)
        d = q.path_distances(px, py) * w
        want = sorted((d.sum(1) if how == "sum" else d.max(1)).tolist())[:3]
        got, _ = solve(q, ids, px, py, k=3, how=how, rules=rules)
        assert np.allclose([g[0] for g in got], want)


def test_unknown_options_are_refused():
    q, ids, px, py = random_case(1)
    for odd in ({"how": "mean"}, {"radius": "far"}, {"tree": "x"}, {"order": "x"}, {"rules": {"edges"}}):
        with pytest.raises(ValueError):
            solve(q, ids, px, py, **odd)
    with pytest.raises(ValueError):
        Query(q.seg, q.path, -np.ones(q.n_paths))


def test_inner_sides_and_path_boxes_prune_more():
    rules = ALL_RULES - {"nest", "block", "inner", "path_box"}
    cost = lambda more, **o: sum(solve(*random_case(s, 400, 12, 60), rules=rules | more, **o)[1]["segment_tests"] for s in range(5))
    assert cost({"path_box"}) <= cost(set())
    assert sum(solve(*random_case(s, 400, 12, 60), rules=rules | {"inner"})[1]["block_reads"] for s in range(5)) <= sum(solve(*random_case(s, 400, 12, 60), rules=rules)[1]["block_reads"] for s in range(5))


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 40), st.integers(1, 6))
def test_any_input_is_exact(seed, n, t):
    q, ids, px, py = random_case(seed, n, t)
    if seed % 3 == 0:
        px, py = np.round(px / 20) * 20, np.round(py / 20) * 20
    ad = q.path_distances(px, py).sum(1)
    assert solve(q, ids, px, py)[0][0][0] == pytest.approx(ad.min())
    assert scan(q, ids, px, py)[0][0][0] == pytest.approx(ad.min())


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10**6))
def test_lazy_tree_equals_a_scan(seed):
    rng = np.random.default_rng(seed)
    seg = rng.normal(size=(80, 4)) * 10
    tree = LazyTree(seg, beta=int(rng.integers(1, 20)), eager_base=bool(seed % 2))
    for p in rng.normal(size=(15, 2)) * 20:
        assert tree.nearest(*p) == pytest.approx(distances(p[:1], p[1:], seg).min())


def test_lazy_tree_splits_only_where_probed():
    seg = np.array([[x, y, x + 0.1, y] for x in range(30) for y in range(30)], float)
    lazy, eager = LazyTree(seg, 8), LazyTree(seg, 8, eager=True)
    lazy.nearest(1.0, 1.0)
    assert lazy.nodes < eager.nodes / 4 and LazyTree(seg[:8], 8).nodes == 1


def test_bounds_never_exceed_the_truth():
    q, ids, px, py = random_case(5)
    ad = q.path_distances(px, py).sum(1)
    for _ in range(20):
        x0, y0, s = *np.random.default_rng(_).random(2) * 80, 20.0
        inside = (px >= x0) & (px <= x0 + s) & (py >= y0) & (py <= y0 + s)
        low = np.minimum.reduceat(segment_box_gap(q.seg, x0, y0, s), q.first).sum()
        assert (ad[inside] >= low - 1e-9).all()


def test_blocks_cover_segments_and_sites_once():
    q, ids, px, py = random_case(9)
    root = engine.world(px, py)
    b = map_paths(q, engine.Pyramid.of_sites(px, py, root, 8))
    assert set(np.concatenate([b.rows[i] for i in b.s])) == set(range(len(q.seg)))
    home = engine.locate(b, px, py)
    assert (home >= 0).all() and [int((home == i).sum()) for i in range(len(b.side))] == b.n_sites.tolist()


def test_edge_cases():
    one = Query(np.array([[0.0, 0, 0, 0]]), np.array([7]))
    assert solve(one, np.array([3]), np.array([3.0]), np.array([4.0]))[0][0][:2] == (5.0, 3)
    same = solve(worked(), np.array([9, 4, 6]), np.full(3, 2.0), np.full(3, 2.0))[0][0]
    assert same[1] == 4
    with pytest.raises(ValueError):
        Query(np.zeros((0, 4)), np.zeros(0))
    with pytest.raises(ValueError):
        Query(np.array([[np.nan, 0, 0, 0]]), np.array([1]))
    touch = hits_box(np.array([[4.0, 6, 8, 6]]), 0.0, 4.0, 4.0)
    assert touch[0]


def test_changes_that_must_not_matter():
    q, ids, px, py = random_case(3)
    base = solve(q, ids, px, py)[0][0]
    half = (q.seg[:, :2] + q.seg[:, 2:]) / 2
    cut = Query(np.vstack([np.hstack([q.seg[:, :2], half]), np.hstack([half, q.seg[:, 2:]])]), np.concatenate([q.path, q.path]))
    moved = Query(q.seg + 1000, q.path.copy())
    assert solve(cut, ids, px, py)[0][0][:2] == pytest.approx(base[:2])
    assert solve(moved, ids, px + 1000, py + 1000)[0][0][0] == pytest.approx(base[0])
    assert solve(q, ids[:-50], px[:-50], py[:-50])[0][0][0] >= base[0] - 1e-9


def test_pruning_reads_less():
    rng = np.random.default_rng(0)
    seg, path = [], []
    for t in range(32):
        p = np.cumsum(rng.normal(size=(101, 2)) * 150, 0) + 5000 + rng.normal(size=2) * 1000
        seg.append(np.hstack([p[:-1], p[1:]]))
        path += [t] * 100
    q = Query(np.vstack(seg), np.array(path))
    px, py = rng.normal(size=4000) * 1500 + 5000, rng.normal(size=4000) * 1500 + 5000
    best, cost = solve(q, np.arange(4000), px, py)
    want, stop = scan(q, np.arange(4000), px, py)
    assert best[0][:2] == pytest.approx(want[0][:2])
    assert cost["segment_tests"] < 4000 * len(q.seg) / 10 and cost["segment_tests"] < stop["segment_tests"] and cost["full"] < 100


def test_block_distances_from_near_segments_are_exact(monkeypatch):
    from detour.functions import geom_np

    rng = np.random.default_rng(3)
    a = rng.uniform(-50, 150, (400, 2))
    seg = np.hstack([a, a + rng.normal(0, 4, (400, 2))])
    seg[::7, 2:] = seg[::7, :2]
    query = engine.Query(seg, np.repeat(np.arange(40), 10))
    px, py = rng.uniform(0, 100, 60), rng.uniform(0, 100, 60)
    assert np.allclose(np.sqrt(geom_np.squares(px, py, seg)), geom_np.distances(px, py, seg), atol=1e-9)
    square = engine.world(px, py)
    s = engine.Search(query, engine.map_paths(query, engine.Pyramid.of_sites(px, py, square, 6)), engine.grown_root(square, seg)[0])
    b, taken = s.blocks, []
    exact = lambda i: np.minimum.reduceat(geom_np.segment_box_gap(query.seg, b.x0[i], b.y0[i], b.side[i]), query.first).sum()
    want = [exact(i) for i in b.q.tolist()]
    monkeypatch.setattr(engine, "segment_box_gap", lambda seg, *of: taken.append(len(seg)) or geom_np.segment_box_gap(seg, *of))
    for _ in range(2):
        assert np.allclose([s.block_low(i) for i in b.q.tolist()], want, rtol=1e-12, atol=1e-9)
    # once a block, and not from all segments
    assert len(taken) <= len(b.q) and max(taken) < len(seg)
