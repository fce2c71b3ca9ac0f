import numpy as np
import pytest

from nested_boxes.baselines.indexes import FullScan, LocalReductionIndex, PivotDistanceIndex, RectTree, ReducedRectTree, page_capacity
from nested_boxes.functions.kernels import Boxes, distances
from nested_boxes.operators.box_tree import BoxTree, TreeConfig
from nested_boxes.operators.clusterers import Clustering, DenseBoxClusterer, LabelClusterer, MedoidClusterer, SubspaceCluster

RNG = np.random.default_rng(5)
CENTRES = RNG.random((6, 10))
X = np.round(np.concatenate([c + RNG.normal(0, 0.04, (80, 10)) for c in CENTRES] + [RNG.random((20, 10))]), 3)
IDS = RNG.permutation(len(X)) * 2


def same(index, x=X, ids=IDS, k=5, every=23):
    scan = FullScan(x, ids)
    for i in range(0, len(x), every):
        a, b = scan.search(x[i], k), index.search(x[i], k)
        assert a[0].tolist() == b[0].tolist()
        assert np.allclose(a[1], b[1])


@pytest.mark.parametrize("config", [TreeConfig(), TreeConfig(trial_and_score=False), TreeConfig(max_depth=1), TreeConfig(criterion="compactness"), TreeConfig(test_scope="subtree"), TreeConfig(clusterer=DenseBoxClusterer(max_outer=15, max_visits=50)), TreeConfig(clusterer=MedoidClusterer(allow_outliers=False)), TreeConfig(min_size=1, trial_and_score=False)])
def test_tree_equals_scan(config):
    tree = BoxTree(X, IDS, config)
    same(tree)
    rows = sorted(r for i in tree.live() for r in tree.nodes[i].own)
    assert rows == list(range(len(X)))  # every object in exactly one node
    for i in tree.live():
        node = tree.nodes[i]
        assert node.boxes is not None or node.n_total < max(config.min_size, 1) or node.depth >= 1 or config.max_depth == 1
        for slot, child in enumerate(node.children):
            own = X[tree._below(child)][:, node.boxes.dims[slot]]
            assert np.array_equal(own.min(axis=0), node.boxes.low[slot])
            assert np.array_equal(own.max(axis=0), node.boxes.up[slot])


@pytest.mark.parametrize("build", [RectTree, lambda x, i: RectTree(x, i, "one_by_one"), lambda x, i: ReducedRectTree(x, i, "pca", 4), lambda x, i: ReducedRectTree(x, i, "cutoff", 4), LocalReductionIndex, lambda x, i: LocalReductionIndex(x, i, residual_dim=False), PivotDistanceIndex])
def test_baselines_equal_scan(build):
    same(build(X, IDS))


def test_gap_is_lower_bound_and_hand_cases():
    b = Boxes([np.array([0, 2]), np.array([], int)], [np.array([1.0, 1.0]), np.array([])], [np.array([2.0, 2.0]), np.array([])])
    assert b.gaps(np.array([0.0, 9.0, 1.5])).tolist() == [1.0, 0.0]
    assert b.gaps(np.array([4.0, 9.0, 5.0]), 1.0)[0] == 5.0
    assert b.gaps(np.array([4.0, 9.0, 5.0]), float("inf"))[0] == 3.0
    assert b.gaps(np.array([1.5, 0.0, 2.0]))[0] == 0.0
    tree = BoxTree(X, IDS, TreeConfig(trial_and_score=False))
    for q in X[::50]:
        for i in tree.live():
            node = tree.nodes[i]
            for g, c in zip(node.boxes.gaps(q) if node.boxes else [], node.children, strict=True):
                assert g <= distances(q, X[tree._below(c)]).min() + 1e-9


def test_insert_and_delete():
    tree = BoxTree(X[:200], IDS[:200], TreeConfig(trial_and_score=False))
    tree.insert(IDS[200:], X[200:])
    same(tree)
    assert tree.delete(np.append(IDS[::3], 10**9)) == len(IDS[::3])
    keep = np.setdiff1d(np.arange(len(X)), np.arange(0, len(X), 3))
    same(tree, X[keep], IDS[keep])


def test_ties_and_degenerate():
    for build in (BoxTree, RectTree, PivotDistanceIndex, LocalReductionIndex, ReducedRectTree):
        flat = build(np.ones((10, 3)), np.arange(10)[::-1].copy())
        assert flat.search(np.zeros(3), 3)[0].tolist() == [0, 1, 2]
        one = build(np.ones((1, 2)), np.array([7]))
        assert one.search(np.zeros(2), 5)[0].tolist() == [7]
        assert len(build(np.zeros((0, 2)), np.zeros(0, int)).search(np.zeros(2), 2)[0]) == 0


def test_scan_cost_range_and_seed():
    assert FullScan(X, IDS).search(X[0], 5)[2].n_calc == len(X)
    tree, again = BoxTree(X, IDS), BoxTree(X, IDS)
    assert tree.profile() == again.profile()
    ids, _, _ = tree.within(X[0], 0.3)
    assert sorted(ids.tolist()) == sorted(IDS[np.round(distances(X[0], X), 9) <= 0.3].tolist())
    better = [r for r in tree.log if r["chosen"]]
    for node in {r["node"] for r in better}:
        scores = [r["score"] for r in better if r["node"] == node]
        assert scores == sorted(scores)
    assert page_capacity(64) == (3, 7)
    assert tree.level_candidates(X[0], 9, 0.3) <= tree.level_candidates(X[0], 1, 0.3)


def test_planted_two_clusters_with_outlier():
    x = np.array([[0.1, 0.1, i / 6, 1 - i / 6] for i in range(6)] + [[i / 6, 1 - i / 6, 0.9, 0.9] for i in range(6)])
    found = LabelClusterer(np.array([0] * 6 + [1] * 6), 2).fit(x)
    assert [c.dims.tolist() for c in found.clusters] == [[0, 1], [2, 3]]
    found.validate_partition()
    with pytest.raises(ValueError):
        Clustering([SubspaceCluster(np.array([0, 1]), np.array([0]))], np.array([1]), 2).validate_partition()


def test_scoring_counts_what_searches_count():
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.normal(c, 0.05, (80, 6)) for c in range(4)])
    tree = BoxTree(x, np.arange(len(x)), TreeConfig(clusterer=MedoidClusterer(k=6, avg_dims=3), trial_and_score=False))
    tests = np.arange(0, len(x), 16)
    reach = tree._reaches(tests)
    for t, r in zip(tests, reach, strict=True):
        assert tree._cost(0, np.array([t]), np.array([r])) == tree.search(x[t], 5)[2].n_calc
    # and a node's clustering is scored by the cost that the tree then has
    fresh = BoxTree(x, np.arange(len(x)), TreeConfig(max_depth=0))
    found = fresh.clusterer.fit(x, 3)
    score, total = fresh._score(x, np.arange(len(x)), found, tests, reach, 0, len(tests))
    fresh._split(0, found)
    assert total == fresh._cost(0, tests, reach) == sum(fresh.search(x[t], 5)[2].n_calc for t in tests)
    assert score == -total / len(tests)



@pytest.mark.parametrize("more", [{"schedule": "level", "redraw": "level"}, {"score_mode": "full"}, {"hull": "rotated"}])
def test_variants_are_exact_through_updates(more):
    rng = np.random.default_rng(6)
    x = rng.random((400, 8))
    ids = np.arange(400)
    tree = BoxTree(x[:250], ids[:250], TreeConfig(clusterer=MedoidClusterer(k=5, avg_dims=3), stable_steps=1, test_size=5, **more))
    tree.insert(ids[250:], x[250:], "batch")
    assert tree.delete(ids[::7]) == len(ids[::7])
    assert tree.upsert(np.array([1, 2, 500]), x[:3] + 0.1) == 2
    now = {int(i): v for i, v, ok in zip(tree.ids, tree.x, tree.alive, strict=True) if ok}
    assert len(now) == sum(t[5] for t in tree.tables()["nodes"] if t[1] < 0) == len(tree.tables()["members"])
    for q in x[::40]:
        want = sorted((round(float(np.linalg.norm(v - q)), 9), i) for i, v in now.items())[:5]
        assert tree.search(q, 5)[0].tolist() == [i for _, i in want]


def test_local_patterns_start_from_seeds_at_every_size():
    x = np.repeat(np.random.default_rng(3).random((40, 64)), 60, axis=0)
    index = LocalReductionIndex(x, np.arange(len(x)), patterns=400)
    assert (len(index.parts), index.outlier_share()) == (40, 0.0)


def test_extent_and_growing_arrays():
    tree = BoxTree(np.array([[0.0], [3.0]]), np.arange(2), TreeConfig(trial_and_score=False))
    tree.insert(np.arange(2, 9), np.array([[-2.0], [1.0], [2.0], [0.5], [0.0], [1.0], [3.0]]))
    assert tree.domain.tolist() == [5.0]
    assert tree.ids.tolist() == list(range(9))
    assert len(tree._x) >= 9
    assert tree.search(np.array([-2.0]), 1)[0].tolist() == [2]
    import pickle

    again = pickle.loads(pickle.dumps(tree))
    again.insert(np.array([99]), np.array([[7.0]]))
    assert again.search(np.array([7.0]), 1)[0].tolist() == [99]
    assert tree.size == 9


def test_closest_leaf_is_that_of_all_gaps():
    tree = BoxTree(X[:400], IDS[:400], TreeConfig(trial_and_score=False))
    for i, v in enumerate(X[400:460]):
        best = min(((tree.nodes[tree.nodes[n].parent].boxes.gaps(v)[tree.nodes[n].slot], tree.nodes[tree.nodes[n].parent].boxes.growth(tree.nodes[n].slot, v, tree.domain), n) for n in tree.live() if n and tree.nodes[n].boxes is None))
        assert tree._closest_leaf(v) == best[2]
        tree.insert(np.array([10_000 + i]), v[None])


def test_pages_hold_what_fits():
    for d in (8, 64, 96, 200):
        fan, leaf = page_capacity(d)
        assert fan == max(2, 4096 // (16 * d + 8))
        assert leaf == max(2, 4096 // (8 * d + 8))
        tree = RectTree(RNG.random((60, d)), np.arange(60), "one_by_one")
        assert max(len(e.children) for e in tree.entries) <= fan
        assert max(len(e.rows) for e in tree.entries) <= leaf


def test_constant_dimensions_are_not_picked():
    rng = np.random.default_rng(4)
    x = np.concatenate([np.zeros((300, 20)), rng.normal(0, 1, (300, 6)) + 8 * rng.integers(0, 5, 300)[:, None]], axis=1)
    found = MedoidClusterer(k=5, avg_dims=4).fit(x, 0)
    assert len(found.clusters) >= 4
    assert all((c.dims >= 20).all() for c in found.clusters)


def test_dense_box_search_is_exact():
    rng = np.random.default_rng(7)
    clusterer = DenseBoxClusterer(beta=0.25)
    for _ in range(20):
        close = rng.random((40, 9)) < rng.uniform(0.3, 0.9)
        best = max((np.log(n) + len(s) * np.log(4) for r in range(1, 10) for s in __import__("itertools").combinations(range(9), r) if (n := close[:, list(s)].all(axis=1).sum()) >= 3), default=-np.inf)
        value, dims = clusterer.best_box(close, 3)
        assert np.isclose(value, best) or (not len(dims) and best == -np.inf)
