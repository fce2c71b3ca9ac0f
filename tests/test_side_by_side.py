import numpy as np
import pytest

from nested_boxes.operators import box_tree, clusterers
from nested_boxes.operators.box_tree import BoxTree, TreeConfig
from nested_boxes.operators.clusterers import DenseBoxClusterer, ManyFits, MedoidClusterer, picked_dims, picked_dims_of_many
from nested_boxes.operators.knn import medoid_config

from .test_many_queries import tied


class Alone(MedoidClusterer):
    """Fits one by one, as before."""

    fit_together = None


def same(a, b):
    assert len(a.clusters) == len(b.clusters)
    assert a.n == b.n and a.outliers.tolist() == b.outliers.tolist()
    for p, q in zip(a.clusters, b.clusters, strict=True):
        assert p.rows.tolist() == q.rows.tolist() and p.dims.tolist() == q.dims.tolist()


def shape(tree):
    return [(n.parent, n.slot, n.own, n.children) for n in tree.nodes], tree.log


@pytest.mark.parametrize("more", [{}, {"k_policy": "fixed"}, {"allow_outliers": False}, {"relative": "none"}, {"relative": "ratio"}, {"avg_dims": 2}, {"avg_dims": 40}])
def test_fits_side_by_side_are_single_fits(more):
    rng, c = np.random.default_rng(4), MedoidClusterer(**more)
    sizes = [1, 2, 3, 20, 21, 23, 24, 24, 60, 99, 100, 101, 130, 700]
    tasks = [(rng.random((n, 12)), list(range(i % 4))) for i, n in enumerate(sizes)] + [(np.zeros((30, 12)), [1, 2]), (np.repeat(rng.random((5, 12)), 8, axis=0), [1, 2])]
    for (x, seeds), got in zip(tasks, c.fit_together(tasks), strict=True):
        assert len(got) == len(seeds)
        for seed, own in zip(seeds, got, strict=True):
            own.validate_partition()
            same(own, c.fit(x, seed))


def test_dimensions_of_many_are_those_of_each():
    offsets = np.random.default_rng(1).random((6, 4, 9)).round(1)
    for total in (0, 8, 9, 20, 100):
        assert all((a == picked_dims(o, total)).all() for o, a in zip(offsets, picked_dims_of_many(offsets, total), strict=True))


@pytest.mark.parametrize("more", [{}, {"trial_and_score": False}, {"criterion": "compactness"}, {"test_scope": "subtree"}, {"score_mode": "full"}, {"schedule": "level"}, {"redraw": "node"}, {"max_trials": 3}, {"max_depth": 2}])
def test_a_tree_of_fits_side_by_side_is_that_of_single_ones(more, monkeypatch):
    x = np.random.default_rng(2).random((900, 6))
    own = BoxTree(x, np.arange(900), TreeConfig(clusterer=MedoidClusterer(), **more))
    assert shape(own) == shape(BoxTree(x, np.arange(900), TreeConfig(clusterer=Alone(), **more)))
    monkeypatch.setattr(box_tree, "WAVE", 1)
    assert shape(own) == shape(BoxTree(x, np.arange(900), TreeConfig(clusterer=MedoidClusterer(), **more)))


def test_trials_of_many_nodes_go_through_their_rounds_together(monkeypatch):
    """Nearly all of a build's time was the calls of fits of a few objects, one after the other."""
    fits, single, run = [], [], ManyFits.run
    monkeypatch.setattr(ManyFits, "run", lambda self: fits.append(self.m) or run(self))
    fit = MedoidClusterer.fit
    monkeypatch.setattr(MedoidClusterer, "fit", lambda *a: single.append(1) or fit(*a))
    x = np.random.default_rng(2).random((2500, 6))
    tree = BoxTree(x, np.arange(2500), medoid_config())
    assert not single
    assert sum(fits) >= len(tree.log) > 100
    assert len(fits) < sum(fits) / 3


def reference_box(close, least, beta, max_visits):
    """The search over numpy masks."""
    gain, counts = -np.log(beta), close.astype(np.float32)
    best, best_dims, visits = -np.inf, np.zeros(0, np.int64), 0
    stack = [(np.ones(len(close), bool), np.zeros(0, np.int64), -1, np.arange(close.shape[1]))]
    while stack and visits < max_visits:
        rows, dims, added, free = stack.pop()
        if added >= 0:
            rows, dims = rows & close[:, added], np.append(dims, added)
        visits += 1
        support = (rows.astype(np.float32) @ counts)[free]
        free, support = free[support >= least], support[support >= least]
        value = np.log(max(1, rows.sum())) + gain * len(dims)
        if len(dims) and value > best:
            best, best_dims = value, dims
        if not len(free) or (np.log(np.sort(support)[::-1]) + gain * (len(dims) + 1 + np.arange(len(support)))).max() <= best + 1e-12:
            continue
        order = np.argsort(support, kind="stable")
        stack += [(rows, dims, free[i], free[order[:at]]) for at, i in enumerate(order)]
    return best, np.sort(best_dims)


@pytest.mark.parametrize("max_visits", [1, 7, 300, 100_000])
def test_boxes_over_bits_are_those_over_masks(max_visits, monkeypatch):
    rng, c = np.random.default_rng(6), DenseBoxClusterer(max_visits=max_visits)
    cases = [(rng.random((n, d)) < share, least) for n, d, share, least in [(1, 3, 1.0, 2), (9, 4, 0.5, 2), (64, 8, 0.6, 2), (65, 12, 0.7, 3), (300, 10, 0.9, 30), (40, 6, 0.0, 2)]]
    want = [reference_box(close, least, c.beta, max_visits) for close, least in cases]
    monkeypatch.setattr(clusterers.np, "argsort", lambda *a, **b: pytest.fail("a sort of arrays for each visit"))
    for (close, least), (value, dims) in zip(cases, want, strict=True):
        got = c.best_box(close, least)
        assert got[0] == value and got[1].tolist() == dims.tolist()


def test_tied_rows_make_a_sound_tree():
    x, ids = tied()
    tree = BoxTree(x, ids, medoid_config())
    assert sorted(r for i in tree.live() for r in tree.nodes[i].own) == list(range(len(x)))
