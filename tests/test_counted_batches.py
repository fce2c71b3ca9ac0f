import numpy as np
import pytest

from nested_boxes.operators.box_tree import BoxTree, TreeConfig
from nested_boxes.operators.clusterers import DenseBoxClusterer
from nested_boxes.operators.knn import METHODS, medoid_config
from nested_boxes.plans.workloads import PLAIN

from .test_many_queries import tied


def same_counts(index, queries, k):
    """All queries together: the rows and all four counters of single searches."""
    got = index.search_counted(queries, k)
    assert len(got) == len(queries)
    for (ids, dist, cost), q in zip(got, queries, strict=True):
        want = index.search(q, k)
        assert ids.tolist() == want[0].tolist()
        np.testing.assert_allclose(dist, want[1], rtol=0, atol=1e-12)
        assert (cost.n_region, cost.n_object, cost.n_reduced) == (want[2].n_region, want[2].n_object, want[2].n_reduced)
        if isinstance(index, BoxTree):
            assert cost.n_dim_ops == want[2].n_dim_ops


@pytest.mark.parametrize("k", [1, 5, 2000])
@pytest.mark.parametrize("name", ["scan", "rect_tree", "rect_tree_packed", "pca_rect_tree", "cutoff_rect_tree", "local_reduction", "pivot", "box_tree_single_run"])
def test_counters_of_all_queries_are_those_of_single_searches(k, name):
    x, ids = tied()
    for rows in (0, 1, 700):
        index = (PLAIN | {"rect_tree_packed": METHODS["rect_tree"]})[name](x[:rows], ids[:rows])
        same_counts(index, np.concatenate([x[::60], x[:5] + 0.3, x[3:4]]), k)
        same_counts(index, x[:0], k)


@pytest.mark.parametrize("config", [{}, {"metric": 1.0}, {"hull": "rotated"}, {"clusterer": DenseBoxClusterer()}])
def test_counters_of_box_trees_with_insertions_and_deletions(config):
    x, ids = tied()
    tree = BoxTree(x[:500], ids[:500], TreeConfig(**config) if "clusterer" in config else medoid_config(trial_and_score=False, **config))
    tree.insert(ids[500:], x[500:])
    tree.delete(ids[::7])
    same_counts(tree, np.concatenate([x[::30], x[:5] + 0.3]), 5)


def test_no_counted_query_of_a_workload_searches_alone(monkeypatch):
    """One-by-one searches of local reduction took 42 s for 100 queries on 51,282 histograms."""
    import pandas as pd

    from nested_boxes.operators.knn import _answers

    x, ids = tied()
    for name, build in PLAIN.items():
        index = build(x, ids)
        monkeypatch.setattr(type(index), "search", lambda *a, **b: pytest.fail("one by one"))
        got = _answers(index, pd.DataFrame({"q_id": ids[:50], "q_vec": list(x[:50])}), (3, 5))
        assert len(got) == 50 * 8, name


def test_rounds_keep_what_a_medoid_did_not_change():
    """Owners and offsets from kept columns are those computed anew."""
    from nested_boxes.operators.clusterers import Rounds, mean_offsets

    x, _ = tied()
    pool, rng = x[::35], np.random.default_rng(2)
    rounds, away = Rounds(x, pool), np.stack([np.linalg.norm(x - p, axis=1) for p in pool])
    for _ in range(4):
        now, chosen = rng.permutation(len(pool))[:6], rng.random((6, x.shape[1])) < 0.4
        chosen[:, 0] = True
        radius = rng.choice([0.8, 1.2], 6)
        want = np.stack([np.abs(x[away[p] <= r] - pool[p]).mean(axis=0) for p, r in zip(now, radius, strict=True)])
        np.testing.assert_allclose(rounds.near_offsets(now, radius, away), want, rtol=0, atol=1e-12)
        off = mean_offsets(x, pool[now], [np.flatnonzero(c) for c in chosen])
        np.testing.assert_allclose(off[np.arange(len(x)), rounds.owners(now, chosen)], off.min(axis=1), rtol=0, atol=1e-12)
