import numpy as np
import pytest

from nested_boxes.operators.box_tree import BoxTree
from nested_boxes.operators.knn import METHODS, medoid_config
from nested_boxes.sources.generators import planted_points


def tied(n=700, d=12):
    """Planted objects, copies and ties among them."""
    x = planted_points(np.arange(n), d=d, clusters=4)[0]
    x[n // 2 : n // 2 + 40] = x[3]
    x[-60:] = np.round(x[-60:], 1)
    return x, np.random.default_rng(1).permutation(n).astype(np.int64)


def same(index, queries, k):
    got = index.search_many(queries, k)
    assert len(got) == len(queries)
    for (ids, dist), q in zip(got, queries, strict=True):
        want = index.search(q, k)
        assert ids.tolist() == want[0].tolist()
        np.testing.assert_allclose(dist, want[1], rtol=0, atol=1e-12)


@pytest.mark.parametrize("k", [1, 5, 60, 2000])
@pytest.mark.parametrize("config", [{}, {"metric": 1.0}, {"metric": float("inf")}, {"hull": "rotated"}])
def test_box_tree_answers_all_queries_as_one_by_one(k, config):
    x, ids = tied()
    tree = BoxTree(x, ids, medoid_config(trial_and_score=False, **config))
    same(tree, np.concatenate([x[::9], x[:20] + 0.3, x[3:4]]), k)
    same(tree, x[:0], k)


def test_no_join_query_searches_alone(monkeypatch):
    """A query's rows come from the batch; one-by-one searches took hours on 100,000 queries."""
    from nested_boxes.operators.knn import _found_by

    x, ids = tied()
    index = METHODS["box_tree_single_run"](x, ids)
    monkeypatch.setattr(BoxTree, "search", lambda *a, **b: pytest.fail("one by one"))
    import pandas as pd

    got = _found_by(index, pd.DataFrame({"q_id": ids, "q_vec": list(x)}), 3)
    assert len(got) == 3 * len(x)


@pytest.mark.parametrize("k", [1, 5, 2000])
@pytest.mark.parametrize("name", ["rect_tree", "rect_tree_one_by_one", "pca_rect_tree", "cutoff_rect_tree", "local_reduction"])
def test_compared_indexes_answer_all_queries_as_one_by_one(k, name):
    x, ids = tied()
    for rows in (0, 1, 400):
        index = METHODS[name](x[:rows], ids[:rows])
        same(index, np.concatenate([x[::13], x[:20] + 0.3, x[3:4]]), k)


def test_fifth_distances_of_all_queries_are_those_of_single_searches():
    """The radii of the level filter."""
    x, ids = tied()
    tree = METHODS["box_tree_single_run"](x, ids)
    got = [float(d[-1]) for _, d in tree.search_many(x[::7], 5)]
    np.testing.assert_allclose(got, [tree.search(q, 5)[1][-1] for q in x[::7]], rtol=0, atol=1e-12)
