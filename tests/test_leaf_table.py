import numpy as np

from nested_boxes.operators import box_tree
from nested_boxes.operators.box_tree import BoxTree
from nested_boxes.operators.knn import medoid_config


def test_the_leaves_table_lives_on_when_a_part_is_clustered_anew(monkeypatch):
    rng, made, done = np.random.default_rng(2), [], []
    x = rng.random((6, 8))[rng.integers(0, 6, 1500)] + rng.normal(0, 0.05, (1500, 8))
    init, recluster = box_tree.LeafTable.__init__, BoxTree._flatten
    monkeypatch.setattr(box_tree.LeafTable, "__init__", lambda self, tree: made.append(1) or init(self, tree))
    monkeypatch.setattr(BoxTree, "_flatten", lambda self, at: done.append(at) or recluster(self, at))
    tree = BoxTree(x[:40], np.arange(40), medoid_config(trial_and_score=False))
    for i in range(40, 1500):
        tree.insert(np.array([i]), x[i : i + 1])
        kept = tree._leaves
        if kept is None or i % 20:
            continue
        fresh = box_tree.LeafTable.__new__(box_tree.LeafTable)
        init(fresh, tree)
        assert sorted(kept.leaves) == fresh.leaves
        order = np.argsort(kept.leaves)
        assert np.array_equal(kept.gaps(x[i] + 0.1)[order], fresh.gaps(x[i] + 0.1))
    assert sum(at > 0 for at in done) > 10
    assert len(made) <= 1 + sum(at == 0 for at in done)  # anew with the whole tree only
