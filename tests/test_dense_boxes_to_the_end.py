import itertools

import numpy as np
import pytest

from nested_boxes.operators.clusterers import DenseBoxClusterer


def quality(close, dims, beta):
    return np.log(close[:, dims].all(axis=1).sum()) + len(dims) * -np.log(beta)


def of_all_sets(close, least, beta):
    sets = (list(s) for r in range(1, close.shape[1] + 1) for s in itertools.combinations(range(close.shape[1]), r))
    return max((quality(close, s, beta) for s in sets if close[:, s].all(axis=1).sum() >= least), default=-np.inf)


@pytest.mark.parametrize(("n", "d", "share", "least", "beta"), [(400, 12, 0.5, 2, 0.25), (400, 12, 0.8, 3, 0.8), (60, 11, 0.6, 2, 0.6), (200, 12, 0.7, 20, 0.7), (30, 10, 0.95, 5, 0.1)])
def test_the_best_box_is_the_best_of_all_dimension_sets(n, d, share, least, beta):
    for seed in range(3):
        close, c = np.random.default_rng(seed).random((n, d)) < share, DenseBoxClusterer(beta=beta)
        best = of_all_sets(close, least, beta)
        value, dims = c.best_box(close, least)
        assert value == pytest.approx(best) == pytest.approx(quality(close, dims, beta))
        assert close[:, dims].all(axis=1).sum() >= least
        assert c.best_box(close, least, best - 1e-6)[0] == pytest.approx(best)
        assert not len(c.best_box(close, least, best + 1e-6)[1])


def test_a_search_of_many_dimensions_goes_on_to_its_end():
    # the first dimensions have most rows, but a block of rows near in all the others is the best box
    rng = np.random.default_rng(0)
    close = np.concatenate([rng.random((600, 40)) < 0.75, np.arange(40)[None].repeat(12, axis=0) >= 10])
    close[:600, :10] = True
    value, dims = DenseBoxClusterer().best_box(close, 12)
    assert value >= quality(close, np.arange(10, 40), 0.25) - 1e-9
    assert value == pytest.approx(quality(close, dims, 0.25))
    assert value > DenseBoxClusterer(max_visits=300).best_box(close, 12)[0]
