import numpy as np
import pytest

from nested_boxes.operators import joins


def brute(x, ids, eps):
    d = np.round(np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2)), 9)
    return sorted((int(ids[i]), int(ids[j])) for i, j in zip(*np.nonzero(d <= eps), strict=True) if ids[i] < ids[j])


@pytest.mark.parametrize(("eps", "block"), [(0.15, 4096), (0.15, 20), (0.0, 20), (0.05, 7)])
def test_each_pair_once_over_cells_and_blocks(spark, monkeypatch, eps, block):
    monkeypatch.setattr(joins, "BLOCK", block)
    rng = np.random.default_rng(5)
    x = rng.random((180, 4)) - 0.5
    x[60:100] = x[3]
    x[100:130] = np.round(x[100:130], 1)  # on the cells' borders
    x[130:150] = x[:20] + 0.02
    ids = rng.permutation(180) * 3
    frame = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x, strict=True)], "vec_id long, vec array<double>")
    got = joins.epsilon_join(frame, eps).collect()
    assert sorted((r.a_id, r.b_id) for r in got) == brute(x, ids, eps)


def test_pairs_are_compared_by_blocks_not_row_by_row(spark):
    """A join of rows made 6e8 candidate rows of 51,282 histograms."""
    frame = spark.createDataFrame([(i, [i / 7, 0.5]) for i in range(50)], "vec_id long, vec array<double>")
    plan = joins.epsilon_join(frame, 0.2)._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapCoGroupsInPandas" in plan
    assert "SortMergeJoin" not in plan


def test_copies_without_spread(spark):
    frame = spark.createDataFrame([(i, [0.5, 0.5]) for i in range(40)], "vec_id long, vec array<double>")
    assert joins.epsilon_join(frame, 0.1).count() == 40 * 39 // 2
